"""Main text of web pages by two-pass block rules.

First pass: a page is cut into blocks at block-level tags, and each block is classed by
its length, stop-word density and link density, and by the container it stands in (menus,
page headers, footers, sidebars, notices, adverts, forms and comments are boilerplate).
Second pass: short and middling blocks inherit the label of the nearest decided blocks of the same
region; a region without decided blocks takes its container's default (an article is text,
anything else isn't).

Defined results: null or empty html gives the empty text; unclosed tags, stray ``<`` and
broken attributes are read as browsers do, near enough; a comment or script that isn't
closed runs to the end. Class names count as whole names, and never those of the page, its main part or an article.
On pages whose language has no stop-word list, length and link density decide. Repeated rows keep their rows.
"""

from __future__ import annotations

import html
import re
from dataclasses import dataclass, field
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Fixed values of the rules.
SHORT, LONG = 70, 200
STOP_HIGH, STOP_LOW, STOP_NONE = 0.32, 0.25, 0.08
LINKED, LINKED_IN_ARTICLE = 0.2, 0.66

#: Frequent function words.
STOP_WORDS = {
    "en": "the of and to in is it that for on with as was be by at this from are or an a not have but his her they you which were".split(),
    "fr": "le la les de des du et en un une est que qui dans pour par sur au aux ne pas plus ce se il elle nous vous avec son".split(),
    "de": "der die das und in zu den von mit ist im für auf ein eine nicht es dem des sich als auch an werden aus er sie bei nach".split(),
    "es": "el la los las de del y en que un una es por con para se no su al lo como más pero sus le ya o este sí".split(),
}
_STOP = [frozenset(w) for w in STOP_WORDS.values()]

_BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
_BOILER = frozenset("nav footer aside form menu dialog".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr p li option dd dt".split())
_BOILER_ROLE = frozenset("navigation banner contentinfo complementary search dialog alert form".split())
#: Parts that a compound name may have beside those.
_FILLER = frozenset("area article bar block bottom box button buttons container content footer global group header icon icons inner item items left link links list main more nav outer page panel post posts primary right row secondary section site slot small stories sub text title top unit wrap wrapper".split())
_NEVER = frozenset("html body main article".split())
_BOILER_NAME = frozenset("ad ads advert adverts advertisement sponsor sponsored promo banner sidebar menu nav navbar navigation breadcrumb breadcrumbs footer masthead comment comments reply replies disqus cookie cookies consent gdpr notice alert popup modal overlay newsletter subscribe subscription signup share sharing social related recommended recommendations widget login search pagination pager toolbar topbar".split())
_SKIP = frozenset("title noscript template iframe textarea svg math select button object canvas audio video".split())

_TOKEN = re.compile(
    r"""<!--.*?(?:-->|\Z)
    |<(?P<raw>script|style)\b[^>]*+>.*?(?:</(?P=raw)\s*>|\Z)
    |<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*+)(?P<attr>(?:[^>"']|"[^"]*"|'[^']*')*+)>
    |<(?P<end2>/?)(?P<tag2>[a-zA-Z][^\s/>]*+)(?P<attr2>[^>]*+)>
    |<[!?/][^>]*+>
    |<[!?/a-zA-Z][^>]*+\Z
    |(?P<text>[^<]+|<)""",
    re.S | re.I | re.X,
)
_ATTR = re.compile(r"""([a-zA-Z][\w-]*)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
_WORD = re.compile(r"[^\W\d_]+").findall


@dataclass
class Region:
    name: str
    number: int
    article: bool = False
    boiler: bool = False


@dataclass
class Block:
    region: Region
    parts: list[str] = field(default_factory=list)
    linked: list[str] = field(default_factory=list)
    text: str = ""
    label: str = ""


def _kind(tag: str, attrs: str, above: Region) -> tuple[bool, bool]:
    """(starts an article, is boilerplate) of a container tag."""
    if tag == "article" or tag == "main":
        article, boiler = True, False
    else:
        article, boiler = False, tag in _BOILER or (tag == "header" and not above.article)
    if not attrs or attrs.isspace():
        return article, boiler
    for name, *values in _ATTR.findall(attrs):
        name, value = name.lower(), "".join(values).lower()
        if name == "role":
            article, boiler = article or value == "main", boiler or value in _BOILER_ROLE
        elif name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and re.search(r"display\s*:\s*none", value):
            boiler = True
        elif name in ("class", "id") and tag not in _NEVER:
            boiler = boiler or any(map(_names_boilerplate, value.split()))
    return article, boiler


def _names_boilerplate(name: str) -> bool:
    """Of a whole class name: ``ad``, ``site-footer`` and ``comment-list`` are, ``has-sidebar`` and ``with-comments`` aren't."""
    parts = [p for p in re.split(r"[^a-z]+", name) if p]
    return any(p in _BOILER_NAME for p in parts) and all(p in _BOILER_NAME or p in _FILLER for p in parts)


def blocks(page: str) -> list[Block]:
    """Blocks in page order with their regions; texts decoded and trimmed."""
    page = page or ""
    count = 0
    here = Region("", 0)
    stack: list[Region] = []
    found: list[Block] = []
    block = Block(here)
    links = breaks = 0
    link_depth, in_open, link_in_open = 0, False, False  # where the link began; within a block that needs no end tag
    unclosed: set[str] = set()
    at = 0

    def close():
        nonlocal block
        if block.parts:
            block.text = " ".join(html.unescape("".join(block.parts)).split())
            if block.text:
                found.append(block)
        block = Block(here)

    while m := _TOKEN.match(page, at):
        at = m.end()
        text = m["text"]
        if text is not None:
            block.parts.append(text)
            if links:
                block.linked.append(text)
            if not text.isspace():
                breaks = 0
            continue
        tag = m["tag"] or m["tag2"]
        if not tag:
            continue
        tag, end = tag.lower(), m["end"] or m["end2"]
        if tag == "br":
            breaks += 1
            block.parts.append(" ")
            if breaks > 1:
                close()
            continue
        if tag == "a":
            links, link_depth, link_in_open = 0 if end else 1, len(stack), in_open
            continue
        if tag in _SKIP and not end and tag not in unclosed:
            if closing := _closing(tag).search(page, at):
                at = closing.end()
                block.parts.append(" ")
            else:
                unclosed.add(tag)  # none follows, so no other one of this name need look for it
            continue
        if tag not in _BLOCK:
            continue
        breaks = 0
        close()
        if tag in _VOID:
            in_open = not end
            if link_in_open:
                links = 0
            continue
        in_open = False
        if end:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].name == tag:
                    del stack[k:]
                    break
            here = stack[-1] if stack else Region("", 0)
            if len(stack) < link_depth:
                links = 0
        elif not (m["attr"] or m["attr2"] or "").endswith("/") or tag in ("div", "section"):
            attrs = m["attr"] or m["attr2"] or ""
            article, boiler = _kind(tag, attrs, here)
            if article or boiler:
                count += 1
                here = Region(tag, count, article or here.article, boiler or here.boiler)
            else:
                here = Region(tag, here.number, here.article, here.boiler)
            stack.append(here)
        block.region = here
    close()
    return found


@cache
def _closing(tag: str) -> re.Pattern:
    return re.compile(rf"</{tag}\s*>", re.I)


def _stop_share(text: str) -> float:
    words = _WORD(text.lower())
    return max((sum(w in s for w in words) for s in _STOP), default=0) / max(1, len(words))


def _first_pass(b: Block, known: bool) -> str:
    """``known``: a stop-word list fits the page; without one, length and link density decide."""
    n = len(b.text)
    linked = len(" ".join(html.unescape("".join(b.linked)).split())) / n if b.linked else 0.0
    if b.region.boiler or linked > (LINKED_IN_ARTICLE if b.region.article else LINKED):
        return "bad"
    if not b.region.article and n < LONG and b.text.startswith(("\xa9", "(c)", "Copyright")):
        return "bad"
    if n < SHORT:
        return "short"
    if not known and not b.region.article and 2 * sum(map(len, _WORD(b.text))) < n:
        return "bad"
    if not known:
        return "good" if n > LONG else "middling"
    stops = _stop_share(b.text)
    if stops >= STOP_HIGH and n > LONG:
        return "good"
    if stops >= STOP_LOW or b.region.article:
        return "middling"
    return "bad"


def classify(found: list[Block]) -> list[Block]:
    known = _stop_share(" ".join(b.text for b in found if not b.region.boiler)) >= STOP_NONE
    for b in found:
        b.label = _first_pass(b, known)
    first = [b.label for b in found]
    before: list[str | None] = [None] * len(found)
    after: list[str | None] = [None] * len(found)
    for near, order in ((before, range(len(found))), (after, range(len(found) - 1, -1, -1))):
        last: dict[int, str] = {}
        for k in order:
            number = found[k].region.number
            near[k] = last.get(number)
            if first[k] in ("good", "bad"):
                last[number] = first[k]
    for k, b in enumerate(found):
        if first[k] in ("good", "bad"):
            continue
        near = {before[k], after[k]} - {None}
        if not near:
            b.label = "good" if b.region.article else "bad"
        elif len(near) == 1:
            b.label = near.pop()
        else:  # a border: middling blocks and those of an article stay
            b.label = "good" if first[k] == "middling" or b.region.article else "bad"
    return found


def main_text(page: str | None) -> str:
    return "\n".join(b.text for b in classify(blocks(page or "")) if b.label == "good")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every row."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = [main_text(x) for x in part.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    slim = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("_html"))
    return slim.mapInArrow(run, "page_id long, url string, text string, n_chars long")
