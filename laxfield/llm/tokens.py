"""Token ids of whole texts with a public tokenizer file, fast where texts allow it.

A tokenizer of the `tokenizers` library spends its time on words it has seen before. For
the two pre-tokenizers known here, pieces between white space are independent of each other, so
each distinct piece is encoded once by the library and kept in a bounded memory. Texts
with characters outside the range for which that independence is plain, and any other tokenizer
file, are given to the library whole. Both ways yield the same ids.
"""

from __future__ import annotations

import json
import os
import re
from array import array

import numpy as np

from laxfield.llm.common import give_back, kept

#: Assigned Latin characters; no control characters except tab to carriage return, no combining marks, and not the dotted capital I.
_RARE = re.compile("[^\t-\r -~\x85\xa0-įı-ɏ]").search
#: The same range as far as one byte a character goes; texts within it are looked through by one table.
_PLAIN = bytes(c for c in range(256) if not _RARE(chr(c)))
#: White space other than single blanks and single line feeds between words.
_UNEVEN = re.compile(r"[^\S \n]|\s\s|\A\s|\s\Z").search
_ODD_SPACE = bytes(c for c in range(256) if chr(c).isspace() and chr(c) not in " \n")
_PIECES = re.compile(r" ?[^\s]+|\s+(?!\S)|\s+").findall
_LOWER_WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


#: Pieces that an encoder remembers, some 150 bytes each. Fewer cost time, never ids.
KEEP = 2_000_000
#: Marks that both pre-tokenizers cut from a letter or digit before them.
_MARKS = frozenset(",.;:!?")


def _rare(text: str) -> bool:
    if text.isascii():
        return bool(text.encode().translate(None, _PLAIN))
    try:
        return bool(text.encode("latin-1").translate(None, _PLAIN))
    except UnicodeEncodeError:
        return bool(_RARE(text))


def _uneven(text: str) -> bool:
    if "  " in text or "\n\n" in text or " \n" in text or "\n " in text or text[0] in " \n" or text[-1] in " \n":
        return True
    try:
        raw = text.encode("latin-1")
    except UnicodeEncodeError:
        return bool(_UNEVEN(text))
    return len(raw.translate(None, _ODD_SPACE)) < len(raw)


class Encoder:
    """Ids as little-endian unsigned 32-bit bytes. ``keep`` bounds the remembered pieces."""

    def __init__(self, path: str, keep: int = KEEP):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.keep, self.known, self.older = keep, {}, {}
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.kind = self._kind(spec)
        if self.kind:  # for words of letters alone, which both pre-tokenizers leave whole
            from tokenizers import normalizers, pre_tokenizers

            self.plain = Tokenizer.from_file(path)
            self.plain.encode_special_tokens = True
            self.plain.normalizer = normalizers.Sequence([])
            self.plain.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)

    @staticmethod
    def _kind(spec: dict) -> str:
        pre, norm = spec.get("pre_tokenizer") or {}, spec.get("normalizer") or {}
        if pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and not norm:
            return "spaces"
        parts = pre.get("pretokenizers") or [{}]
        lowered = [x.get("type") for x in norm.get("normalizers", [])] == ["NFC", "Replace", "Lowercase"]
        if lowered and parts[0].get("behavior") == "Removed" and parts[0].get("pattern", {}).get("Regex") == _LOWER_WORDS:
            return "words"
        return ""

    def _pieces(self, text: str) -> list[str] | None:
        if not self.kind or _rare(text):
            return None
        if self.kind == "words":
            return text.lower().split()
        if _uneven(text):
            return list(map("\0".__add__, _PIECES(text)))
        pieces = text.replace("\n", " \n").split(" ")
        pieces[0] = "\0" + pieces[0]
        return pieces

    def _spelled(self, pieces: list[str]) -> list[str]:
        """What a remembered piece stands for: one with a mark before it itself, one without a blank and itself."""
        if self.kind == "words":
            return pieces
        return [p[1:] if p[0] == "\0" else p if p[0] == "\n" else " " + p for p in pieces]

    def _learn(self, new: set[str]) -> None:
        words = [p for p in new if p.isalpha()]
        for coder, all_ in ((self.plain, words), (self.tokenizer, list(new.difference(words)))):
            for at in range(0, len(all_), 4096):
                part = all_[at : at + 4096]
                for piece, found in zip(part, coder.encode_batch_fast(self._spelled(part), add_special_tokens=False)):
                    self.known[piece] = array("I", found.ids).tobytes()

    def _meet(self, pieces: set[str]) -> None:
        """Has ids of all ``pieces`` at hand. A word that ends in one mark is put together from the word and the mark."""
        known, older, mark = self.known, self.older, "" if self.kind == "words" else "\0"
        missing = pieces.difference(known)
        if len(known) + len(older) + 2 * len(missing) > self.keep:  # of two generations the older one goes
            self.older = older = known
            self.known = known = {}
            missing = pieces
        fresh, made = set(), []
        for p in missing:
            if (ids := older.get(p)) is not None:
                known[p] = ids
            elif p[-1] in _MARKS and len(p) > 1 and p[-2].isalnum():
                made.append(p)
                for q in (p[:-1], mark + p[-1]):
                    if q not in known:
                        if (ids := older.get(q)) is not None:
                            known[q] = ids
                        else:
                            fresh.add(q)
            else:
                fresh.add(p)
        self._learn(fresh)
        for p in made:
            known[p] = known[p[:-1]] + known[mark + p[-1]]

    def encode(self, texts: list[str | None], at_once: int = 1 << 20) -> list[bytes]:
        """``at_once``: characters whose pieces are looked at together, or one text."""
        out, start = [], 0
        while start < len(texts):
            cut, size = [], 0
            while start + len(cut) < len(texts) and (not cut or size < at_once):
                text = texts[start + len(cut)]
                cut.append(self._pieces(text) if text else [])
                size += len(text or "")
            self._meet(set().union(*(c for c in cut if c)))
            for k, pieces in enumerate(cut):
                if pieces is None:
                    out.append(np.array(self.tokenizer.encode(texts[start + k], add_special_tokens=False).ids, "<u4").tobytes())
                else:
                    out.append(b"".join(map(self.known.__getitem__, pieces)))
            start += len(cut)
        return out


def encoder(path: str, keep: int = KEEP) -> Encoder:
    """One encoder for each file, bound and worker process."""
    if (path, keep) not in kept:
        kept[path, keep] = Encoder(path, keep)
        give_back()  # reading the file takes more than what is kept of it
    return kept[path, keep]
