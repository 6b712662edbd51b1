"""The same results as ANSI SQL, put together from common table expressions for DuckDB."""

from __future__ import annotations

WB = r"[^\p{L}\p{N}]+"
ROUNDS, MEANS = 40, 20


def tok(x: str) -> str:
    return f"list_filter(regexp_split_to_array(lower({x}), '{WB}'), lambda t: t <> '')"


ORDER_BASE = """
line AS (
    SELECT l_orderkey AS k, l_partkey AS pk, l_suppkey AS sk, l_shipdate AS sd, s_name, n_name AS s_nation, p_name, p_brand, p_type
    FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey
), head AS (
    SELECT o_orderkey AS k, o_custkey AS ck, c_name, n_name AS home, c_mktsegment AS seg, o_orderpriority AS pr, o_orderdate AS od, o_orderstatus AS st
    FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
    WHERE o_orderkey IN (SELECT k FROM line)
)"""


def _cells(rows: list[tuple[str, str, str]]) -> str:
    return " UNION ALL ".join(f"SELECT k, '{a}' AS attr, CAST({e} AS VARCHAR) AS value FROM {t}" for a, e, t in rows)


ORD = (
    ORDER_BASE
    + f""", vals AS (
    SELECT DISTINCT 'ledger' AS source, 'order' AS etype, 'L' || k AS entity_id, attr, value FROM (
        {_cells([("buyer", "c_name", "head"), ("vendors", "s_name", "line"), ("goods", "p_name", "line"), ("goods", "p_type", "line"), ("urgency", "pr", "head"), ("placed", "strftime(od, '%Y-%m-%d')", "head"), ("state", "st", "head")])}
    ) WHERE k % 10 < 6 AND k IN (SELECT k FROM head)
    UNION ALL
    SELECT DISTINCT 'shop', 'order', 'S' || k, attr, value FROM (
        {_cells([("party", "c_name", "head"), ("party", "home", "head"), ("party", "seg", "head"), ("sellers", "s_name", "line"), ("origin", "s_nation", "line"), ("items", "p_name", "line"), ("items", "p_brand", "line"), ("kinds", "p_type", "line"), ("refs", "lpad(CAST(pk AS VARCHAR), 9, '0')", "line"), ("prio", "pr", "head"), ("year", "year(od)", "head")])}
        UNION ALL SELECT k, 'shipped', strftime(max(sd), '%Y-%m-%d') FROM line GROUP BY k
    ) WHERE k % 10 >= 4 AND k IN (SELECT k FROM head)
), truth AS (SELECT 'L' || k AS l_id, 'S' || k AS r_id FROM head WHERE k % 10 IN (4, 5))"""
)


def _slices(rows: list[tuple[str, str]], source: str, etype: str, prefix: str, table: str, key: str) -> str:
    parts = " UNION ALL ".join(f"SELECT {key} AS k, '{a}' AS attr, {e} AS value FROM {table}" for a, e in rows)
    return f"SELECT '{source}' AS source, '{etype}' AS etype, '{prefix}' || k AS entity_id, attr, value FROM ({parts}) WHERE value IS NOT NULL"


def _join(part: str) -> str:
    return f"nullif(array_to_string({part}, ' '), '')"


GRAMS = "list_distinct(list_transform(generate_series(1, len({w}) - 2), lambda i: array_to_string({w}[i:i + 2], ' ')))"
DOC = (
    f"""docs AS (
    SELECT doc_id, lang, source AS src, text, {tok("text")} AS w, CAST(regexp_extract(source, '(\\d+)', 1) AS INTEGER) % 2 = 0 AS even FROM documents
), marks AS (SELECT doc_id, max(quality) AS q, max(toxic) AS x FROM labels GROUP BY doc_id),
ev_docs AS (SELECT docs.*, q, x FROM docs LEFT JOIN marks USING (doc_id) WHERE even), od_docs AS (SELECT * FROM docs WHERE NOT even),
vals AS ("""
    + _slices([("headline", _join("w[1:8]")), ("digest", _join("w[1:40]")), ("content", _join("w")), ("tongue", "lang"), ("band", "CAST(len(w) // 50 AS VARCHAR)"), ("ISA-quality", "CASE q WHEN 1 THEN 'true' WHEN 0 THEN 'false' END"), ("ISA-toxic", "CASE x WHEN 1 THEN 'true' WHEN 0 THEN 'false' END")], "archive", "document", "A", "ev_docs", "doc_id")
    + " UNION ALL "
    + _slices([("title", _join("w[1:12]")), ("ending", _join("w[greatest(1, len(w) - 19):]")), ("body", _join("w[13:]")), ("language", "lang"), ("kb", "CAST(length(text) // 500 AS VARCHAR)")], "feed", "document", "F", "od_docs", "doc_id")
    + f"""), grams AS (SELECT doc_id, even, len(g) AS n, unnest(g) AS g FROM (SELECT doc_id, even, {GRAMS.format(w="w")} AS g FROM docs)),
truth AS (
    SELECT 'A' || a.doc_id AS l_id, 'F' || b.doc_id AS r_id FROM grams a JOIN grams b USING (g)
    WHERE a.even AND NOT b.even GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING count(*) >= 0.5 * (a.n + b.n - count(*))
)"""
)


def field(pattern: str) -> str:
    return rf"trim(regexp_replace(regexp_replace(regexp_replace(regexp_extract(html, '{pattern}', 1), '<[^>]*>', ' ', 'g'), '&[a-zA-Z#0-9]+;', ' ', 'g'), '\s+', ' ', 'g'))"


FIELD_SQL = ", ".join(f"{field(f'(?s)<{t}>(.*?)</{t}>')} AS {t}" for t in ("title", "h1", "article", "nav", "footer"))
PAGES = f"""pg AS (SELECT page_id, {FIELD_SQL}, regexp_extract(html, '<html lang="([^"]*)"', 1) AS lang, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages)"""
WEB = (
    PAGES
    + f""", docs AS (SELECT doc_id, lang, source AS src, {tok("text")} AS w FROM documents),
vals AS ("""
    + _slices([(a, f"nullif({a}, '')") for a in ("title", "h1", "article", "nav", "footer", "lang", "host")], "site", "page", "P", "pg", "page_id")
    + " UNION ALL "
    + _slices([("headline", _join("w[1:8]")), ("digest", _join("w[1:40]")), ("content", _join("w")), ("tail", _join("w[greatest(1, len(w) - 19):]")), ("tongue", "lang"), ("origin", "src")], "text", "document", "D", "docs", "doc_id")
    + f"""), pgrams AS (SELECT page_id, len(g) AS n, unnest(g) AS g FROM (SELECT page_id, {GRAMS.format(w="w")} AS g FROM (SELECT page_id, {tok("article")} AS w FROM pg))),
dgrams AS (SELECT doc_id, unnest(g) AS g FROM (SELECT doc_id, {GRAMS.format(w="w")} AS g FROM docs)),
truth AS (SELECT 'P' || page_id AS l_id, 'D' || doc_id AS r_id FROM pgrams JOIN dgrams USING (g) GROUP BY page_id, doc_id, n HAVING count(*) >= 0.8 * n)"""
)

TERMS = f""", terms AS MATERIALIZED (
    SELECT source, etype, entity_id, attr, term, count(*) AS tf
    FROM (SELECT source, etype, entity_id, attr, unnest({tok("value")}) AS term FROM vals) GROUP BY ALL
)"""
LINKS = """, attrs AS (SELECT DISTINCT source, attr, CASE WHEN attr IN ('placed', 'year', 'shipped') THEN 'date' ELSE 'text' END AS kind FROM terms),
links AS MATERIALIZED (
    SELECT CAST(row_number() OVER (ORDER BY a.source, a.attr, b.source, b.attr) AS INTEGER) AS link_id,
           a.source AS want_source, a.attr AS want_attr, b.source AS have_source, b.attr AS have_attr
    FROM attrs a JOIN attrs b ON a.kind = b.kind AND a.source <> b.source
)"""
WEIGHTS = """, rep_n AS (SELECT source, count(DISTINCT entity_id) AS n FROM vals GROUP BY source),
rep AS MATERIALIZED (
    SELECT source, attr FROM vals JOIN rep_n USING (source) WHERE attr NOT IN ('placed', 'year', 'shipped') GROUP BY source, attr, rep_n.n
    HAVING avg(strlen(value)) <= 100 AND count(DISTINCT value) / count(*) >= {MIN} AND count(DISTINCT entity_id) / rep_n.n > 0.3
), bag AS MATERIALIZED (SELECT source, entity_id, term, CAST(sum(tf) AS BIGINT) AS tf FROM terms JOIN rep USING (source, attr) GROUP BY ALL),
nall AS (SELECT CAST(count(*) AS DOUBLE) AS n_all FROM (SELECT DISTINCT source, entity_id FROM terms)),
dfs AS (SELECT term, count(*) AS df FROM bag GROUP BY term),
w AS MATERIALIZED (SELECT source, entity_id, term, df, tf * ln(n_all / df) AS w FROM bag JOIN dfs USING (term), nall)"""
COSINE = """, norms AS (SELECT source, entity_id, sqrt(sum(w * w)) AS norm FROM w GROUP BY ALL),
samp AS (SELECT entity_id FROM (SELECT DISTINCT entity_id FROM w WHERE source = '{L}') ORDER BY md5(entity_id), entity_id LIMIT 1000),
lw AS MATERIALIZED (SELECT entity_id AS l_id, term, w AS lw FROM w WHERE source = '{L}' AND w > 0 AND entity_id IN (SELECT entity_id FROM samp)),
rw AS MATERIALIZED (SELECT entity_id AS r_id, term, w AS rw FROM w WHERE source = '{R}' AND w > 0),
cosine AS MATERIALIZED (
    SELECT * FROM (
        SELECT l_id, r_id, round(dot / (a.norm * b.norm), 9) AS score
        FROM (SELECT l_id, r_id, sum(lw * rw) AS dot FROM lw JOIN rw USING (term) GROUP BY l_id, r_id)
        JOIN norms a ON a.entity_id = l_id AND a.source = '{L}' JOIN norms b ON b.entity_id = r_id AND b.source = '{R}'
    ) WHERE score >= 0.3
)"""
RANDOM = """, rl AS (SELECT entity_id AS l_id, row_number() OVER (ORDER BY md5(entity_id || 'rl'), entity_id) AS rn FROM (SELECT DISTINCT entity_id FROM w WHERE source = '{L}')),
rr AS (SELECT entity_id AS r_id, row_number() OVER (ORDER BY md5(entity_id || 'rr'), entity_id) AS rn FROM (SELECT DISTINCT entity_id FROM w WHERE source = '{R}')),
rnd AS (SELECT l_id, r_id FROM rl JOIN rr USING (rn) WHERE rn <= 100)"""
TWINS = """, cand AS MATERIALIZED (
    SELECT row_number() OVER (ORDER BY l_id, r_id) AS pair_id, l_id, r_id, max(score) AS score, min(origin) AS origin FROM (
        SELECT * FROM (SELECT l_id, r_id, score, 'cosine' AS origin FROM cosine ORDER BY score DESC, l_id, r_id LIMIT 100)
        UNION ALL SELECT l_id, r_id, 0.0, 'random' FROM rnd
    ) GROUP BY l_id, r_id
)"""
ENTROPY = """, per AS (SELECT source, attr, term, CAST(sum(tf) AS DOUBLE) AS tf FROM terms GROUP BY ALL),
tot AS (SELECT source, attr, sum(tf) AS n FROM per GROUP BY ALL),
entropy AS (SELECT source, attr, greatest(0.0, -sum(tf / n * log2(tf / n))) AS h FROM per JOIN tot USING (source, attr) GROUP BY ALL),
scaled AS MATERIALIZED (SELECT source, attr, h / (SELECT max(h) FROM entropy) AS h FROM entropy)"""


def shares(pairs: str, p: str, terms: str = "terms", links: str = "links", cosine: bool = False) -> str:
    """CTEs ending in {p}sh(pair_id, link_id, have_source, have_attr, share)."""
    ln, rn = ("{p}ls.norm * {p}rs.norm".format(p=p),) * 2 if cosine else (f"{p}ls.n", f"{p}rs.n")
    top = "dot" if cosine else "n"
    return f""", {p}lt AS MATERIALIZED (SELECT pair_id, attr AS l_attr, term, CAST(tf AS DOUBLE) AS ltf FROM {pairs} JOIN {terms} t ON t.entity_id = l_id AND t.source = '{{L}}'),
{p}rt AS MATERIALIZED (SELECT pair_id, attr AS r_attr, term, CAST(tf AS DOUBLE) AS rtf FROM {pairs} JOIN {terms} t ON t.entity_id = r_id AND t.source = '{{R}}'),
{p}ls AS (SELECT pair_id, l_attr, count(*) AS n, sqrt(sum(ltf * ltf)) AS norm FROM {p}lt GROUP BY ALL),
{p}rs AS (SELECT pair_id, r_attr, count(*) AS n, sqrt(sum(rtf * rtf)) AS norm FROM {p}rt GROUP BY ALL),
{p}met AS (SELECT pair_id, l_attr, r_attr, CAST(count(*) AS DOUBLE) AS n, sum(ltf * rtf) AS dot FROM {p}lt JOIN {p}rt USING (pair_id, term) GROUP BY ALL),
{p}both AS (
    SELECT m.pair_id, '{{L}}' AS want_source, m.l_attr AS want_attr, '{{R}}' AS have_source, m.r_attr AS have_attr, m.{top} / ({rn}) AS share
    FROM {p}met m JOIN {p}ls USING (pair_id, l_attr) JOIN {p}rs USING (pair_id, r_attr)
    UNION ALL
    SELECT m.pair_id, '{{R}}', m.r_attr, '{{L}}', m.l_attr, m.{top} / ({ln})
    FROM {p}met m JOIN {p}ls USING (pair_id, l_attr) JOIN {p}rs USING (pair_id, r_attr)
), {p}sh AS MATERIALIZED (SELECT pair_id, link_id, have_source, have_attr, share FROM {p}both JOIN {links} USING (want_source, want_attr, have_source, have_attr))"""


EVIDENCE = shares("cand", "e") + ", ev AS MATERIALIZED (SELECT pair_id, link_id, share * h AS s FROM esh JOIN scaled ON source = have_source AND attr = have_attr WHERE share * h > 0)"


def rounds(n: int = ROUNDS, ev: str = "ev", act: str = "{x}") -> str:
    """Alternating sums from 0.5, each half round rescaled by its maximum."""
    out = f", c0 AS MATERIALIZED (SELECT DISTINCT link_id, 0.5 AS c FROM {ev})"
    for i in range(1, n + 1):
        d = act.format(x="x / max(x) OVER ()")
        out += f""", d{i} AS MATERIALIZED (SELECT pair_id, {d} AS d FROM (SELECT pair_id, sum(s * c) AS x FROM {ev} JOIN c{i - 1} USING (link_id) GROUP BY pair_id)),
c{i} AS MATERIALIZED (SELECT link_id, {d} AS c FROM (SELECT link_id, sum(s * d) AS x FROM {ev} JOIN d{i} USING (pair_id) GROUP BY link_id))"""
    return out + f""", belief_links AS MATERIALIZED (SELECT link_id, c FROM c{n}),
rawd AS MATERIALIZED (SELECT pair_id, sum(s * c) AS x FROM {ev} JOIN belief_links USING (link_id) GROUP BY pair_id),
belief_twins AS MATERIALIZED (SELECT pair_id, x / (SELECT max(x) FROM rawd) AS d FROM rawd)"""


def means(n: int = MEANS) -> str:
    out = ", m0 AS MATERIALIZED (SELECT max(d) AS a, min(d) AS b FROM belief_twins)"
    for i in range(1, n + 1):
        out += f""", m{i} AS MATERIALIZED (SELECT coalesce(avg(d) FILTER (WHERE abs(d - a) <= abs(d - b)), max(a)) AS a, coalesce(avg(d) FILTER (WHERE abs(d - a) > abs(d - b)), max(b)) AS b FROM belief_twins, m{i - 1})"""
    return out + f", means AS MATERIALIZED (SELECT a AS hi, b AS lo, (a + b) / 2 AS threshold FROM m{n})"


EXPAND = (
    """, more AS MATERIALIZED (
    SELECT row_number() OVER (ORDER BY l_id, r_id) AS pair_id, l_id, r_id, score FROM cosine ANTI JOIN cand USING (l_id, r_id)
)"""
    + shares("more", "x")
    + """, xd AS (SELECT pair_id, sum(share * h * c) / (SELECT max(x) FROM rawd) AS d FROM xsh JOIN scaled ON source = have_source AND attr = have_attr JOIN belief_links USING (link_id) GROUP BY pair_id),
expanded AS MATERIALIZED (SELECT l_id, r_id, d FROM more JOIN xd USING (pair_id), means WHERE d > threshold ORDER BY score DESC, l_id, r_id LIMIT 200),
confirmed AS MATERIALIZED (
    SELECT row_number() OVER (ORDER BY l_id, r_id) AS pair_id, l_id, r_id FROM (
        SELECT l_id, r_id FROM cand JOIN belief_twins USING (pair_id), means WHERE d > threshold
        UNION SELECT l_id, r_id FROM expanded
    )
)"""
)
ALL_TWINS = (
    COSINE.replace(" LIMIT 1000", "").replace("norms", "all_norms").replace("samp", "all_left").replace("lw AS M", "all_lw AS M").replace("FROM lw", "FROM all_lw").replace("rw AS M", "all_rw AS M").replace("JOIN rw", "JOIN all_rw").replace("cosine AS", "all_cosine AS")
    + ", all_pairs AS MATERIALIZED (SELECT row_number() OVER (ORDER BY l_id, r_id) AS pair_id, l_id, r_id FROM all_cosine)"
    + shares("all_pairs", "y")
    + """, yd AS (SELECT pair_id, sum(share * h * c) / (SELECT max(x) FROM rawd) AS d FROM ysh JOIN scaled ON source = have_source AND attr = have_attr JOIN belief_links USING (link_id) GROUP BY pair_id),
all_twins AS (SELECT l_id, r_id, d FROM all_pairs JOIN yd USING (pair_id), means WHERE d > threshold)"""
)
TRANSFER = (
    shares("confirmed", "t")
    + """, tp AS MATERIALIZED (
    SELECT link_id, coalesce(total, 0) / (SELECT count(*) FROM confirmed) AS p, coalesce(n, 0) AS support
    FROM links LEFT JOIN (SELECT link_id, sum(share) AS total, count(*) AS n FROM tsh GROUP BY link_id) USING (link_id)
), report AS MATERIALIZED (SELECT want_source, want_attr, have_attr, c, p FROM links JOIN belief_links USING (link_id) JOIN tp USING (link_id)),
transfer AS MATERIALIZED (SELECT want_attr, have_attr, p FROM report WHERE want_source = '{L}' AND c > 0.05)"""
)


def asks(attrs: tuple[str, ...], entities: int = 143, most: int = 3, subsets: list | None = None) -> str:
    from itertools import combinations

    subsets = subsets or [s for n in range(1, len(attrs) + 1) for s in combinations(attrs, n)]
    shape = ", ".join(f"({t}, {n}, '{a}')" for t, s in enumerate(subsets) for n in range(1, most + 1) for a in s)
    names = ", ".join(f"'{a}'" for a in attrs)
    return f""", picked AS MATERIALIZED (
    SELECT l_id, intended_id, row_number() OVER (ORDER BY md5(l_id), l_id) AS e FROM (
        SELECT l_id, min(r_id) AS intended_id FROM truth WHERE substr(md5(l_id), 1, 1) >= '8' GROUP BY l_id
    ) ORDER BY md5(l_id), l_id LIMIT {entities}
), pick AS (
    SELECT e, intended_id, attr, term, row_number() OVER (PARTITION BY e, attr ORDER BY md5(entity_id || '|' || attr || '|' || term), term) AS r
    FROM terms JOIN picked ON entity_id = l_id WHERE source = '{{L}}' AND attr IN ({names})
), shape(t, n_terms, attr) AS (VALUES {shape}),
asks AS MATERIALIZED (
    SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY attr, term) AS pred_idx, attr, term, intended_id, n_terms
    FROM (SELECT ((e - 1) * {len(subsets)} + t) * {most} + n_terms AS query_id, attr, term, intended_id, n_terms FROM pick JOIN shape USING (attr) WHERE r <= n_terms)
)"""


def onepass(workload: str = "asks", transfer: str = "transfer", terms: str = "rterms", identity: bool = False, soft: float | None = None, out: str = "answers", top: int | None = 100, wide_from: str = "") -> str:
    own = f" UNION ALL SELECT query_id, pred_idx, attr, term, 1.0 FROM {workload}" if identity else ""
    score, keep = ("product(p)", "WHERE met = k") if soft is None else (f"product(p) * power({soft}, max(k) - count(*))", "")
    body = f"""SELECT query_id, entity_id, round(p, 9) AS p FROM (
        SELECT query_id, entity_id, {score} AS p, count(*) AS met, max(k) AS k FROM (
            SELECT query_id, entity_id, pred_idx, max(p) AS p FROM {out}_wide JOIN {terms} USING (attr, term) GROUP BY ALL
        ) JOIN {out}_need USING (query_id) GROUP BY query_id, entity_id
    ) {keep}"""
    cut = f"WHERE rank <= {top}" if top else ""
    return f""", {out}_wide AS MATERIALIZED (
    SELECT query_id, pred_idx, have_attr AS attr, term, p FROM {workload} JOIN {wide_from or transfer} {transfer if wide_from else ""} ON attr = want_attr{own}
), {out}_need AS (SELECT query_id, count(DISTINCT pred_idx) AS k FROM {workload} GROUP BY query_id),
{out} AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY p DESC, entity_id) AS rank FROM ({body})) {cut})"""


RTERMS = ", rterms AS MATERIALIZED (SELECT entity_id, attr, term, tf FROM terms WHERE source = '{R}')"
KEYWORD = """, kbag AS (SELECT entity_id, term, sum(tf) AS tf FROM rterms GROUP BY ALL),
kidf AS (SELECT term, ln((SELECT count(DISTINCT entity_id) FROM rterms) / CAST(count(*) AS DOUBLE)) AS idf FROM kbag GROUP BY term),
kw AS MATERIALIZED (SELECT entity_id, term, tf * idf AS w FROM kbag JOIN kidf USING (term)),
knorm AS (SELECT entity_id, sqrt(sum(w * w)) AS norm FROM kw GROUP BY ALL),
kq AS MATERIALIZED (SELECT query_id, term, count(*) * max(idf) AS qw FROM asks JOIN kidf USING (term) GROUP BY ALL),
kqn AS (SELECT query_id, sqrt(sum(qw * qw)) AS qnorm FROM kq GROUP BY ALL),
kanswers AS MATERIALIZED (
    SELECT * FROM (
        SELECT query_id, entity_id, p, row_number() OVER (PARTITION BY query_id ORDER BY p DESC, entity_id) AS rank FROM (
            SELECT query_id, entity_id, round(dot / (norm * qnorm), 9) AS p
            FROM (SELECT query_id, entity_id, sum(w * qw) AS dot FROM kw JOIN kq USING (term) GROUP BY ALL) JOIN knorm USING (entity_id) JOIN kqn USING (query_id)
            WHERE norm > 0 AND qnorm > 0
        )
    ) WHERE rank <= 100
)"""

PARTY = """vals AS (
    SELECT 'ledger' AS source, 'customer' AS etype, 'LC' || c_custkey AS entity_id, unnest(['name', 'market', 'country']) AS attr, unnest([c_name, c_mktsegment, n_name]) AS value FROM customer JOIN nation ON c_nationkey = n_nationkey
    UNION ALL SELECT 'ledger', 'supplier', 'LS' || s_suppkey, unnest(['name', 'country']), unnest([s_name, n_name]) FROM supplier JOIN nation ON s_nationkey = n_nationkey
    UNION ALL SELECT 'shop', 'customer', 'SC' || c_custkey, unnest(['label', 'segment', 'home']), unnest([c_name, c_mktsegment, n_name]) FROM customer JOIN nation ON c_nationkey = n_nationkey
    UNION ALL SELECT 'shop', 'supplier', 'SS' || s_suppkey, unnest(['label', 'home']), unnest([s_name, n_name]) FROM supplier JOIN nation ON s_nationkey = n_nationkey
), truth AS (SELECT 'LC' || c_custkey AS l_id, 'SC' || c_custkey AS r_id FROM customer UNION ALL SELECT 'LS' || s_suppkey, 'SS' || s_suppkey FROM supplier)"""
CATALOG = {"PARTY": (PARTY, "ledger", "shop"), "ORD": (ORD, "ledger", "shop"), "DOC": (DOC, "archive", "feed"), "WEB": (WEB, "site", "text")}
PREP = LINKS + WEIGHTS + COSINE + RANDOM + TWINS + ENTROPY + EVIDENCE
LEARN = PREP + rounds() + means()
FULL = LEARN + EXPAND + TRANSFER


def sql(name: str, steps: str, select: str) -> str:
    base, left, right = CATALOG[name]
    whole = "WITH " + base + TERMS + steps + "\n" + select
    return whole.replace("'{L}'", f"'{left}'").replace("'{R}'", f"'{right}'").replace("{MIN}", "0.002" if name == "ORD" else "0.05")
