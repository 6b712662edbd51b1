"""Every method, variant, baseline, measure and workload as a query, with its SQL beside it."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from laxfield import oracles as O
from laxfield.operators import candidates as C
from laxfield.operators import measures as M
from laxfield.operators import model
from laxfield.operators import quantify as Q
from laxfield.operators import reinforce as R
from laxfield.operators import search as S
from laxfield.operators import similarity as E
from laxfield.plans.ask import Ask, Contains, parse_ask
from laxfield.plans.execute import Engine
from laxfield.plans.lattice import VariantLattice
from laxfield.sources.catalogs import DATES, count_links, load, order_base, order_links, page_fields, party_values
from laxfield.sources.index import scratch
from laxfield.workloads import ASK_ATTRS, compare_search, five_asks, local, run_of, sweep

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


def r6(c: str) -> F.Column:
    return F.round(F.col(c), 6).alias(c)


def _p6() -> F.Column:
    """Scores already rounded to nine places, so a tie in the tenth is broken the same way by every engine."""
    return F.round(F.col("p") + 1e-11, 6).alias("p")


# representation


@query(O.sql("DOC", "", "SELECT * FROM terms"))
def terms_documents(spark, d):
    return run_of(spark, d, "DOC").catalog.terms


@query(O.sql("ORD", "", "SELECT * FROM terms"))
def terms_orders(spark, d):
    return run_of(spark, d).catalog.terms


@query("SELECT CAST(c_custkey AS VARCHAR) AS entity_id, 'ISA-' || m AS attr, CASE WHEN c_mktsegment = m THEN 'true' ELSE 'false' END AS term FROM customer, (SELECT DISTINCT c_mktsegment AS m FROM customer)")
def isa_segment(spark, d):
    return model.pivot_category(load(spark, d, "customer"), "c_custkey", "c_mktsegment")


_LINKS_SQL = """
lk AS MATERIALIZED (
    SELECT DISTINCT 'ledger' AS source, 'L' || k AS entity_id, 'buys' AS rel, 'customer' AS target_etype, 'LC' || ck AS target_id FROM oh WHERE k % 10 < 6
    UNION SELECT 'ledger', 'L' || k, 'sold_by', 'supplier', 'LS' || sk FROM ol WHERE k % 10 < 6
    UNION SELECT 'shop', 'S' || k, 'for_party', 'customer', 'SC' || ck FROM oh WHERE k % 10 >= 4
    UNION SELECT 'shop', 'S' || k, 'from', 'supplier', 'SS' || sk FROM ol WHERE k % 10 >= 4
)"""
_OL = "ol AS (SELECT DISTINCT l_orderkey AS k, l_suppkey AS sk FROM lineitem), oh AS (SELECT o_orderkey AS k, o_custkey AS ck FROM orders WHERE o_orderkey IN (SELECT k FROM ol)), "
_PARTY = f"""
pvals AS (
    SELECT 'ledger' AS source, 'customer' AS etype, 'LC' || c_custkey AS entity_id, unnest(['name', 'market', 'country']) AS attr, unnest([c_name, c_mktsegment, n_name]) AS value FROM customer JOIN nation ON c_nationkey = n_nationkey
    UNION ALL SELECT 'ledger', 'supplier', 'LS' || s_suppkey, unnest(['name', 'country']), unnest([s_name, n_name]) FROM supplier JOIN nation ON s_nationkey = n_nationkey
    UNION ALL SELECT 'shop', 'customer', 'SC' || c_custkey, unnest(['label', 'segment', 'home']), unnest([c_name, c_mktsegment, n_name]) FROM customer JOIN nation ON c_nationkey = n_nationkey
    UNION ALL SELECT 'shop', 'supplier', 'SS' || s_suppkey, unnest(['label', 'home']), unnest([s_name, n_name]) FROM supplier JOIN nation ON s_nationkey = n_nationkey
), pterms AS MATERIALIZED (SELECT source, etype, entity_id, attr, term, count(*) AS tf FROM (SELECT source, etype, entity_id, attr, unnest({O.tok("value")}) AS term FROM pvals) GROUP BY ALL)"""
_RELTERMS = """
relterms AS MATERIALIZED (SELECT lk.source, 'order' AS etype, lk.entity_id, rel AS attr, term, count(*) AS tf FROM lk JOIN (SELECT DISTINCT entity_id, etype, term FROM pterms) p ON p.entity_id = target_id AND p.etype = target_etype GROUP BY ALL)"""


@query("WITH " + _OL + _LINKS_SQL.strip() + " SELECT source, 'order' AS etype, entity_id, rel, target_etype, target_id FROM lk")
def links_orders(spark, d):
    return order_links(spark, d)


@query("WITH " + _OL + _LINKS_SQL.strip() + "," + _PARTY + "," + _RELTERMS + " SELECT * FROM relterms")
def relation_terms(spark, d):
    return model.relation_terms(order_links(spark, d), model.to_terms(party_values(spark, d)))


_STATS = """, n AS (SELECT source, count(DISTINCT entity_id) AS n_entities FROM vals GROUP BY source),
stats AS (
    SELECT source, attr, n_entities, round(count(DISTINCT entity_id) / n_entities, 6) AS fill, count(DISTINCT value) AS n_values,
           round(count(DISTINCT value) / count(*), 6) AS selectivity, round(avg(strlen(value)), 6) AS avg_bytes
    FROM vals JOIN n USING (source) GROUP BY source, attr, n_entities
)"""


@query(O.sql("ORD", _STATS, "SELECT * FROM stats"))
def attr_stats(spark, d):
    return model.attr_stats(run_of(spark, d).catalog.values)


@query(O.sql("ORD", _STATS, "SELECT source, attr FROM stats WHERE attr NOT IN ('placed', 'year', 'shipped') AND avg_bytes <= 100 AND selectivity >= 0.05 AND fill > 0.3"))
def representative_attrs(spark, d):
    return model.representative(model.attr_stats(run_of(spark, d).catalog.values), DATES)


# candidates


@query(O.sql("ORD", O.LINKS, "SELECT * FROM links"))
def link_candidates(spark, d):
    return run_of(spark, d).links


@query(O.sql("WEB", "", """, a AS (SELECT DISTINCT attr FROM terms WHERE source = 'site')
SELECT CAST(row_number() OVER (ORDER BY x.attr, y.attr) AS INTEGER) AS link_id, 'site' AS want_source, x.attr AS want_attr, 'site' AS have_source, y.attr AS have_attr FROM a x JOIN a y ON x.attr <> y.attr"""))
def links_within_pages(spark, d):
    return C.link_candidates(run_of(spark, d, "WEB").words.filter("source = 'site'"), scope="within")


@query(O.sql("DOC", O.WEIGHTS, "SELECT source, entity_id, term, df, round(w, 6) AS w FROM w"))
def tfidf_terms(spark, d):
    return run_of(spark, d, "DOC").weights.select("source", "entity_id", "term", "df", r6("w"))


@query(O.sql("ORD", O.WEIGHTS + O.COSINE, "SELECT l_id, r_id, round(score, 6) AS score FROM cosine"))
def cosine_pairs(spark, d):
    return run_of(spark, d).cosine.select("l_id", "r_id", r6("score"))


@query(O.sql("ORD", O.WEIGHTS + O.COSINE + O.RANDOM + O.TWINS, "SELECT pair_id, l_id, r_id, round(score, 6) AS score, origin FROM cand"))
def twin_candidates(spark, d):
    return run_of(spark, d).twins.select("pair_id", "l_id", "r_id", r6("score"), "origin")


@query(O.sql("ORD", O.WEIGHTS + O.RANDOM, "SELECT l_id, r_id FROM rnd"))
def random_pairs(spark, d):
    run = run_of(spark, d)
    return C.random_pairs(run.weights, run.left, run.right, 100)


@query(O.sql("DOC", """, t AS MATERIALIZED (SELECT DISTINCT source, entity_id, term FROM terms), sz AS (SELECT source, entity_id, count(*) AS n FROM t GROUP BY ALL),
met AS (SELECT a.entity_id AS l_id, b.entity_id AS r_id, count(*) AS c FROM t a JOIN t b USING (term) WHERE a.source = '{L}' AND b.source = '{R}' GROUP BY ALL)""",
    "SELECT l_id, r_id, round(c / (a.n + b.n - c), 6) AS jaccard FROM met JOIN sz a ON a.entity_id = l_id AND a.source = '{L}' JOIN sz b ON b.entity_id = r_id AND b.source = '{R}' WHERE c / (a.n + b.n - c) >= 0.8"))
def minhash_pairs(spark, d):
    """At 0.8 a pair is missed with a probability of 1e-10, so the brute-force SQL has the same rows."""
    run = run_of(spark, d, "DOC")
    return C.minhash_pairs(run.terms, run.left, run.right, least=0.8, sets=run.catalog.word_sets).select("l_id", "r_id", r6("jaccard"))


# similarity


@query(O.sql("DOC", O.LINKS + O.WEIGHTS + O.COSINE + O.RANDOM + O.TWINS + O.shares("cand", "e"), "SELECT pair_id, link_id, round(share, 6) AS share FROM esh"))
def overlap_share(spark, d):
    run = run_of(spark, d, "DOC")
    return E.shares(run.twins, run.links, run.terms_of(run.twins), run.left, run.right).select("pair_id", "link_id", r6("share"))


@query(O.sql("ORD", O.ENTROPY, "SELECT source, attr, round(h, 6) AS h FROM entropy"))
def attr_entropy(spark, d):
    return E.attr_entropy(run_of(spark, d).words).select("source", "attr", r6("h"))


@query(O.sql("DOC", """, n AS (SELECT source, attr, count(DISTINCT entity_id) AS n FROM terms GROUP BY ALL), q AS (SELECT source, attr, term, count(DISTINCT entity_id) / n AS p FROM terms JOIN n USING (source, attr) GROUP BY source, attr, term, n)""",
    "SELECT source, attr, round(avg(CASE WHEN p < 1 THEN -(p * log2(p) + (1 - p) * log2(1 - p)) ELSE 0 END), 6) AS h FROM q GROUP BY ALL"))
def attr_entropy_membership(spark, d):
    return E.attr_entropy(run_of(spark, d, "DOC").terms, "membership").select("source", "attr", r6("h"))


_EV = "SELECT pair_id, link_id, round(s, 6) AS s FROM ev"


@query(O.sql("ORD", O.PREP, _EV))
def evidence_orders(spark, d):
    return run_of(spark, d).evidence.select("pair_id", "link_id", r6("s"))


@query(O.sql("DOC", O.PREP, _EV))
def evidence_documents(spark, d):
    return run_of(spark, d, "DOC").evidence.select("pair_id", "link_id", r6("s"))


@query(O.sql("WEB", O.PREP, _EV))
def evidence_pages(spark, d):
    return run_of(spark, d, "WEB").evidence.select("pair_id", "link_id", r6("s"))


@query(O.sql("DOC", O.LINKS + O.WEIGHTS + O.COSINE + O.RANDOM + O.TWINS + O.shares("cand", "e", cosine=True), "SELECT pair_id, link_id, round(share, 6) AS s FROM esh"))
def evidence_cosine(spark, d):
    return run_of(spark, d, "DOC").evidence_of(run_of(spark, d, "DOC").twins, measure="cosine").select("pair_id", "link_id", r6("s"))


_REL = "," + _OL + _LINKS_SQL.strip() + "," + _PARTY + "," + _RELTERMS
_RLINKS = """, rattrs AS (SELECT DISTINCT source, attr FROM relterms), rlinks AS MATERIALIZED (
    SELECT CAST(1000 + row_number() OVER (ORDER BY a.source, a.attr, b.source, b.attr) AS INTEGER) AS link_id, a.source AS want_source, a.attr AS want_attr, b.source AS have_source, b.attr AS have_attr
    FROM rattrs a JOIN rattrs b ON a.source <> b.source
), rtot AS (SELECT source, attr, sum(tf) AS n FROM relterms GROUP BY ALL),
rper AS (SELECT source, attr, term, CAST(sum(tf) AS DOUBLE) AS tf FROM relterms GROUP BY ALL),
rentropy AS (SELECT source, attr, -sum(tf / n * log2(tf / n)) AS h FROM rper JOIN rtot USING (source, attr) GROUP BY ALL),
rscaled AS (SELECT source, attr, h / (SELECT max(h) FROM rentropy) AS h FROM rentropy)""" + O.shares("cand", "r", "relterms", "rlinks") + ", rev AS MATERIALIZED (SELECT pair_id, link_id, share * h AS s FROM rsh JOIN rscaled ON source = have_source AND attr = have_attr WHERE share * h > 0)"


def _relation_evidence(spark, d):
    run = run_of(spark, d)
    ids = run.twins.select(F.col("l_id").alias("entity_id")).union(run.twins.select("r_id"))
    party = model.to_terms(party_values(spark, d))
    held = party.select(F.col("entity_id").alias("target_id"), F.col("etype").alias("target_etype"), "term").distinct()
    words = count_links(spark, d).join(held, ["target_etype", "target_id"]).select("source", F.col("rel").alias("attr"), "term", F.col("n").alias("tf"))
    entropy = local(E.attr_entropy(words, "scaled"))  # of all orders; terms are those of the candidates alone
    links = C.link_candidates(entropy).withColumn("link_id", F.col("link_id") + 1000)
    return E.evidence(run.twins, local(links), model.relation_terms(order_links(spark, d, ids), party), run.left, run.right, entropy)


@query(O.sql("ORD", O.PREP + _REL + _RLINKS, "SELECT pair_id, link_id, round(s, 6) AS s FROM rev"))
def evidence_relations(spark, d):
    return _relation_evidence(spark, d).select("pair_id", "link_id", r6("s"))


# reinforcement


def _belief_links(run: str = "ORD"):
    def f(spark, d):
        b = run_of(spark, d, run).beliefs
        return spark.createDataFrame([(k, round(v, 6)) for k, v in b.links.items() if v > 1e-4], "link_id int, c double")

    return f


_CL = "SELECT link_id, round(c, 6) AS c FROM belief_links WHERE c > 1e-4"


@query(O.sql("ORD", O.LEARN, _CL))
def reinforce_links(spark, d):
    return _belief_links()(spark, d)


@query(O.sql("ORD", O.LEARN, "SELECT pair_id, round(d, 6) AS d FROM belief_twins"))
def reinforce_twins(spark, d):
    return run_of(spark, d).beliefs.twins.select("pair_id", r6("d"))


@query(O.sql("DOC", O.LEARN, _CL))
def reinforce_distributed(spark, d):
    b = R.reinforce(run_of(spark, d, "DOC").evidence, engine="distributed", max_iter=40, tol=1e-9)
    return spark.createDataFrame([(k, round(v, 6)) for k, v in b.links.items() if v > 1e-4], "link_id int, c double")


@query(O.sql("ORD", O.PREP, "SELECT x.link_id AS a, y.link_id AS b, round(sum(x.s * y.s), 6) AS g FROM ev x JOIN ev y USING (pair_id) GROUP BY x.link_id, y.link_id"))
def gram_matrix(spark, d):
    return R.gram_matrix(run_of(spark, d).evidence).select("a", "b", r6("g"))


def _sigmoid(n: int = 12) -> str:
    return O.rounds(n, act="1 / (1 + exp(-10.0 * ({x} - 0.5)))")


@query(O.sql("DOC", O.PREP + _sigmoid(), "SELECT link_id, round(c, 5) AS c FROM belief_links"))
def reinforce_sigmoid(spark, d):
    b = R.reinforce(run_of(spark, d, "DOC").evidence, engine="distributed", activation=R.Sigmoid(), max_iter=12, tol=0.0)
    return spark.createDataFrame([(k, round(v, 5)) for k, v in b.links.items()], "link_id int, c double")


@query(O.sql("DOC", O.PREP + O.rounds(1), "SELECT pair_id, round(d, 6) AS d FROM d1"))
def reinforce_single_round(spark, d):
    """The baseline without iteration: twins scored with equal links."""
    ev = run_of(spark, d, "DOC").evidence
    ids = {r[0]: 0.5 for r in ev.select("link_id").distinct().collect()}
    return R.score_twins(ev, ids)[0].select("pair_id", r6("d"))


def _hard(n: int = 12) -> str:
    out = ", e0 AS MATERIALIZED (SELECT DISTINCT pair_id, link_id FROM ev WHERE s > 0.05), l0 AS MATERIALIZED (SELECT DISTINCT link_id FROM e0)"
    for i in range(1, n + 1):
        out += f""", t{i} AS MATERIALIZED (SELECT pair_id FROM e0 JOIN l{i - 1} USING (link_id) GROUP BY pair_id HAVING count(*) >= 2),
l{i} AS MATERIALIZED (SELECT link_id FROM e0 JOIN l{i - 1} USING (link_id) JOIN t{i} USING (pair_id) GROUP BY link_id HAVING count(*) >= 0.5 * (SELECT count(*) FROM t{i}))"""
    return out


@query(O.sql("DOC", O.PREP + _hard(), "SELECT 'link' AS kind, CAST(link_id AS BIGINT) AS id FROM l12 UNION ALL SELECT 'twin', pair_id FROM e0 JOIN l12 USING (link_id) GROUP BY pair_id HAVING count(*) >= 2"))
def reinforce_hard(spark, d):
    links, twins = R.reinforce_hard(run_of(spark, d, "DOC").evidence, 0.05)
    return spark.createDataFrame([("link", k) for k in links], "kind string, id long").unionByName(twins.select(F.lit("twin").alias("kind"), F.col("pair_id").alias("id")))


@query(O.sql("ORD", O.PREP + _REL + _RLINKS + ", mixed AS MATERIALIZED (SELECT * FROM ev UNION ALL SELECT * FROM rev)" + O.rounds(ev="mixed"), _CL))
def reinforce_mixed(spark, d):
    both = run_of(spark, d).evidence.unionByName(_relation_evidence(spark, d))
    return spark.createDataFrame([(k, round(v, 6)) for k, v in R.reinforce(both).links.items() if v > 1e-4], "link_id int, c double")


_PRIORITIES = """WITH ev AS MATERIALIZED (
    SELECT pair_id, link_id, n / sum(n) OVER (PARTITION BY pair_id) AS s
    FROM (SELECT o_custkey AS pair_id, CAST(substr(o_orderpriority, 1, 1) AS INTEGER) AS link_id, count(*) AS n FROM orders GROUP BY ALL)
)"""


@query(_PRIORITIES + O.rounds() + " SELECT 'link' AS kind, CAST(link_id AS BIGINT) AS id, round(c, 6) AS belief FROM belief_links UNION ALL SELECT 'twin', CAST(pair_id AS BIGINT), round(d, 6) FROM belief_twins")
def worked_reinforce(spark, d):
    """The iteration worked on one table: customers stand for pairs, the priorities of orders for links, shares of a customer's orders for evidence."""
    n = load(spark, d, "orders").groupBy(F.col("o_custkey").alias("pair_id"), F.substring("o_orderpriority", 1, 1).cast("int").alias("link_id")).agg(F.count(F.lit(1)).alias("n"))
    b = R.reinforce(n.select("pair_id", "link_id", (F.col("n") / F.sum("n").over(Window.partitionBy("pair_id"))).alias("s")))
    links = spark.createDataFrame([("link", k, round(v, 6)) for k, v in b.links.items()], "kind string, id long, belief double")
    return links.unionByName(b.twins.select(F.lit("twin").alias("kind"), F.col("pair_id").cast("long").alias("id"), F.round("d", 6).alias("belief")))


# threshold and quantification


@query(O.sql("ORD", O.LEARN, "SELECT round(hi, 6) AS hi, round(lo, 6) AS lo, round(threshold, 6) AS threshold FROM means"))
def two_means(spark, d):
    return spark.createDataFrame([tuple(round(x, 6) for x in run_of(spark, d).threshold)], "hi double, lo double, threshold double")


@query(O.sql("DOC", O.LEARN, "SELECT l_id, r_id, round(d, 6) AS d FROM cand JOIN belief_twins USING (pair_id), means WHERE d > threshold"))
def sample_twins(spark, d):
    run = run_of(spark, d, "DOC")
    return run.twins.join(Q.sample_twins(run.beliefs.twins, run.threshold[2]), "pair_id").select("l_id", "r_id", r6("d"))


@query(O.sql("ORD", O.LEARN + O.EXPAND, "SELECT l_id, r_id, round(d, 6) AS d FROM expanded"))
def expand_twins(spark, d):
    return run_of(spark, d).expanded.select("l_id", "r_id", r6("d"))


@query(O.sql("ORD", O.FULL, "SELECT link_id, round(p, 6) AS p, support FROM tp"))
def transfer_attr(spark, d):
    return run_of(spark, d).transfer_by_link.select("link_id", r6("p"), "support")


_NULLS = """, filled AS (SELECT DISTINCT pair_id, source, attr FROM confirmed JOIN terms ON (entity_id = l_id AND source = '{L}') OR (entity_id = r_id AND source = '{R}')),
n AS (SELECT pair_id, link_id FROM filled w JOIN links ON w.source = want_source AND w.attr = want_attr JOIN filled h USING (pair_id) WHERE h.source = have_source AND h.attr = have_attr)
SELECT link_id, round(coalesce(total, 0) / n, 6) AS p, coalesce(support, 0) AS support
FROM (SELECT link_id, count(*) AS n FROM n GROUP BY link_id) LEFT JOIN (SELECT link_id, sum(share) AS total, count(*) AS support FROM tsh GROUP BY link_id) USING (link_id)"""


@query(O.sql("DOC", O.FULL, _NULLS))
def transfer_both_present(spark, d):
    run = run_of(spark, d, "DOC")
    return Q.transfer_attr(run.confirmed, run.links, run.terms_of(run.confirmed), run.left, run.right, "both_present").select("link_id", r6("p"), "support")


_OB = ", ob AS MATERIALIZED (" + O.sql("PARTY", O.LEARN + O.ALL_TWINS, "SELECT l_id, r_id, d FROM all_twins") + ")"


def _ob_twins(spark, d) -> DataFrame:
    """Twins among the customers and suppliers that orders lead to, by a run of their own, found before the orders."""
    return run_of(spark, d, "PARTY").all_twins


def _rel_transfer(pairs: str) -> str:
    return f""", rl_ AS (SELECT pair_id, rel AS want_rel, target_id AS lt FROM {pairs} JOIN lk ON entity_id = l_id AND source = '{{L}}'),
rr_ AS MATERIALIZED (SELECT pair_id, rel AS have_rel, target_id AS rt FROM {pairs} JOIN lk ON entity_id = r_id AND source = '{{R}}'),
rsz AS (SELECT pair_id, have_rel, count(DISTINCT rt) AS m FROM rr_ GROUP BY ALL),
rmet AS (SELECT pair_id, want_rel, have_rel, count(DISTINCT rt) AS n FROM rr_ JOIN (SELECT l_id AS lt, r_id AS rt FROM ob) USING (rt) JOIN rl_ USING (pair_id, lt) GROUP BY ALL),
relp AS MATERIALIZED (SELECT want_rel, have_rel, sum(n / m) / (SELECT count(*) FROM {pairs}) AS p FROM rmet JOIN rsz USING (pair_id, have_rel) GROUP BY ALL)"""


@query(O.sql("ORD", O.FULL + _REL + _OB + _rel_transfer("confirmed"), "SELECT want_rel, have_rel, round(p, 6) AS p FROM relp"))
def transfer_rel(spark, d):
    run = run_of(spark, d)
    return Q.transfer_rel(run.confirmed, order_links(spark, d), _ob_twins(spark, d), run.left, run.right).select("want_rel", "have_rel", r6("p"))


_TRAIN = ", trained AS MATERIALIZED (SELECT row_number() OVER (ORDER BY l_id) AS pair_id, l_id, r_id FROM truth WHERE substr(md5(l_id), 1, 1) < '8')"


def _train_truth(run) -> DataFrame:
    from laxfield.workloads import half

    t = run.truth.filter(half("l_id") == "train")
    return t.select(F.xxhash64("l_id").alias("pair_id"), "l_id", "r_id")


@query(O.sql("ORD", _TRAIN + _REL + _OB + _rel_transfer("trained"), "SELECT want_rel, have_rel, round(p, 6) AS p FROM relp"))
def ord_relations(spark, d):
    run = run_of(spark, d)
    return Q.transfer_rel(_train_truth(run), order_links(spark, d), _ob_twins(spark, d), run.left, run.right).select("want_rel", "have_rel", r6("p"))


def _cooccur(where: str) -> str:
    return f""", t AS MATERIALIZED (SELECT DISTINCT source, entity_id, attr, term FROM terms WHERE {where}),
sz AS (SELECT source, entity_id, attr, count(*) AS m FROM t GROUP BY ALL),
met AS (SELECT w.source, w.entity_id, w.attr AS want_attr, h.attr AS have_attr, count(*) AS n FROM t w JOIN t h ON w.source = h.source AND w.entity_id = h.entity_id AND w.term = h.term AND w.attr <> h.attr GROUP BY ALL)
SELECT want_attr, have_attr, round(avg(coalesce(n / m, 0)), 6) AS p, count(*) AS support
FROM (SELECT a.source, a.entity_id, b.attr AS want_attr, a.attr AS have_attr, a.m FROM sz a JOIN sz b ON a.source = b.source AND a.entity_id = b.entity_id AND a.attr <> b.attr) LEFT JOIN met USING (source, entity_id, want_attr, have_attr) GROUP BY want_attr, have_attr"""


@query(O.sql("WEB", "", _cooccur("source = 'site'")))
def transfer_cooccur_pages(spark, d):
    return Q.transfer_cooccur(run_of(spark, d, "WEB").terms.filter("source = 'site'")).select("want_attr", "have_attr", r6("p"), "support")


@query(f"""WITH v AS (SELECT CAST(c_custkey AS VARCHAR) AS entity_id, unnest(['name', 'kind', 'number']) AS attr, unnest([c_name, split_part(c_name, '#', 1), split_part(c_name, '#', 2)]) AS value FROM customer),
terms AS (SELECT 'c' AS source, entity_id, attr, unnest({O.tok("value")}) AS term FROM v)""" + _cooccur("true"))
def transfer_cooccur_names(spark, d):
    c = load(spark, d, "customer").select("c_custkey", F.col("c_name").alias("name"), F.split("c_name", "#")[0].alias("kind"), F.split("c_name", "#")[1].alias("number"))
    return Q.transfer_cooccur(model.to_terms(model.wide_to_values(c, "c_custkey", ["name", "kind", "number"], "c", "customer"))).select("want_attr", "have_attr", r6("p"), "support")


_REPORT = "SELECT want_source, want_attr, have_attr, round(c, 6) AS c, round(p, 6) AS p FROM report WHERE c > 1e-4"


def _report(name):
    def f(spark, d):
        return run_of(spark, d, name).report.filter("c > 1e-4").select("want_source", "want_attr", "have_attr", r6("c"), r6("p"))

    return f


for _n in ("ORD", "DOC", "WEB"):
    QUERIES[f"{_n.lower()}_link_report"], ORACLES[f"{_n.lower()}_link_report"] = _report(_n), O.sql(_n, O.FULL, _REPORT)


@query("""WITH t AS (SELECT 'ISA-' || m AS want_attr, c.c_mktsegment = m AS held, n_name FROM customer c JOIN nation ON c_nationkey = n_nationkey, (SELECT DISTINCT c_mktsegment AS m FROM customer))
SELECT want_attr, n_name AS have_term, round(avg(CASE WHEN held THEN 1.0 ELSE 0.0 END), 6) AS p, count(*) AS support FROM t GROUP BY want_attr, n_name""")
def isa_links(spark, d):
    """How well a nation's term stands in for a pivoted market category."""
    c = load(spark, d, "customer").join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    isa = model.pivot_category(c, "c_custkey", "c_mktsegment")
    of = c.select(F.col("c_custkey").cast("string").alias("entity_id"), F.col("n_name").alias("have_term"))
    return isa.join(of, "entity_id").groupBy(F.col("attr").alias("want_attr"), "have_term").agg(F.round(F.avg((F.col("term") == "true").cast("double")), 6).alias("p"), F.count(F.lit(1)).alias("support"))


# search


@query(O.sql("ORD", O.RTERMS, "SELECT DISTINCT entity_id FROM rterms WHERE attr = 'items' AND term = (SELECT min(term) FROM rterms WHERE attr = 'items')"))
def select_term(spark, d):
    t = run_of(spark, d).right_terms
    term = t.filter("attr = 'items'").agg(F.min("term")).first()[0]
    return Engine(t).select_attr(Contains("e", "items", term))


def _two(run):
    """Two terms of the first intended entity of the workload, deterministic on any scale."""
    rows = run.asks.filter("n_terms = 1").orderBy("query_id", "pred_idx").filter(F.col("attr").isin("buyer", "goods")).select("attr", "term", "intended_id").limit(8).collect()
    first = rows[0].intended_id
    got = {r.attr: r.term for r in reversed(rows) if r.intended_id == first}
    return got["buyer"], got["goods"], first


_ASKS = O.asks(("buyer", "vendors", "goods"))
_TWO = _ASKS + """, fst AS (SELECT intended_id AS i FROM picked WHERE e = 1),
two AS MATERIALIZED (SELECT 1 AS query_id, row_number() OVER (ORDER BY attr) AS pred_idx, attr, term FROM pick JOIN fst ON i = intended_id WHERE r = 1 AND attr IN ('buyer', 'goods'))"""


@query(O.sql("ORD", O.FULL + O.RTERMS + _TWO, "SELECT entity_id FROM rterms WHERE attr = 'party' AND term = (SELECT term FROM two WHERE attr = 'buyer') INTERSECT SELECT entity_id FROM rterms WHERE attr = 'items' AND term = (SELECT term FROM two WHERE attr = 'goods')"))
def conj_query(spark, d):
    run = run_of(spark, d)
    b, g, _ = _two(run)
    return Engine(run.right_terms).run_variant("e", (Contains("e", "party", b), Contains("e", "items", g)))


_C_TERM = "(SELECT min(term) FROM pterms WHERE source = 'shop' AND etype = 'customer' AND attr = 'home')"


@query(O.sql("ORD", _REL, f"SELECT DISTINCT lk.entity_id FROM lk JOIN pterms p ON p.entity_id = target_id WHERE rel = 'for_party' AND attr = 'home' AND term = {_C_TERM}"))
def relation_query(spark, d):
    terms = model.to_terms(party_values(spark, d)).filter("source = 'shop'").persist()
    word = terms.filter("etype = 'customer' and attr = 'home'").agg(F.min("term")).first()[0]
    ask = parse_ask(f"FIND e WHERE e.for_party IS c AND c.home HAS '{word}'")
    return Engine(terms, order_links(spark, d)).run_variant("e", ask.preds)


_ITEM = "(SELECT {0}(term) FROM rterms WHERE attr = 'items')"


@query(O.sql("ORD", O.RTERMS, f"SELECT DISTINCT entity_id FROM rterms WHERE attr = 'items' AND term IN ({_ITEM.format('min')}, {_ITEM.format('max')})"))
def dnf_query(spark, d):
    t = run_of(spark, d).right_terms
    lo, hi = t.filter("attr = 'items'").agg(F.min("term"), F.max("term")).first()
    from laxfield.plans.ask import to_dnf

    clauses = to_dnf(("or", Contains("e", "items", lo), Contains("e", "items", hi)))
    engine = Engine(t)
    parts = [engine.run_variant("e", c) for c in clauses]
    return parts[0].union(parts[1]).distinct()


@query(O.sql("ORD", O.RTERMS, f"SELECT DISTINCT entity_id FROM rterms EXCEPT SELECT entity_id FROM rterms WHERE attr = 'items' AND term = {_ITEM.format('min')}"))
def anti_query(spark, d):
    """Extension: negation outside relaxation."""
    return run_of(spark, d).right_terms.select("entity_id").distinct().join(select_term(spark, d), "entity_id", "left_anti")


@query(O.sql("ORD", O.RTERMS, f"SELECT DISTINCT entity_id FROM rterms WHERE attr IN ('items', 'kinds') AND term = {_ITEM.format('min')}"))
def widen_or(spark, d):
    t = run_of(spark, d).right_terms
    word = t.filter("attr = 'items'").agg(F.min("term")).first()[0]
    return t.filter(F.col("attr").isin("items", "kinds") & (F.col("term") == word)).select("entity_id").distinct()


def _lattice_links(run, *attrs, **kw) -> dict:
    rows = run.transfer(**kw).filter(F.col("want_attr").isin(*attrs)).collect()
    return {a: [(r.have_attr, r.p) for r in rows if r.want_attr == a] for a in attrs}


@query(O.sql("ORD", O.FULL, "SELECT a.have_attr AS buyer_on, b.have_attr AS goods_on, round(a.p * b.p, 6) AS p FROM transfer a, transfer b WHERE a.want_attr = 'buyer' AND b.want_attr = 'goods'"))
def variant_table(spark, d):
    run = run_of(spark, d)
    lat = VariantLattice(Ask("e", (Contains("e", "buyer", "x"), Contains("e", "goods", "y"))), _lattice_links(run, "buyer", "goods"), absent=frozenset(("buyer", "goods")))
    rows = [(*(p.attr for p in lat.variant(n)), round(p, 6)) for n, p in lat]
    return spark.createDataFrame(rows, "buyer_on string, goods_on string, p double")


_TWO_ANSWERS = O.FULL + O.RTERMS + _TWO + O.onepass("two", out="ta", top=None)


@query(O.sql("ORD", _TWO_ANSWERS, "SELECT entity_id, round(p, 6) AS p FROM ta"))
def search_best_first(spark, d):
    """All variants walked best first; the oracle takes the other road, one pass without a lattice."""
    run = run_of(spark, d)
    b, g, _ = _two(run)
    ask = Ask("e", (Contains("e", "buyer", b), Contains("e", "goods", g)))
    found = Engine(run.right_terms).answers(ask, _lattice_links(run, "buyer", "goods"), absent=frozenset(("buyer", "goods")))
    return found.select("entity_id", r6("p"))


@query(O.sql("ORD", O.FULL + O.RTERMS + _TWO, """, hit AS (SELECT have_attr, two.attr, entity_id, p FROM two JOIN transfer ON want_attr = two.attr JOIN rterms r ON r.attr = have_attr AND r.term = two.term)
SELECT a.have_attr AS buyer_on, b.have_attr AS goods_on, round(a.p * b.p, 6) AS p, count(*) AS n, max(CASE WHEN a.entity_id = i THEN 1 ELSE 0 END) AS intended
FROM hit a JOIN hit b ON a.entity_id = b.entity_id AND a.attr = 'buyer' AND b.attr = 'goods', fst GROUP BY a.have_attr, b.have_attr, a.p, b.p"""))
def case_two_attrs(spark, d):
    """The listing by variants of an ask on two attributes (variants with answers)."""
    run = run_of(spark, d)
    b, g, want = _two(run)
    ask = Ask("e", (Contains("e", "buyer", b), Contains("e", "goods", g)))
    variants, found = Engine(run.right_terms).listing(ask, _lattice_links(run, "buyer", "goods"), absent=frozenset(("buyer", "goods")))
    names = spark.createDataFrame([(k, *(x.attr for x in v), round(p, 6)) for k, (v, p) in enumerate(variants)], "place int, buyer_on string, goods_on string, p double")
    count = found.groupBy("place").agg(F.count(F.lit(1)).alias("n"), F.max((F.col("entity_id") == want).cast("int")).alias("intended"))
    return names.join(count, "place").drop("place")


_ONE = """, fst AS (SELECT l_id AS i FROM (SELECT l_id, count(DISTINCT term) AS n FROM truth JOIN terms ON entity_id = l_id WHERE source = '{L}' AND attr = 'article' GROUP BY l_id) WHERE n > 1 ORDER BY md5(l_id), l_id LIMIT 1),
w1 AS MATERIALIZED (SELECT term FROM (SELECT DISTINCT term FROM terms JOIN fst ON entity_id = i WHERE source = '{L}' AND attr = 'article') ORDER BY md5(term), term LIMIT 2)"""


@query(O.sql("WEB", O.FULL + O.RTERMS + _ONE, """, wn AS (SELECT term, row_number() OVER (ORDER BY md5(term), term) AS k FROM w1),
hit AS (SELECT k, have_attr, entity_id, p FROM wn JOIN rterms USING (term) JOIN transfer ON have_attr = rterms.attr AND want_attr = 'article')
SELECT a.have_attr AS first_on, b.have_attr AS second_on, round(a.p * b.p, 6) AS p, count(*) AS n FROM hit a JOIN hit b ON a.entity_id = b.entity_id AND a.k = 1 AND b.k = 2 GROUP BY a.have_attr, b.have_attr, a.p, b.p"""))
def case_one_attr(spark, d):
    """Two words of a page with a twin, asked of one long text; each word may go to another attribute."""
    run = run_of(spark, d, "WEB")
    digest = lambda c: F.md5(F.col(c).cast("binary"))
    order, page, at, step = run.catalog.lefts.distinct().orderBy(digest("l_id"), "l_id"), [], 0, 64
    texts = run.terms.limit(0)
    while not page:  # along the order, each look twice as long as the last
        look = local(order.offset(at).limit(step))
        if look.isEmpty():
            break
        texts = run.catalog.of(look.withColumnRenamed("l_id", "entity_id")).terms.filter("source = 'site' and attr = 'article'")
        several = texts.groupBy("entity_id").count().filter("count > 1").join(run.truth_of(look).select(F.col("l_id").alias("entity_id")).distinct(), "entity_id", "left_semi")
        page = several.orderBy(digest("entity_id"), "entity_id").limit(1).collect()
        at, step = at + step, 2 * step
    one = spark.createDataFrame([(r.entity_id,) for r in page], "entity_id string")
    words = texts.join(one, "entity_id").select("term").orderBy(digest("term"), "term").limit(2).collect()
    ask = Ask("e", tuple(Contains("e", "article", w.term) for w in words))
    variants, found = Engine(run.right_terms).listing(ask, _lattice_links(run, "article"), absent=frozenset(("article",)))
    names = spark.createDataFrame([(k, *(x.attr for x in v), round(p, 6)) for k, (v, p) in enumerate(variants)], "place int, first_on string, second_on string, p double")
    return names.join(found.groupBy("place").agg(F.count(F.lit(1)).alias("n")), "place").drop("place")


@query(O.sql("ORD", _ASKS, "SELECT * FROM asks"))
def gen_workload(spark, d):
    return run_of(spark, d).asks


_ANSWERS = O.FULL + O.RTERMS + _ASKS + O.onepass()


@query(O.sql("ORD", _ANSWERS, "SELECT query_id, entity_id, round(p + 1e-11, 6) AS p, rank FROM answers WHERE rank <= 10"))
def search_onepass(spark, d):
    return run_of(spark, d).answers.filter("rank <= 10").select("query_id", "entity_id", _p6(), F.col("rank").cast("long").alias("rank"))


@query(O.sql("ORD", O.FULL + O.RTERMS + _ASKS + O.onepass(soft=0.05, out="sa", top=10), "SELECT query_id, entity_id, round(p + 1e-11, 6) AS p, rank FROM sa"))
def search_soft(spark, d):
    run = run_of(spark, d)
    return S.search_onepass(run.asks, run.right_terms, run.transfer(), 10, identity=False, soft=0.05).select("query_id", "entity_id", _p6(), F.col("rank").cast("long").alias("rank"))


@query(O.sql("ORD", O.RTERMS + _ASKS + O.KEYWORD, "SELECT query_id, entity_id, round(p + 1e-11, 6) AS p, rank FROM kanswers WHERE rank <= 10"))
def keyword_search(spark, d):
    return run_of(spark, d).keyword_answers.filter("rank <= 10").select("query_id", "entity_id", _p6(), F.col("rank").cast("long").alias("rank"))


@query(O.sql("ORD", O.RTERMS + _ASKS, "SELECT n_terms, count(DISTINCT query_id) AS asked, count(DISTINCT CASE WHEN entity_id IS NOT NULL THEN query_id END) AS answered FROM asks LEFT JOIN rterms USING (attr, term) GROUP BY n_terms"))
def exact_only(spark, d):
    """The unrelaxed asks on the other source: its attributes have other names, so none is answered."""
    run = run_of(spark, d)
    hit = run.asks.join(run.right_terms.select("attr", "term").distinct().withColumn("hit", F.lit(1)), ["attr", "term"], "left")
    return hit.groupBy("n_terms").agg(F.count_distinct("query_id").alias("asked"), F.count_distinct(F.when(F.col("hit") == 1, F.col("query_id"))).alias("answered"))


_REL_ASKS = """, rask AS MATERIALIZED (
    SELECT e AS query_id, row_number() OVER (PARTITION BY e ORDER BY rel, attr) AS pred_idx, rel, attr, term FROM (
        SELECT e, rel, 'name' AS attr, min(term) AS term FROM (SELECT l_id, row_number() OVER (ORDER BY md5(l_id), l_id) AS e FROM truth) JOIN lk ON lk.entity_id = l_id JOIN pterms p ON p.entity_id = target_id AND p.attr = 'name'
        WHERE e <= 100 GROUP BY e, rel, target_etype
    )
)"""
_INNER = ", inner_w AS MATERIALIZED (" + O.sql("PARTY", O.FULL, "SELECT * FROM transfer") + ")"


def _rel_asks(spark, d, run):
    terms = model.to_terms(party_values(spark, d)).persist()
    digest = F.md5(F.col("l_id").cast("binary"))
    some = run.truth.orderBy(digest, "l_id").limit(100).withColumn("e", F.row_number().over(Window.orderBy(digest, "l_id")))
    name = terms.filter("attr = 'name'").select(F.col("entity_id").alias("target_id"), "term")
    rows = order_links(spark, d).join(F.broadcast(some), F.col("entity_id") == F.col("l_id")).join(name, "target_id").groupBy("e", "rel").agg(F.min("term").alias("term"))
    asks = rows.select(F.col("e").cast("long").alias("query_id"), F.row_number().over(Window.partitionBy("e").orderBy("rel")).alias("pred_idx"), "rel", F.lit("name").alias("attr"), "term")
    return asks, terms, run_of(spark, d, "PARTY").transfer()


@query(O.sql("ORD", _TRAIN + _REL + _OB + _rel_transfer("trained") + _REL_ASKS + _INNER, """, ri AS (SELECT query_id, rel, entity_id AS target_id, max(inner_w.p) AS p FROM rask JOIN inner_w ON attr = want_attr JOIN pterms t ON t.attr = have_attr AND t.term = rask.term AND t.source = 'shop' GROUP BY ALL),
rb AS (SELECT query_id, lk.entity_id, ri.rel, max(relp.p * ri.p) AS p FROM ri JOIN relp ON want_rel = ri.rel JOIN lk ON lk.rel = have_rel AND lk.target_id = ri.target_id GROUP BY ALL)
SELECT query_id, entity_id, round(product(p), 6) AS p FROM rb GROUP BY query_id, entity_id HAVING count(*) = (SELECT count(*) FROM rask WHERE rask.query_id = rb.query_id)"""))
def search_onepass_rel(spark, d):
    run = run_of(spark, d)
    asks, terms, inner = _rel_asks(spark, d, run)
    rel = Q.transfer_rel(_train_truth(run), order_links(spark, d), _ob_twins(spark, d), run.left, run.right)
    found = S.search_onepass_rel(asks, order_links(spark, d).filter("source = 'shop'"), terms.filter("source = 'shop'"), inner, rel, None, identity=False)
    return found.select("query_id", "entity_id", r6("p"))


_REL_BEST = """, g1 AS (SELECT 1 AS pred_idx, attr, term FROM two WHERE attr = 'goods'), b1 AS (SELECT min(term) AS term FROM lk JOIN fst ON lk.entity_id = i_left JOIN pterms ON pterms.entity_id = target_id AND pterms.attr = 'name' WHERE rel = 'buys'),
flat AS (SELECT entity_id, max(p) AS p FROM g1 JOIN transfer ON g1.attr = want_attr JOIN rterms r ON r.attr = have_attr AND r.term = g1.term GROUP BY entity_id),
ri AS (SELECT t.entity_id AS target_id, max(p) AS p FROM b1 JOIN inner_w ON want_attr = 'name' JOIN pterms t ON t.attr = have_attr AND t.term = b1.term AND t.source = 'shop' GROUP BY ALL),
rb AS (SELECT lk.entity_id, max(relp.p * ri.p) AS p FROM relp JOIN lk ON lk.rel = have_rel JOIN ri ON lk.target_id = ri.target_id WHERE want_rel = 'buys' GROUP BY ALL)
SELECT flat.entity_id, round(flat.p * rb.p, 6) AS p FROM flat JOIN rb USING (entity_id)"""


@query(O.sql("ORD", O.FULL + O.RTERMS + _TWO.replace("SELECT intended_id AS i FROM picked", "SELECT intended_id AS i, l_id AS i_left FROM picked") + _TRAIN + _REL + _OB + _rel_transfer("trained") + _INNER, _REL_BEST))
def search_relation_best_first(spark, d):
    """An ask on an attribute and on a related entity: both the relationship and the attributes on either side are relaxed."""
    run, party = run_of(spark, d), run_of(spark, d, "PARTY")
    _, goods, want = _two(run)
    key = run.truth.filter(F.col("r_id") == want).agg(F.min("l_id")).first()[0]
    own = order_links(spark, d).filter((F.col("rel") == "buys") & (F.col("entity_id") == key)).join(party.terms.filter("attr = 'name'").select(F.col("entity_id").alias("target_id"), "term"), "target_id")
    word = own.agg(F.min("term")).first()[0]
    ask = parse_ask(f"FIND e WHERE e.goods HAS '{goods}' AND e.buys IS c AND c.name HAS '{word}'")
    rel = Q.transfer_rel(_train_truth(run), order_links(spark, d), party.all_twins, run.left, run.right)
    links = _lattice_links(run, "goods") | {"name": [(r.have_attr, r.p) for r in party.transfer().filter("want_attr = 'name'").collect()]}
    links["buys"] = [(r.have_rel, r.p) for r in rel.filter("want_rel = 'buys'").collect()]
    terms = run.right_terms.unionByName(party.terms.filter("source = 'shop'"))
    engine = Engine(terms, order_links(spark, d).filter("source = 'shop'"))
    return engine.answers(ask, links, absent=frozenset(("goods", "buys", "name"))).select("entity_id", r6("p"))


@query(O.sql("ORD", O.FULL, """, lim(threshold) AS (VALUES (0.2), (0.1), (0.05)), five(attr, k) AS (VALUES ('buyer', 1), ('vendors', 2), ('goods', 3), ('urgency', 4), ('placed', 5)),
per5 AS (SELECT threshold, attr, k, (SELECT count(*) FROM report WHERE want_source = '{L}' AND want_attr = attr AND c > threshold) AS m FROM lim, five)
SELECT CAST(threshold AS DOUBLE) AS threshold, b.n_attrs, CAST(product(1 + m) AS BIGINT) AS variants FROM per5 JOIN (SELECT unnest([1, 2, 3, 4, 5]) AS n_attrs) b ON k <= n_attrs GROUP BY threshold, b.n_attrs"""))
def variants_by_threshold(spark, d):
    run, attrs = run_of(spark, d), ("buyer", "vendors", "goods", "urgency", "placed")
    rows = []
    for t in (0.2, 0.1, 0.05):
        links = _lattice_links(run, *attrs, min_confidence=t)
        for n in range(1, 6):
            rows.append((t, n, VariantLattice(Ask("e", tuple(Contains("e", a, "x") for a in attrs[:n])), links).variant_count()))
    return spark.createDataFrame(rows, "threshold double, n_attrs int, variants long")


# measures


_LAB = ", lab AS MATERIALIZED (SELECT pair_id, coalesce(d, 0) AS d, CASE WHEN t.l_id IS NULL THEN 0 ELSE 1 END AS label FROM cand c LEFT JOIN belief_twins USING (pair_id) LEFT JOIN truth t ON t.l_id = c.l_id AND t.r_id = c.r_id)"


@query(O.sql("DOC", O.LEARN + _LAB, ", k AS (SELECT label, row_number() OVER (ORDER BY round(d, 9) DESC, pair_id) AS k, sum(label) OVER (ORDER BY round(d, 9) DESC, pair_id ROWS UNBOUNDED PRECEDING) AS f FROM lab) SELECT round(avg(f / k), 6) AS ap, count(*) AS relevant FROM k WHERE label = 1"))
def map_pairs(spark, d):
    return M.average_precision(run_of(spark, d, "DOC").labelled().withColumn("d", F.round("d", 9)), "d", "label")


@query(O.sql("DOC", O.LEARN + _LAB, ", s AS (SELECT sum(CASE WHEN d > threshold THEN 1 ELSE 0 END)::BIGINT AS said, sum(label)::BIGINT AS real, sum(CASE WHEN d > threshold THEN label ELSE 0 END)::BIGINT AS hits FROM lab, means) SELECT said, real, hits AS \"both\", round(hits / said, 6) AS precision, round(hits / real, 6) AS recall FROM s"))
def precision_recall(spark, d):
    run = run_of(spark, d, "DOC")
    return M.precision_recall(run.labelled(), run.threshold[2])


@query(O.sql("DOC", O.LEARN, "SELECT CAST(least(floor(round(d, 6) * 10), 9) AS INTEGER) AS bin, count(*) AS n FROM belief_twins GROUP BY 1"))
def belief_histogram(spark, d):
    return M.belief_histogram(run_of(spark, d, "DOC").beliefs.twins)


_REFP = ", ref AS MATERIALIZED (SELECT row_number() OVER (ORDER BY l_id, r_id) AS pair_id, l_id, r_id FROM truth)" + O.shares("ref", "f") + ", refp AS (SELECT link_id, coalesce(total, 0) / (SELECT count(*) FROM ref) AS p FROM links LEFT JOIN (SELECT link_id, sum(share) AS total FROM fsh GROUP BY link_id) USING (link_id))"


@query(O.sql("DOC", O.FULL + _REFP, "SELECT round(corr(a.p, b.p), 6) AS corr, count(*) AS n_links FROM tp a JOIN refp b USING (link_id)"))
def transfer_corr(spark, d):
    run = run_of(spark, d, "DOC")
    reference = local(Q.transfer_of_sets(run.truth, run.links, run.sets_of(run.truth), run.left, run.right, lambda what: scratch(spark, what)))  # a row for each link
    return M.transfer_correlation(run.transfer_by_link, reference, ["link_id"])


def _success(table: str, label: str) -> str:
    at = ", ".join(f"round(avg(CASE WHEN rank <= {k} THEN 1.0 ELSE 0.0 END), 6) AS at_{k}" for k in (1, 10, 100))
    return f"SELECT '{label}' AS method, n_terms, {at}, round(avg(coalesce(1.0 / rank, 0)), 6) AS map FROM (SELECT DISTINCT query_id, n_terms, intended_id FROM asks) a LEFT JOIN {table} t ON t.query_id = a.query_id AND t.entity_id = a.intended_id GROUP BY n_terms"


@query(O.sql("ORD", _ANSWERS + O.KEYWORD, _success("answers", "relaxed") + " UNION ALL " + _success("kanswers", "keyword")))
def success_at_k(spark, d):
    return compare_search(run_of(spark, d))


@query(O.sql("ORD", _ANSWERS, "SELECT n_terms, map FROM (" + _success("answers", "relaxed") + ")"))
def search_map(spark, d):
    run = run_of(spark, d)
    return M.search_map(M.intended_ranks(run.answers, run.intended()))


for _n in ("DOC", "WEB"):
    _body = O.FULL + O.RTERMS + O.asks(ASK_ATTRS[_n]) + O.onepass() + O.KEYWORD

    def _compare(spark, d, name=_n):
        return compare_search(run_of(spark, d, name))

    QUERIES[f"success_at_k_{_n.lower()}"], ORACLES[f"success_at_k_{_n.lower()}"] = _compare, O.sql(_n, _body, _success("answers", "relaxed") + " UNION ALL " + _success("kanswers", "keyword"))


@query()
def success_at_k_sparse(spark, d):
    """The harder form of the order catalogs, where few field values lie side by side."""
    return compare_search(run_of(spark, d, "ORD-sparse"))


def _sweep(kind: str, name: str):
    schema = "x int, rounds int, map double, precision double, recall double" + ", corr double" * (kind == "quantify")

    def f(spark, d):
        return spark.createDataFrame(sweep(run_of(spark, d, name), kind), schema)

    return f


for _kind in ("candidates", "true", "false", "quantify"):
    QUERIES[f"sweep_{_kind}"], QUERIES[f"sweep_{_kind}_doc"] = _sweep(_kind, "ORD"), _sweep(_kind, "DOC")


FIVE = ("buyer", "vendors", "goods", "urgency", "placed")
_FIVE_ASKS = O.asks(FIVE, 100, 1, [FIVE[: n + 1] for n in range(5)])
_BY_THRESHOLD = "".join(
    O.onepass(transfer=f"tr{k}", out=f"by{k}", top=10, wide_from=f"(SELECT want_attr, have_attr, p FROM report WHERE want_source = '{{L}}' AND c > {t})") for k, t in enumerate((0.2, 0.1, 0.05))
)


@query(O.sql("ORD", O.FULL + O.RTERMS + _FIVE_ASKS + _BY_THRESHOLD, ", n AS (SELECT query_id, count(*) AS n_attrs, max(intended_id) AS i FROM asks GROUP BY query_id)" + " UNION ALL ".join(
    f" SELECT CAST({t} AS DOUBLE) AS threshold, n_attrs, count(DISTINCT query_id) AS asks, count(DISTINCT b.query_id2) AS answered, CAST(count(DISTINCT CASE WHEN b.entity_id = i THEN query_id END) AS BIGINT) AS in_ten FROM n LEFT JOIN (SELECT query_id AS query_id2, entity_id FROM by{k}) b ON b.query_id2 = n.query_id GROUP BY n_attrs" for k, t in enumerate((0.2, 0.1, 0.05)))))
def search_by_threshold(spark, d):
    """500 asks on one to five attributes by threshold: how many are answered, and have the intended entity among the first ten. Times: bench.py."""
    run, parts = run_of(spark, d), []
    asks = five_asks(run, FIVE).persist()
    size = asks.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_attrs"), F.max("intended_id").alias("i"))
    for t in (0.2, 0.1, 0.05):
        found = S.search_onepass(asks, run.right_terms, run.transfer(t), 10, identity=False).select(F.col("query_id").alias("q"), "entity_id")
        both = size.join(found, F.col("query_id") == F.col("q"), "left")
        parts.append(both.groupBy("n_attrs").agg(F.count_distinct("query_id").alias("asks"), F.count_distinct("q").alias("answered"), F.count_distinct(F.when(F.col("entity_id") == F.col("i"), F.col("query_id"))).alias("in_ten")).withColumn("threshold", F.lit(t)))
    return reduce(DataFrame.unionByName, parts)


@query(O.sql("DOC", O.LEARN + _LAB, ", z AS (SELECT label, cand.pair_id, score FROM lab JOIN cand USING (pair_id)), k AS (SELECT label, row_number() OVER (ORDER BY score DESC, pair_id) AS k, sum(label) OVER (ORDER BY score DESC, pair_id ROWS UNBOUNDED PRECEDING) AS f FROM z) SELECT round(avg(f / k), 6) AS ap, count(*) AS relevant FROM k WHERE label = 1"))
def map_cosine(spark, d):
    """The baseline that ranks pairs by the score of pre-selection alone."""
    return M.average_precision(run_of(spark, d, "DOC").labelled(), "score", "label")


@query(O.sql("ORD", O.LINKS, ", a AS (SELECT DISTINCT source, attr FROM terms) SELECT x.attr AS want_attr, y.attr AS have_attr, round(1 - levenshtein(x.attr, y.attr) / greatest(length(x.attr), length(y.attr)), 6) AS p FROM a x JOIN a y ON x.source = '{L}' AND y.source = '{R}' WHERE 1 - levenshtein(x.attr, y.attr) / greatest(length(x.attr), length(y.attr)) >= 0.3"))
def schema_match(spark, d):
    """The back-up without twins: links weighted by how alike their names are."""
    run = run_of(spark, d)
    return Q.transfer_names(run.words, run.left, run.right, 0.3).select("want_attr", "have_attr", r6("p"))


@query(O.sql("ORD", "", ", a AS (SELECT DISTINCT source, attr FROM terms) SELECT CAST(row_number() OVER (ORDER BY x.source, x.attr, y.source, y.attr) AS INTEGER) AS link_id, x.source AS want_source, x.attr AS want_attr, y.source AS have_source, y.attr AS have_attr FROM a x JOIN a y ON x.source <> y.source"))
def links_all_pairs(spark, d):
    return C.link_candidates(run_of(spark, d).words, "all")


@query(O.sql("ORD", "", ", a AS (SELECT DISTINCT source, attr FROM terms) SELECT CAST(row_number() OVER (ORDER BY x.source, x.attr, y.source, y.attr) AS INTEGER) AS link_id, x.source AS want_source, x.attr AS want_attr, y.source AS have_source, y.attr AS have_attr FROM a x JOIN a y ON x.source <> y.source AND levenshtein(x.attr, y.attr) <= 4"))
def links_by_name(spark, d):
    return C.link_candidates(run_of(spark, d).words, "name", max_edits=4)


@query(O.sql("ORD", "", """, t AS MATERIALIZED (SELECT DISTINCT source, attr, term FROM terms), z AS (SELECT source, attr, count(*) AS n FROM t GROUP BY ALL),
m AS (SELECT x.source AS want_source, x.attr AS want_attr, y.source AS have_source, y.attr AS have_attr, count(*) AS c FROM t x JOIN t y USING (term) WHERE x.source <> y.source GROUP BY ALL)
SELECT CAST(row_number() OVER (ORDER BY want_source, want_attr, have_source, have_attr) AS INTEGER) AS link_id, want_source, want_attr, have_source, have_attr FROM m JOIN z ON z.source = have_source AND z.attr = have_attr WHERE c > 0.2 * n"""))
def links_by_values(spark, d):
    return C.link_candidates(run_of(spark, d).words, "value_overlap", min_overlap=0.2)


@query(O.sql("DOC", O.FULL, _NULLS.replace("n AS (SELECT pair_id, link_id FROM filled w JOIN links ON w.source = want_source AND w.attr = want_attr JOIN filled h USING (pair_id) WHERE h.source = have_source AND h.attr = have_attr)", "n AS (SELECT pair_id, link_id FROM filled w JOIN links ON w.source = want_source AND w.attr = want_attr)")))
def transfer_want_present(spark, d):
    run = run_of(spark, d, "DOC")
    return Q.transfer_attr(run.confirmed, run.links, run.terms_of(run.confirmed), run.left, run.right, "want_present").select("link_id", r6("p"), "support")


@query("WITH " + _OL + _LINKS_SQL.strip() + "," + _PARTY + "," + _RELTERMS.replace("FROM pterms) p", "FROM pterms WHERE attr IN ('name', 'label')) p") + " SELECT * FROM relterms")
def relation_terms_representative(spark, d):
    """Relationships described by the representative attributes of the entities they lead to."""
    return model.relation_terms(order_links(spark, d), model.to_terms(party_values(spark, d)), ["name", "label"])


@query(O.sql("ORD", O.LEARN, "SELECT (SELECT count(*) FROM links) AS links, (SELECT count(*) FROM cand) AS twins, (SELECT count(*) FROM cand WHERE origin = 'cosine') AS preselected, (SELECT count(*) FROM ev) AS evidence, (SELECT count(*) FROM belief_twins, means WHERE d > threshold) AS above"))
def run_counts(spark, d):
    """Cost counters of the first run."""
    run = run_of(spark, d)
    one = lambda df: df.count()
    return spark.createDataFrame([(one(run.links), one(run.twins), one(run.twins.filter("origin = 'cosine'")), one(run.evidence), one(Q.sample_twins(run.beliefs.twins, run.threshold[2])))], "links long, twins long, preselected long, evidence long, above long")
