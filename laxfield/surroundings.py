"""Queries of the surrounding operators a user needs, with their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql import Window

from laxfield.operators.model import tokens
from laxfield.queries import query
from laxfield.oracles import PAGES, tok
from laxfield.sources.catalogs import load, page_fields
from laxfield.streaming.growth import sessions, windowed

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "benchmark", "labels", "conversations", "embeddings")


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def scan_counts(spark, d):
    from functools import reduce

    return reduce(lambda a, b: a.union(b), [load(spark, d, t).agg(F.lit(t).alias("name"), F.count(F.lit(1)).alias("n")).select("name", "n") for t in TABLES])


@query("SELECT p_partkey, upper(p_name) AS name, p_size FROM part WHERE p_size BETWEEN 5 AND 20 AND (p_name LIKE '%a%' OR p_brand IN ('Brand#11', 'Brand#12')) AND p_type IS NOT NULL")
def filter_project(spark, d):
    p = load(spark, d, "part")
    return p.filter(F.col("p_size").between(5, 20) & (F.col("p_name").contains("a") | F.col("p_brand").isin("Brand#11", "Brand#12")) & F.col("p_type").isNotNull()).select("p_partkey", F.upper("p_name").alias("name"), "p_size")


@query("SELECT c_custkey, c_name FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def join_semi(spark, d):
    big = load(spark, d, "orders").filter("o_totalprice > 300000").select("o_custkey")
    return load(spark, d, "customer").select("c_custkey", "c_name").join(big, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, d):
    return load(spark, d, "documents").select("doc_id", "lang").join(load(spark, d, "labels").select("doc_id"), "doc_id", "left_anti")


@query("SELECT CASE WHEN a.k IS NULL THEN 'right' WHEN b.k IS NULL THEN 'left' ELSE 'both' END AS side, count(*) AS n FROM (SELECT o_orderkey AS k FROM orders WHERE o_orderkey % 10 < 6) a FULL JOIN (SELECT o_orderkey AS k FROM orders WHERE o_orderkey % 10 >= 4) b ON a.k = b.k GROUP BY 1")
def join_full_coverage(spark, d):
    o = load(spark, d, "orders").select("o_orderkey")
    a, b = o.filter("o_orderkey % 10 < 6").select(F.col("o_orderkey").alias("a")), o.filter("o_orderkey % 10 >= 4").select(F.col("o_orderkey").alias("b"))
    side = F.when(F.col("a").isNull(), "right").when(F.col("b").isNull(), "left").otherwise("both")
    return a.join(b, F.col("a") == F.col("b"), "full").groupBy(side.alias("side")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey AND l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 30 DAY GROUP BY o_orderkey")
def join_range_dates(spark, d):
    o, l = load(spark, d, "orders").select("o_orderkey", "o_orderdate"), load(spark, d, "lineitem").select("l_orderkey", "l_shipdate")
    near = (F.col("l_orderkey") == F.col("o_orderkey")) & F.col("l_shipdate").between(F.col("o_orderdate"), F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS"))
    return o.join(l, near).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@query("""WITH p AS (SELECT * FROM events WHERE event_type = (SELECT min(event_type) FROM events)), q AS (SELECT event_id, user_id, ts FROM events WHERE event_type = (SELECT max(event_type) FROM events))
SELECT q.event_id, (SELECT max(p.ts) FROM p WHERE p.user_id = q.user_id AND p.ts <= q.ts) AS last_ts FROM q""")
def join_asof_events(spark, d):
    """The latest earlier event of another kind, by one window over the union of both sides."""
    e = load(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    ends = F.broadcast(e.agg(F.min("event_type").alias("lo"), F.max("event_type").alias("hi")))
    both = e.crossJoin(ends).filter("event_type = lo or event_type = hi")
    past = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last_ts", F.max(F.when(F.col("event_type") == F.col("lo"), F.col("ts"))).over(past)).filter("event_type = hi").select("event_id", "last_ts")


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus) * 2 + grouping(o_orderpriority) AS BIGINT) AS level FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def agg_attr_cube(spark, d):
    return load(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


@query("SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def agg_rollup_terms(spark, d):
    return load(spark, d, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())")
def agg_grouping_sets(spark, d):
    p = load(spark, d, "part")
    return p.groupingSets([["p_brand"], ["p_type"], []], "p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_partkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER v, 6) AS pr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey), v AS (PARTITION BY p_brand ORDER BY p_retailprice DESC)")
def win_rank_links(spark, d):
    w, v = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"), Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"))
    cast = lambda c: c.cast("long")
    return load(spark, d, "part").select("p_partkey", cast(F.row_number().over(w)).alias("rn"), cast(F.rank().over(v)).alias("rk"), cast(F.dense_rank().over(v)).alias("dr"), cast(F.ntile(4).over(w)).alias("quarter"), F.round(F.percent_rank().over(v), 6).alias("pr"))


@query("SELECT o_custkey, o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS running FROM orders")
def win_running_precision(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, d, "orders").select("o_custkey", "o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("running"))


@query("SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_history(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, d, "events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"))


@query(f"""WITH t AS (SELECT lang, unnest({tok("text")}) AS term FROM documents), c AS (SELECT lang, term, count(*) AS n FROM t GROUP BY ALL)
SELECT lang, term, n FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, term) AS k FROM c) WHERE k <= 10""")
def topk_terms_per_attr(spark, d):
    n = load(spark, d, "documents").select("lang", F.explode(tokens(F.col("text"))).alias("term")).groupBy("lang", "term").agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("k", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "term"))).filter("k <= 10").drop("k")


@query("WITH a AS (SELECT o_custkey AS k FROM orders WHERE o_orderkey % 10 < 6), b AS (SELECT o_custkey AS k FROM orders WHERE o_orderkey % 10 >= 4) SELECT 'union' AS op, count(*) AS n FROM (SELECT k FROM a UNION SELECT k FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT k FROM a INTERSECT SELECT k FROM b) UNION ALL SELECT 'except', count(*) FROM (SELECT k FROM a EXCEPT SELECT k FROM b) UNION ALL SELECT 'union_all', count(*) FROM (SELECT k FROM a UNION ALL SELECT k FROM b)")
def set_ops_catalogs(spark, d):
    o = load(spark, d, "orders").select(F.col("o_custkey").alias("k"), "o_orderkey")
    a, b = o.filter("o_orderkey % 10 < 6").select("k"), o.filter("o_orderkey % 10 >= 4").select("k")
    n = lambda name, df: df.agg(F.lit(name).alias("op"), F.count(F.lit(1)).alias("n")).select("op", "n")
    return n("union", a.union(b).distinct()).union(n("intersect", a.intersect(b))).union(n("except", a.subtract(b))).union(n("union_all", a.union(b)))


@query("SELECT c_custkey, lower(c_name) AS low, split_part(c_name, '#', 2) AS num, length(c_name) AS len, c_mktsegment || '/' || c_name AS both, levenshtein(c_mktsegment, 'BUILDING') AS dist, md5(c_name) AS h FROM customer")
def str_tokens(spark, d):
    c = load(spark, d, "customer")
    return c.select("c_custkey", F.lower("c_name").alias("low"), F.split("c_name", "#")[1].alias("num"), F.length("c_name").cast("long").alias("len"), F.concat_ws("/", "c_mktsegment", "c_name").alias("both"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).cast("long").alias("dist"), F.md5(F.col("c_name").cast("binary")).alias("h"))


@query("WITH " + PAGES + " SELECT page_id, title, h1, lang, host FROM pg")
def html_fields(spark, d):
    return page_fields(spark, d).select("page_id", "title", "h1", "lang", "host")


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS mon, date_diff('day', TIMESTAMP '1990-01-01', o_orderdate) AS days FROM orders")
def date_tokens(spark, d):
    o, day = load(spark, d, "orders"), F.col("o_orderdate")
    return o.select("o_orderkey", F.year(day).cast("long").alias("y"), F.month(day).cast("long").alias("m"), F.date_format(F.date_trunc("month", day), "yyyy-MM-dd").alias("mon"), F.datediff(day, F.lit("1990-01-01").cast("date")).cast("long").alias("days"))


@query(f"WITH t AS (SELECT item_id, list_distinct({tok('text')}) AS w FROM benchmark) SELECT a.item_id AS a, b.item_id AS b, len(list_intersect(a.w, b.w)) AS shared, round(len(list_intersect(a.w, b.w)) / len(b.w), 6) AS share FROM t a JOIN t b ON b.item_id = a.item_id + 1")
def array_overlap(spark, d):
    t = load(spark, d, "benchmark").select("item_id", F.array_distinct(tokens(F.col("text"))).alias("w"))
    a, b = t.select(F.col("item_id").alias("a"), F.col("w").alias("wa")), t.select(F.col("item_id").alias("b"), F.col("w").alias("wb"))
    shared = F.size(F.array_intersect("wa", "wb"))
    return a.join(b, F.col("b") == F.col("a") + 1).select("a", "b", shared.cast("long").alias("shared"), F.round(shared / F.size("wb"), 6).alias("share"))


@query()
def entity_map(spark, d):
    """The wide view of an entity: a map from attribute to its sorted terms."""
    from laxfield.workloads import run_of

    t = run_of(spark, d).terms.groupBy("source", "entity_id", "attr").agg(F.array_sort(F.collect_set("term")).alias("terms"))
    return t.groupBy("source", "entity_id").agg(F.to_json(F.map_from_entries(F.array_sort(F.collect_list(F.struct("attr", "terms"))))).alias("attrs"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def props_terms(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


_W = "count(*) AS n, round(sum(value), 4) AS total"


@query(f"SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS \"end\", event_type, {_W} FROM events GROUP BY ALL")
def events_tumbling(spark, d):
    return windowed(load(spark, d, "events"), "1 hour")


@query(f"WITH e AS (SELECT *, unnest([0, 1]) AS back FROM events), s AS (SELECT *, time_bucket(INTERVAL 30 MINUTE, ts) - back * INTERVAL 30 MINUTE AS start FROM e) SELECT start, start + INTERVAL 1 HOUR AS \"end\", event_type, {_W} FROM s GROUP BY ALL")
def events_sliding(spark, d):
    return windowed(load(spark, d, "events"), "1 hour", "30 minutes")


@query("""WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS n FROM s GROUP BY user_id, k""")
def events_session(spark, d):
    return sessions(load(spark, d, "events"))

