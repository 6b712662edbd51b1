"""From confirmed twins to transfer probabilities."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from laxfield.operators.reinforce import score_twins
from laxfield.operators.similarity import evidence, shares, total_shares


def sample_twins(beliefs: DataFrame, threshold: float | None = None, top: int | None = None) -> DataFrame:
    out = beliefs if threshold is None else beliefs.filter(F.col("d") > threshold)
    return out if top is None else out.orderBy(F.desc("d"), "pair_id").limit(top)


def expand_twins(candidates: DataFrame, links: DataFrame, terms: DataFrame, left: str, right: str, belief: dict[int, float], threshold: float, scale: float, limit: int = 200, entropy: str | DataFrame = "scaled") -> DataFrame:
    """(pair_id, l_id, r_id, d): the ``limit`` first of ``candidates``, by their score, that learnt links on the training scale take for twins; nothing is learnt anew."""
    d, _ = score_twins(evidence(candidates, links, terms, left, right, entropy), belief, scale)
    return candidates.join(d, "pair_id").filter(F.col("d") > threshold).orderBy(F.desc("score"), "l_id", "r_id").limit(limit).select("pair_id", "l_id", "r_id", "d")


def transfer_attr(twins: DataFrame, links: DataFrame, terms: DataFrame, left: str, right: str, null_policy: str = "all") -> DataFrame:
    """(link_id, p, support): mean share over the twins.

    all: every twin counts, missing values as 0; want_present: only twins that have the
    asked attribute; both_present: only twins that have both.
    """
    found = shares(twins, links, terms, left, right).groupBy("link_id").agg(F.sum("share").alias("total"), F.count(F.lit(1)).alias("support"))
    if null_policy == "all":
        n = F.broadcast(twins.agg(F.count(F.lit(1)).cast("double").alias("n")))
        base = links.select("link_id").crossJoin(n)
    else:
        ids = twins.select("pair_id", F.col("l_id").alias("entity_id"), F.lit(left).alias("source")).unionByName(twins.select("pair_id", F.col("r_id").alias("entity_id"), F.lit(right).alias("source")))
        filled = terms.select("source", "entity_id", "attr").distinct().join(ids, ["source", "entity_id"]).select("pair_id", "source", "attr")
        want = filled.toDF("pair_id", "want_source", "want_attr").join(F.broadcast(links), ["want_source", "want_attr"]).select("pair_id", "link_id")
        if null_policy == "both_present":
            have = filled.toDF("pair_id", "have_source", "have_attr").join(F.broadcast(links), ["have_source", "have_attr"]).select("pair_id", "link_id")
            want = want.join(have, ["pair_id", "link_id"])
        base = want.groupBy("link_id").agg(F.count(F.lit(1)).cast("double").alias("n"))
    return base.join(found, "link_id", "left").select("link_id", F.coalesce(F.try_divide("total", "n"), F.lit(0.0)).alias("p"), F.coalesce("support", F.lit(0)).alias("support"))


def transfer_of_sets(twins: DataFrame, links: DataFrame, sets: DataFrame, left: str, right: str, path: Callable[[str], str]) -> DataFrame:
    """``transfer_attr`` where every twin counts, for twins that grow with the data: (l_id, r_id), each once; ``sets`` and ``path``: as ``total_shares`` takes them."""
    n = F.broadcast(twins.agg(F.count(F.lit(1)).cast("double").alias("n")))
    found = total_shares(twins, links, sets, left, right, path)
    return links.select("link_id").crossJoin(n).join(found, "link_id", "left").select("link_id", F.coalesce(F.try_divide("total", "n"), F.lit(0.0)).alias("p"), F.coalesce("support", F.lit(0)).alias("support"))


def transfer_rel(twins: DataFrame, relations: DataFrame, ob_twins: DataFrame, left: str, right: str, threshold: float = 0.0) -> DataFrame:
    """(want_rel, have_rel, p): share of the right entity's members that the left one has, itself or as a twin above ``threshold``."""
    ids = twins.select("pair_id", "l_id", "r_id")
    l = relations.filter(F.col("source") == left).join(ids, F.col("entity_id") == F.col("l_id")).select("pair_id", F.col("rel").alias("want_rel"), F.col("target_id").alias("lt"))
    r = relations.filter(F.col("source") == right).join(ids, F.col("entity_id") == F.col("r_id")).select("pair_id", F.col("rel").alias("have_rel"), F.col("target_id").alias("rt"))
    strong = ob_twins.filter(F.col("d") > threshold).select(F.col("l_id").alias("lt"), F.col("r_id").alias("rt"))
    same = relations.filter(F.col("source") == left).select(F.col("target_id").alias("lt")).distinct().withColumn("rt", F.col("lt"))
    known = strong.unionByName(same).distinct()
    met = r.join(known, "rt").join(l, ["pair_id", "lt"]).groupBy("pair_id", "want_rel", "have_rel").agg(F.count_distinct("rt").alias("n"))
    size = r.groupBy("pair_id", "have_rel").agg(F.count_distinct("rt").alias("m"))
    share = met.join(size, ["pair_id", "have_rel"]).groupBy("want_rel", "have_rel").agg(F.sum(F.col("n") / F.col("m")).alias("total"))
    n = twins.agg(F.count(F.lit(1)).cast("double").alias("n_twins"))
    return share.crossJoin(F.broadcast(n)).select("want_rel", "have_rel", (F.col("total") / F.col("n_twins")).alias("p"))


def transfer_cooccur(terms: DataFrame) -> DataFrame:
    """(want_attr, have_attr, p, support) from attributes that stand side by side on the same entity: the baseline without twins."""
    t = terms.select("source", "entity_id", "attr", "term").distinct()
    size = t.groupBy("source", "entity_id", "attr").agg(F.count(F.lit(1)).alias("m"))
    w = t.withColumnRenamed("attr", "want_attr")
    h = t.withColumnRenamed("attr", "have_attr")
    met = w.join(h, ["source", "entity_id", "term"]).filter("want_attr <> have_attr").groupBy("source", "entity_id", "want_attr", "have_attr").agg(F.count(F.lit(1)).alias("n"))
    a, b = size.select("source", "entity_id", F.col("attr").alias("have_attr"), "m"), size.select("source", "entity_id", F.col("attr").alias("want_attr"))
    both = a.join(b, ["source", "entity_id"]).filter("want_attr <> have_attr").join(met, ["source", "entity_id", "want_attr", "have_attr"], "left")
    return both.groupBy("want_attr", "have_attr").agg(F.avg(F.coalesce(F.col("n") / F.col("m"), F.lit(0.0))).alias("p"), F.count(F.lit(1)).alias("support"))


def transfer_names(terms: DataFrame, left: str, right: str, least: float = 0.5) -> DataFrame:
    """(want_attr, have_attr, p) from the names alone, one less the share of letters to edit: the back-up where no twins are known."""
    a = terms.select("source", "attr").distinct()
    want, have = (a.filter(F.col("source") == s).select(F.col("attr").alias(c)) for s, c in ((left, "want_attr"), (right, "have_attr")))
    p = 1 - F.levenshtein("want_attr", "have_attr") / F.greatest(F.length("want_attr"), F.length("have_attr"))
    return want.crossJoin(F.broadcast(have)).select("want_attr", "have_attr", p.alias("p")).filter(F.col("p") >= least)  # names of two schemas


def link_report(links: DataFrame, belief: dict[int, float], transfer: DataFrame, top: int | None = None) -> DataFrame:
    """Confidence beside probability, the two rankings of a link."""
    c = links.sparkSession.createDataFrame([(int(k), float(v)) for k, v in belief.items()], "link_id int, c double")
    out = links.join(F.broadcast(c), "link_id").join(transfer, "link_id").select("want_source", "want_attr", "have_attr", "c", "p")
    return out if top is None else out.orderBy(F.desc("c"), "want_attr", "have_attr").limit(top)
