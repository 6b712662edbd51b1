"""Directed similarity of attributes on pairs of entities: the evidence."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from laxfield.operators.textjoin import summed_shares

def overlap_share(want: Column, have: Column) -> Column:
    """Share of the have side's distinct terms that the want side holds too; null if there are none."""
    have = F.array_distinct(have)
    return F.when(F.size(have) > 0, F.size(F.array_intersect(have, want)) / F.size(have))


def attr_entropy(terms: DataFrame, mode: str = "terms") -> DataFrame:
    """(source, attr, h) in bits.

    terms: Shannon entropy of the attribute's term distribution; scaled: divided by the largest;
    membership: mean binary entropy of "an entity with this attribute holds the term"; none: 1.
    """
    if mode == "none":
        return terms.select("source", "attr").distinct().withColumn("h", F.lit(1.0))
    if mode == "membership":
        n = terms.select("source", "attr", "entity_id").distinct().groupBy("source", "attr").agg(F.count(F.lit(1)).alias("n"))
        df = terms.groupBy("source", "attr", "term").agg(F.count_distinct("entity_id").alias("df")).join(F.broadcast(n), ["source", "attr"])
        p = F.col("df") / F.col("n")
        bits = F.when((p > 0) & (p < 1), -(p * F.log2(p) + (1 - p) * F.log2(1 - p))).otherwise(0.0)
        return df.groupBy("source", "attr").agg(F.avg(bits).alias("h"))
    per = terms.groupBy("source", "attr", "term").agg(F.sum("tf").cast("double").alias("tf"))
    # -sum(p log p) with p = tf / n is log n - sum(tf log tf) / n: one pass, no second look at the terms
    h = per.groupBy("source", "attr").agg(F.sum("tf").alias("n"), F.sum(F.col("tf") * F.log2("tf")).alias("s"))
    h = h.select("source", "attr", F.greatest(F.lit(0.0), F.log2("n") - F.col("s") / F.col("n")).alias("h"))
    if mode == "scaled":
        top = h.agg(F.max("h").alias("top"))
        h = h.crossJoin(F.broadcast(top)).select("source", "attr", F.coalesce(F.try_divide("h", "top"), F.lit(0.0)).alias("h"))
    return h


def shares(twins: DataFrame, links: DataFrame, terms: DataFrame, left: str, right: str, cosine: bool = False) -> DataFrame:
    """(pair_id, link_id, share) for the non-zero shares; terms are read once a side. Links are a schema's and broadcast; how twins are joined depends on their size."""
    t = terms.select("source", "entity_id", "attr", "term", F.col("tf").cast("double").alias("tf"))
    ids = twins.select("pair_id", "l_id", "r_id")
    l = t.filter(F.col("source") == left).join(ids.select("pair_id", F.col("l_id").alias("entity_id")), "entity_id").select("pair_id", F.col("attr").alias("l_attr"), "term", F.col("tf").alias("ltf"))
    r = t.filter(F.col("source") == right).join(ids.select("pair_id", F.col("r_id").alias("entity_id")), "entity_id").select("pair_id", F.col("attr").alias("r_attr"), "term", F.col("tf").alias("rtf"))
    met = l.join(r, ["pair_id", "term"]).groupBy("pair_id", "l_attr", "r_attr").agg(F.count(F.lit(1)).cast("double").alias("n"), F.sum(F.col("ltf") * F.col("rtf")).alias("dot"))
    ls = l.groupBy("pair_id", "l_attr").agg(F.count(F.lit(1)).alias("ln"), F.sqrt(F.sum(F.col("ltf") * F.col("ltf"))).alias("lnorm"))
    rs = r.groupBy("pair_id", "r_attr").agg(F.count(F.lit(1)).alias("rn"), F.sqrt(F.sum(F.col("rtf") * F.col("rtf"))).alias("rnorm"))
    met = met.join(ls, ["pair_id", "l_attr"]).join(rs, ["pair_id", "r_attr"])
    same = F.col("dot") / (F.col("lnorm") * F.col("rnorm"))
    from_right = F.struct(F.lit(left).alias("want_source"), F.col("l_attr").alias("want_attr"), F.lit(right).alias("have_source"), F.col("r_attr").alias("have_attr"), (same if cosine else F.col("n") / F.col("rn")).alias("share"))
    from_left = F.struct(F.lit(right).alias("want_source"), F.col("r_attr").alias("want_attr"), F.lit(left).alias("have_source"), F.col("l_attr").alias("have_attr"), (same if cosine else F.col("n") / F.col("ln")).alias("share"))
    both = met.select("pair_id", F.explode(F.array(from_right, from_left)).alias("x")).select("pair_id", "x.*")
    return both.join(F.broadcast(links), ["want_source", "want_attr", "have_source", "have_attr"]).select("pair_id", "link_id", "have_source", "have_attr", "share")


def total_shares(twins: DataFrame, links: DataFrame, sets: DataFrame, left: str, right: str, path: Callable[[str], str]) -> DataFrame:
    """(link_id, total, support): over (l_id, r_id), each there once, the sum and number of the non-zero ``shares`` of a link.

    ``sets``: (source, entity_id, attr, words), the distinct words of a cell. An entity's words travel as one row, together with those of
    the pairs that it's in, so no word meets another in a join and nothing is gathered by pair."""
    own = sets.select("source", "entity_id", "attr", "words").repartition("entity_id")
    own = own.groupBy("entity_id", "source", "attr").agg(F.array_distinct(F.flatten(F.collect_list("words"))).alias("words")).filter(F.size("words") > 0)
    own = own.groupBy("entity_id", "source").agg(F.collect_list(F.struct("attr", "words")).alias("x"))
    l, r = (own.filter(F.col("source") == s).select(F.col("entity_id").alias("id"), "x") for s in (left, right))
    per = summed_shares(twins.select(F.col("l_id").alias("l"), F.col("r_id").alias("r")), l, r, path)
    from_right = F.struct(F.lit(left).alias("want_source"), F.col("l_attr").alias("want_attr"), F.lit(right).alias("have_source"), F.col("r_attr").alias("have_attr"), F.col("of_r").alias("total"))
    from_left = F.struct(F.lit(right).alias("want_source"), F.col("r_attr").alias("want_attr"), F.lit(left).alias("have_source"), F.col("l_attr").alias("have_attr"), F.col("of_l").alias("total"))
    both = per.select(F.explode(F.array(from_right, from_left)).alias("x"), "support").select("x.*", "support")
    return both.join(F.broadcast(links), ["want_source", "want_attr", "have_source", "have_attr"]).select("link_id", "total", "support")


def evidence(twins: DataFrame, links: DataFrame, terms: DataFrame, left: str, right: str, entropy: str | DataFrame = "scaled", measure: str = "share") -> DataFrame:
    """(pair_id, link_id, s), s > 0: the share of each pair and link, weighted by the entropy of the have side."""
    found = shares(twins, links, terms, left, right, measure == "cosine")
    if measure == "cosine":
        return found.select("pair_id", "link_id", F.col("share").alias("s")).filter("s > 0")
    h = attr_entropy(terms, entropy) if isinstance(entropy, str) else entropy
    h = h.select(F.col("source").alias("have_source"), F.col("attr").alias("have_attr"), "h")
    return found.join(F.broadcast(h), ["have_source", "have_attr"]).select("pair_id", "link_id", (F.col("share") * F.col("h")).alias("s")).filter("s > 0")
