"""Candidates for links between attributes and for twins between entities."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from laxfield.sources.catalogs import DATES

#: Least cosine of a twin candidate.
MIN_SCORE = 0.3


def attributes(terms: DataFrame) -> DataFrame:
    return terms.select("source", "attr").distinct().withColumn("kind", F.when(F.col("attr").isin(*DATES), "date").otherwise("text"))


def link_candidates(terms: DataFrame, rule: str = "same_kind", scope: str = "cross", min_overlap: float = 0.0, max_edits: int = 2) -> DataFrame:
    """(link_id, want_source, want_attr, have_source, have_attr), both directions; a driver-sized table.

    rule: all, same_kind, name (edit distance of the names) or value_overlap (share of common terms).
    scope: cross, within or any source.
    """
    a = attributes(terms)
    want = a.select(F.col("source").alias("want_source"), F.col("attr").alias("want_attr"), F.col("kind").alias("wk"))
    have = a.select(F.col("source").alias("have_source"), F.col("attr").alias("have_attr"), F.col("kind").alias("hk"))
    both = want.crossJoin(F.broadcast(have))
    same = F.col("want_source") == F.col("have_source")
    both = both.filter({"cross": ~same, "within": same & (F.col("want_attr") != F.col("have_attr")), "any": ~same | (F.col("want_attr") != F.col("have_attr"))}[scope])
    if rule == "same_kind":
        both = both.filter("wk = hk")
    elif rule == "name":
        both = both.filter(F.levenshtein("want_attr", "have_attr") <= max_edits)
    elif rule == "value_overlap":
        t = terms.select("source", "attr", "term").distinct()
        w = t.select(F.col("source").alias("want_source"), F.col("attr").alias("want_attr"), "term")
        h = t.select(F.col("source").alias("have_source"), F.col("attr").alias("have_attr"), "term")
        size = h.groupBy("have_source", "have_attr").count().withColumnRenamed("count", "n")
        met = w.join(h, "term").groupBy("want_source", "want_attr", "have_source", "have_attr").count().join(size, ["have_source", "have_attr"])
        met = met.filter(F.col("count") > min_overlap * F.col("n")).drop("count", "n")
        both = both.join(met, ["want_source", "want_attr", "have_source", "have_attr"], "left_semi")
    order = Window.orderBy("want_source", "want_attr", "have_source", "have_attr")  # attributes of a schema, not rows of data
    return both.select(F.row_number().over(order).alias("link_id"), "want_source", "want_attr", "have_source", "have_attr")


def tfidf(terms: DataFrame, attrs: DataFrame | None = None, tf: str = "raw") -> DataFrame:
    """(source, entity_id, term, df, w): each entity as one bag over its attributes, w = tf * ln(N / df).

    ``attrs``: (source, attr) rows of a schema, such as the representative ones; other attributes stay out of the bag.
    """
    use = terms if attrs is None else terms.join(F.broadcast(attrs.select("source", "attr")), ["source", "attr"], "left_semi")
    bag = use.groupBy("source", "entity_id", "term").agg(F.sum("tf").alias("tf"))
    n = terms.select("source", "entity_id").distinct().agg(F.count(F.lit(1)).cast("double").alias("n_all"))
    df = bag.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    scale = {"raw": F.col("tf"), "log": 1 + F.log("tf"), "binary": F.lit(1.0)}[tf]
    return bag.join(df, "term").crossJoin(F.broadcast(n)).select("source", "entity_id", "term", "df", (scale * F.log(F.col("n_all") / F.col("df"))).alias("w"))


def sample_ids(weights: DataFrame, source: str, n: int, salt: str = "") -> DataFrame:
    """The ``n`` entities with the smallest md5: a sample that is the same everywhere."""
    return first_ids(weights.filter(F.col("source") == source).select("entity_id").distinct(), n, salt)


def first_ids(ids: DataFrame, n: int, salt: str = "") -> DataFrame:
    """As ``sample_ids``, of distinct ids (entity_id)."""
    return ids.select("entity_id").orderBy(F.md5(F.concat(F.col("entity_id"), F.lit(salt)).cast("binary")), "entity_id").limit(n)


def cosine_pairs(weights: DataFrame, left: str, right: str, sample: int | None = 1000, min_score: float = MIN_SCORE) -> DataFrame:
    """(l_id, r_id, score): all pairs of a sampled left entity and a right one whose TF-IDF cosine is ``min_score`` or more.

    Nothing is capped. The terms of a left entity are put in order, the most frequent first; as long as the weights so
    far have a norm below ``min_score`` of the whole, they can't bring about the score without
    one of the others, so pairs meet over those others alone. Raising ``min_score`` shortens what has to meet.
    The cosine of the pairs that met is then taken over all their terms.
    """
    norms = weights.groupBy("source", "entity_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    ln = norms.filter((F.col("source") == left) & (F.col("norm") > 0)).select(F.col("entity_id").alias("l_id"), F.col("norm").alias("ln"))
    rn = norms.filter((F.col("source") == right) & (F.col("norm") > 0)).select(F.col("entity_id").alias("r_id"), F.col("norm").alias("rn"))
    l = weights.filter((F.col("source") == left) & (F.col("w") > 0)).select(F.col("entity_id").alias("l_id"), "term", F.col("w").alias("lw"), "df")
    if sample is not None:
        l = l.join(F.broadcast(sample_ids(weights, left, sample).withColumnRenamed("entity_id", "l_id")), "l_id", "left_semi")
    r = weights.filter((F.col("source") == right) & (F.col("w") > 0)).select(F.col("entity_id").alias("r_id"), "term", F.col("w").alias("rw"))
    met = r.select("r_id", "term").join(_probes(l, ln, min_score), "term").select("l_id", "r_id").distinct()
    dot = met.join(l.drop("df"), "l_id").join(r, ["r_id", "term"]).groupBy("l_id", "r_id").agg(F.sum(F.col("lw") * F.col("rw")).alias("dot"))
    score = F.round(F.col("dot") / (F.col("ln") * F.col("rn")), 9)
    return dot.join(ln, "l_id").join(rn, "r_id").select("l_id", "r_id", score.alias("score")).filter(F.col("score") >= min_score)


def _probes(l: DataFrame, ln: DataFrame, min_score: float) -> DataFrame:
    common_first = Window.partitionBy("l_id").orderBy(F.desc("df"), "term").rowsBetween(Window.unboundedPreceding, 0)
    reached = l.withColumn("so_far", F.sum(F.col("lw") * F.col("lw")).over(common_first)).join(ln, "l_id")
    return reached.filter(F.col("so_far") >= F.lit(min_score**2 - 1e-9) * F.col("ln") * F.col("ln")).select("l_id", "term")


def _spread(bags: DataFrame, *keep: str) -> DataFrame:
    """A row for each word. The outer explode keeps the optimizer from asking below this projection whether there are words, where they would be cut once more."""
    return bags.select(*keep, F.explode_outer("words").alias("term")).filter("term is not null")


def bag_weights(bags: DataFrame, source: str, df: DataFrame, n_all: int) -> DataFrame:
    """As ``tfidf``, of bags (entity_id, words) that are an entity's only one; ``df``: (term, df) of all bags of both sources."""
    tf = _spread(bags, "entity_id").groupBy("entity_id", "term").agg(F.count(F.lit(1)).alias("tf"))
    return tf.join(df, "term").select(F.lit(source).alias("source"), "entity_id", "term", "df", (F.col("tf") * F.log(F.lit(float(n_all)) / F.col("df"))).alias("w"))


def bag_df(*bags: DataFrame) -> DataFrame:
    """(term, df) of bags (entity_id, words) that are an entity's only one: what is shuffled is a row for each word of the language, not for each entity's."""
    held = reduce(DataFrame.union, [_spread(b.select(F.array_distinct("words").alias("words"))) for b in bags])
    return held.groupBy("term").agg(F.count(F.lit(1)).alias("df"))


def met_weights(l_bags: DataFrame, r_bags: DataFrame, left: str, right: str, df: DataFrame, n_all: int, sample: int, min_score: float = MIN_SCORE) -> DataFrame:
    """Those of the weights that ``cosine_pairs`` needs: of the sampled left bags, which are few, and of the right ones that meet them.

    Right words are held against the few that can bring about the score where they are read, so words of other entities aren't moved.
    """
    few = F.broadcast(first_ids(l_bags, sample))
    lw = bag_weights(l_bags.join(few, "entity_id", "left_semi"), left, df, n_all).persist(StorageLevel.MEMORY_AND_DISK)
    ln = lw.groupBy(F.col("entity_id").alias("l_id")).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("ln"))
    l = lw.filter("w > 0").select(F.col("entity_id").alias("l_id"), "term", F.col("w").alias("lw"), "df")
    asked = F.broadcast(_probes(l, ln, min_score).select("term").distinct())
    met = _spread(r_bags, "entity_id").join(asked, "term", "left_semi").select("entity_id").distinct().persist(StorageLevel.MEMORY_AND_DISK)
    few = met.limit(SMALL_IDS + 1).count() <= SMALL_IDS
    return lw.unionByName(bag_weights(r_bags.join(F.broadcast(met) if few else met, "entity_id", "left_semi"), right, df, n_all))


def brute_cosine_pairs(weights: DataFrame, left: str, right: str) -> DataFrame:
    """(l_id, r_id, score) of every left and right entity: the unpruned baseline, for small tables."""
    norms = weights.groupBy("source", "entity_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm")).filter("norm > 0")
    l, r = (norms.filter(F.col("source") == s).select(F.col("entity_id").alias(f"{k}_id"), F.col("norm").alias(f"{k}n")) for s, k in ((left, "l"), (right, "r")))
    lw, rw = (weights.filter(F.col("source") == s).select(F.col("entity_id").alias(f"{k}_id"), "term", F.col("w").alias(f"{k}w")) for s, k in ((left, "l"), (right, "r")))
    dot = l.crossJoin(r).join(lw, "l_id").join(rw, ["r_id", "term"]).groupBy("l_id", "r_id", "ln", "rn").agg(F.sum(F.col("lw") * F.col("rw")).alias("dot"))
    return dot.select("l_id", "r_id", F.round(F.col("dot") / (F.col("ln") * F.col("rn")), 9).alias("score"))


def random_pairs(weights: DataFrame, left: str, right: str, n: int, salt: str = "r") -> DataFrame:
    """``n`` pairs of unrelated draws, the base of non-twins."""
    return pair_up([weights.filter(F.col("source") == s).select("entity_id").distinct() for s in (left, right)], n, salt)


def pair_up(ids: list[DataFrame], n: int, salt: str = "r") -> DataFrame:
    """As ``random_pairs``, of the distinct ids (entity_id) of both sides."""
    sides = []
    for own, col, s in zip(ids, ("l_id", "r_id"), (f"{salt}l", f"{salt}r")):
        few = first_ids(own, n, s)
        by = Window.orderBy(F.md5(F.concat(F.col("entity_id"), F.lit(s)).cast("binary")), "entity_id")  # n rows
        sides.append(few.select(F.col("entity_id").alias(col), F.row_number().over(by).alias("rn")))
    return sides[0].join(sides[1], "rn").select("l_id", "r_id")


def twin_candidates(weights: DataFrame, left: str, right: str, sample: int | None = 1000, top: int = 100, random: int = 100, min_score: float = MIN_SCORE) -> DataFrame:
    """(pair_id, l_id, r_id, score, origin): the ``top`` best pairs by cosine and ``random`` unrelated ones; both parameters bound the table."""
    return number_pairs(cosine_pairs(weights, left, right, sample, min_score), random_pairs(weights, left, right, random) if random else None, top)


def number_pairs(cosine: DataFrame, unrelated: DataFrame | None, top: int) -> DataFrame:
    pairs = cosine.orderBy(F.desc("score"), "l_id", "r_id").limit(top).withColumn("origin", F.lit("cosine"))
    if unrelated is not None:
        pairs = pairs.unionByName(unrelated.select("l_id", "r_id", F.lit(0.0).alias("score"), F.lit("random").alias("origin")))
    pairs = pairs.groupBy("l_id", "r_id").agg(F.max("score").alias("score"), F.min("origin").alias("origin"))
    return pairs.select(F.row_number().over(Window.orderBy("l_id", "r_id")).cast("long").alias("pair_id"), "l_id", "r_id", "score", "origin")


def minhash_pairs(terms: DataFrame, left: str, right: str, bands: int = 24, rows: int = 2, least: float = 0.5, sets: DataFrame | None = None) -> DataFrame:
    """(l_id, r_id, jaccard): pairs that agree on a band of MinHash values, verified by their whole term sets.

    Blocking for corpora where even rare terms are too many. A pair of similarity s is met with probability
    1 - (1 - s ** rows) ** bands: 0.999 at 0.5 with the defaults.

    ``sets``: (source, entity_id, words), the words of an entity as a few lists instead of a row for each. Terms are known by 64-bit hash. Entities
    of one term set are looked at once, and sets that met are put side by side only if a bound from their parities lets them be similar enough.
    """
    sets = terms.select("source", "entity_id", F.array("term").alias("words")) if sets is None else sets
    every = sets.filter(F.col("source").isin(left, right)).select("source", "entity_id", F.transform("words", lambda w: F.xxhash64(w)).alias("hs"))
    whole = lambda x: x.groupBy("source", "entity_id").agg(F.array_distinct(F.flatten(F.collect_list("hs"))).alias("hs")).filter(F.size("hs") > 0)
    marks = whole(every).mapInArrow(_signer(bands, rows), f"source string, entity_id {every.schema['entity_id'].dataType.simpleString()}, {_CLASS}, keys array<long>, odd array<long>")
    marks = marks.persist(StorageLevel.MEMORY_AND_DISK)  # a few hundred bytes an entity, asked for by both sides; whole sets are gathered again where sets met
    one = marks.groupBy("source", "c", "c2", "n").agg(F.min("entity_id").alias("id"), F.first("keys").alias("keys"), F.first("odd").alias("odd"))  # the same for all of a term set
    member = marks.select("source", "c", "c2", "n", "entity_id").join(one.select("source", "c", "c2", "n", "id"), ["source", "c", "c2", "n"])
    like = met_sets(one, left, right, least).persist(StorageLevel.MEMORY_AND_DISK)
    ids = like.select(F.lit(left).alias("source"), F.col("l").alias("entity_id")).union(like.select(F.lit(right), "r")).distinct()
    ids = F.broadcast(ids) if ids.limit(SMALL_IDS + 1).count() <= SMALL_IDS else ids  # either way all of them; the sets of the others are not moved
    held = whole(every.join(ids, ["source", "entity_id"], "left_semi"))
    lt, rt = (held.filter(F.col("source") == s).select(F.col("entity_id").alias(c), F.col("hs").alias(h)) for s, c, h in ((left, "l", "lh"), (right, "r", "rh")))
    n = F.size(F.array_intersect("lh", "rh"))
    pairs = like.join(lt, "l").join(rt, "r").select("l", "r", (n / (F.size("lh") + F.size("rh") - n)).alias("jaccard")).filter(F.col("jaccard") >= least - 1e-12)
    ls, rs = (member.filter(F.col("source") == s).select(F.col("id").alias(k), F.col("entity_id").alias(c)) for s, k, c in ((left, "l", "l_id"), (right, "r", "r_id")))
    return pairs.join(ls, "l").join(rs, "r").select("l_id", "r_id", "jaccard")


_CLASS = "c long, c2 long, n int"
#: Entities up to which their ids are broadcast.
SMALL_IDS = 500_000
#: Cells, 64 a word, over which a set's terms are dealt; each keeps whether it holds an odd number.
ODD_WORDS = 8


def met_sets(one: DataFrame, left: str, right: str, least: float) -> DataFrame:
    """(l, r) of the sets that agree on a band and may have the similarity ``least``.

    Sets of n and m terms have it if, and only if, no more than (1 - least) / (1 + least) * (n + m) terms are in one alone, and where parities differ there is such a term.
    """
    keys = one.select("source", "id", "n", "odd", F.posexplode("keys").alias("band", "key"))
    sides = [keys.filter(F.col("source") == s).select("band", "key", F.col("id").alias(k), F.col("n").alias(f"{k}n"), *[F.col("odd")[j].alias(f"{k}{j}") for j in range(ODD_WORDS)]) for s, k in ((left, "l"), (right, "r"))]
    apart = reduce(Column.__add__, [F.bit_count(F.col(f"l{j}").bitwiseXOR(F.col(f"r{j}"))) for j in range(ODD_WORDS)])
    close = (F.least("ln", "rn") >= F.lit(least) * F.greatest("ln", "rn") - 1e-9) & (apart <= F.lit((1 - least) / (1 + least)) * (F.col("ln") + F.col("rn")) + 1e-9)
    l, r = (x.alias(k) for x, k in zip(sides, "lr"))
    return l.join(r, (F.col("l.band") == F.col("r.band")) & (F.col("l.key") == F.col("r.key")) & close).select("l", "r").distinct()


def _mix(h: np.ndarray, seed: int) -> np.ndarray:
    """Another 64-bit hash of each."""
    x = h + np.uint64((seed + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _signer(bands: int, rows: int) -> Callable:
    """(source, entity_id, c, c2, n, keys, odd) of (source, entity_id, hs): hashes of a set as a whole, its size, a key for each band, its parities."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in (whole.slice(i, 1000) for i in range(0, whole.num_rows, 1000)):
                hs = b.column(2)
                at = hs.offsets.to_numpy()
                h = hs.flatten().to_numpy().view(np.uint64)
                at, n = (at - at[0])[:-1].astype(np.int64), np.diff(at)
                keys = np.empty((len(n), bands), np.uint64)
                for band in range(bands):
                    k = np.full(len(n), band, np.uint64)
                    for row in range(rows):
                        k = _mix(k ^ np.minimum.reduceat(_mix(h, band * rows + row), at), 1000 + band)
                    keys[:, band] = k
                cell = _mix(h, 2000) >> np.uint64(64 - 6 - (ODD_WORDS - 1).bit_length())
                of = np.repeat(np.arange(len(n)), n)
                odd = np.zeros((len(n), ODD_WORDS), np.uint64)
                np.bitwise_xor.at(odd, (of, (cell >> np.uint64(6)).astype(np.int64)), np.uint64(1) << (cell & np.uint64(63)))
                sums = [np.add.reduceat(_mix(h, 3000 + i), at).view(np.int64) for i in range(2)]
                lists = [pa.ListArray.from_arrays(np.arange(0, x.size + 1, x.shape[1], dtype=np.int32), pa.array(x.ravel().view(np.int64))) for x in (keys, odd)]
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *map(pa.array, sums), pa.array(n.astype(np.int32)), *lists], ["source", "entity_id", "c", "c2", "n", "keys", "odd"])

    return run
