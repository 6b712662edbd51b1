"""Verification of near-copy groups by exact shingle sets.

A document goes if any document of smaller id has five-word shingles that are similar enough. Most copies
are settled cheaply: documents are parted by the minimum of their shingles under each of a few hash
functions, and each is compared with the smallest one of each part, so a part of any size costs its
rows, not its pairs. The first pass takes the parts across the whole corpus, six for a document; the
second takes those within each group of close fingerprints and asks only for the documents that
the first one left.

What is still open then is searched exactly, in or out of groups. Shingles are put in one order, rare ones first; two
documents at the wanted similarity share one among the first few of each (all but as many
as they must have in common, and one more), so documents that meet there are compared and no pair is lost.
The order only needs to be the same for all: counts in hashed buckets are enough. Passages that many
documents hold come last in it, and a hot shingle's join can be split, as both sides are plain rows.

Before any two sets are put side by side, a bound from their parities is asked: a set's shingles are dealt over two
to four times as many cells, one bit each, which tells whether a cell holds an odd number. Where the bits of two sets
differ, the sets do, so a pair with too many differing bits can't be similar. Of the rest, each document's closest
pair is compared first and the others only if that one fails; what is compared is always the whole sets.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from laxfield.llm import shingles as S
from laxfield.llm.common import BROADCAST_ROWS, cut, keep_or_drop, lean

WIDTH, MINIMA = 5, 6
BUCKETS = 1 << 17


def shingle_sets(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """_id and _set of (_id, _text): distinct shingle hashes, of the whole sequence where words are fewer."""
    # the condition always holds; an expression that isn't deterministic keeps inferred filters on the sets from
    # being written out below it, where the text would be split again for each shingle
    words = S.with_words(docs, "_text").select("_id", F.when(F.spark_partition_id() >= 0, F.col("_words")).alias("_words"))
    whole = F.array(F.xxhash64(F.concat_ws(" ", "_words")))
    return words.select("_id", F.when(F.size("_words") < width, whole).otherwise(F.array_distinct(S.hashes("_words", width))).alias("_set"))


def verified_drops(docs: DataFrame, near: DataFrame, id_col: str, text_col: str, least: float) -> DataFrame:
    """_id of all documents that are copies of a smaller one; ``near``: (_id, _group), a document may be in several groups or none.

    Sets are hashed anew from the texts wherever some are asked for; only a few numbers of each are kept in between.
    """
    slim = docs.select(F.col(id_col).alias("_id"), F.col(text_col).cast("string").alias("_text")).filter("_id IS NOT NULL")
    kind = slim.schema["_id"].dataType.simpleString()
    marks = cut(shingle_sets(slim).mapInArrow(lean(_marks), f"_id {kind}, _n int, _mins array<long>, _same long, _odd binary"))
    one = marks.select("_id", "_n", F.posexplode("_mins").alias("_k", "_min"))
    gone = _copies(slim, marks, one, _leads(one, ["_k", "_min"]), ["_k", "_min"], least)
    left = keep_or_drop(marks.select("_id"), gone, ["_id"], "left_anti").distinct()
    asked = near.join(left, "_id", "left_semi").select("_group").distinct()
    there = cut(near.join(asked, "_group", "left_semi").join(marks.select("_id", "_n", "_mins"), "_id"))
    parts = there.select("_id", "_group", "_n", F.posexplode("_mins").alias("_k", "_min"))
    by = ["_group", "_k", "_min"]
    gone = cut(gone.union(_copies(slim, marks, keep_or_drop(parts, gone, ["_id"], "left_anti"), _leads(parts, by), by, least)))
    return cut(gone.union(_exact(slim, marks, gone, least)))


def _leads(parts: DataFrame, by: list[str]) -> DataFrame:
    """The smallest document of each part that has two or more rows."""
    led = parts.groupBy(*by).agg(F.min(F.struct("_id", "_n")).alias("_l"), F.count(F.lit(1)).alias("_rows")).filter("_rows > 1")
    return cut(led.select(*by, F.col("_l._id").alias("_lead"), F.col("_l._n").alias("_lead_n")))


def _copies(slim: DataFrame, marks: DataFrame, parts: DataFrame, leads: DataFrame, by: list[str], least: float) -> DataFrame:
    """_id of documents in ``parts`` whose shingles are ``least`` similar to those of the lead of one of their parts."""
    alike = F.least("_n", "_lead_n") >= F.lit(least) * F.greatest("_n", "_lead_n") - 1e-9  # a set too small can't be similar
    return _alike(slim, marks, cut(parts.join(leads, by).filter("_lead < _id").filter(alike).select("_id", "_lead").distinct()), least)


def _mixed(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of hashes, another function for each ``k``."""
    h = h + np.uint64(0x9E3779B97F4A7C15 * (k + 1) % 2**64)  # splitmix finish
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def odd_bits(key: np.ndarray, size: np.ndarray) -> list[bytes]:
    """For each set (``size`` of ``key``'s hashes one after the other), which cells hold an odd number; cells are a power of two, twice the size or more."""
    cells = np.left_shift(np.int64(64), np.ceil(np.log2(np.maximum(size / 32, 1))).astype(np.int64))
    ends = np.cumsum(cells)
    at = (_mixed(key, MINIMA) & np.repeat(cells - 1, size).astype(np.uint64)).astype(np.int64) + np.repeat(ends - cells, size)
    bits = np.packbits((np.bincount(at, minlength=int(ends[-1])) & 1).astype(np.uint8), bitorder="little").tobytes()
    return [bits[(e - c) // 8 : e // 8] for c, e in zip(cells.tolist(), ends.tolist())]


def least_apart(a: bytes, b: bytes) -> int:
    """A lower bound of the number of members that are in one set only, from the sets' ``odd_bits``."""
    x, y = int.from_bytes(a, "little"), int.from_bytes(b, "little")
    m, n = len(a) * 8, len(b) * 8
    while m > n:  # cells go by the low bits of a hash, so halves fold onto each other
        m //= 2
        x = (x >> m) ^ (x & ((1 << m) - 1))
    while n > m:
        n //= 2
        y = (y >> n) ^ (y & ((1 << n) - 1))
    return (x ^ y).bit_count()


def _marks(batches):
    for batch in batches:
        for start in range(0, batch.num_rows, 500):
            part = batch.slice(start, 500)
            size = part.column(1).value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)  # no set is empty
            key = part.column(1).flatten().to_numpy().view(np.uint64)
            ends = np.cumsum(size)
            mins = np.stack([np.minimum.reduceat(_mixed(key, k), ends - size) for k in range(MINIMA)], 1).view(np.int64)
            same = [xxhash.xxh64_intdigest(np.sort(key[e - n : e]).tobytes()) for n, e in zip(size.tolist(), ends.tolist())]
            yield pa.RecordBatch.from_arrays(
                [part.column(0), pa.array(size.astype(np.int32)), pa.array(list(mins), pa.list_(pa.int64())), pa.array(np.array(same, np.uint64).view(np.int64)), pa.array(odd_bits(key, size), pa.binary())],
                names=["_id", "_n", "_mins", "_same", "_odd"],
            )


def _not_too_far(least: float):
    """Pairs whose bound leaves them similar enough, with that bound."""

    def run(batches):
        for batch in batches:
            n = batch.column(2).to_numpy().astype(np.int64) + batch.column(4).to_numpy()
            far = np.array([least_apart(a, b) for a, b in zip(batch.column(3).to_pylist(), batch.column(5).to_pylist())], np.int64)
            use = pa.array(np.flatnonzero(far <= (1 - least) / (1 + least) * n + 1e-6))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(use), batch.column(1).take(use), pa.array(far).take(use)], names=["_id", "_lead", "_far"])

    return run


def _alike(slim: DataFrame, marks: DataFrame, pairs: DataFrame, least: float) -> DataFrame:
    """_id of the (_id, _lead) pairs whose shingles are ``least`` similar."""
    kind = slim.schema["_id"].dataType.simpleString()
    odd = marks.select("_id", "_n", "_odd")
    both = pairs.join(odd, "_id").join(odd.toDF("_lead", "_lead_n", "_lead_odd"), "_lead").select("_id", "_lead", "_n", "_odd", "_lead_n", "_lead_odd")
    close = cut(both.mapInArrow(lean(_not_too_far(least)), f"_id {kind}, _lead {kind}, _far long"))
    best = cut(close.groupBy("_id").agg(F.min(F.struct("_far", "_lead")).alias("_b")).select("_id", F.col("_b._lead").alias("_lead")))
    found = _compared(slim, best, least)
    rest = cut(keep_or_drop(close.select("_id", "_lead").join(best, ["_id", "_lead"], "left_anti"), found, ["_id"], "left_anti"))
    return cut(found.union(_compared(slim, rest, least)).distinct())


def _compared(slim: DataFrame, pairs: DataFrame, least: float) -> DataFrame:
    named = cut(pairs.select("_id").union(pairs.select("_lead")).distinct())
    few = shingle_sets(keep_or_drop(slim, named, ["_id"], "left_semi"))
    both = pairs.join(few, "_id").join(few.select(F.col("_id").alias("_lead"), F.col("_set").alias("_of")), "_lead")
    common = F.size(F.array_intersect("_set", "_of"))
    return cut(both.filter(common >= F.lit(least) * (F.size("_set") + F.size("_of") - common)).select("_id").distinct())


def _rare_first(counts: np.ndarray, least: float):
    """The first shingles of each set in the common order: as many as one of which a similar set must share.

    _mark holds the size of the set (from bit 32), the place of the shingle (from bit 1) and whether the document is still open.
    """

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 500):
                part = batch.slice(start, 500)
                size = part.column(2).value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
                key = part.column(2).flatten().to_numpy()
                doc = np.repeat(np.arange(len(size)), size)
                key = key[np.lexsort((key, counts[key & (BUCKETS - 1)], doc))]
                at = np.arange(len(key)) - np.repeat(np.cumsum(size) - size, size)
                use = at < (size - np.ceil(least * size - 1e-9).astype(np.int64) + 1)[doc]
                doc = doc[use]
                mark = size[doc] << 32 | at[use] << 1 | part.column(1).to_numpy()[doc]
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(doc)), pa.array(mark), pa.array(key[use])], names=["_id", "_mark", "_key"])

    return run


def _exact(slim: DataFrame, marks: DataFrame, gone: DataFrame, least: float) -> DataFrame:
    """_id of all documents not in ``gone`` that have a similar one of smaller id, gone or not; loses none."""
    first = marks.groupBy("_same").agg(F.min("_id").alias("_first"), F.count(F.lit(1)).alias("_rows")).filter("_rows > 1")
    again = cut(marks.select("_id", "_same").join(first, "_same").filter("_first < _id").select("_id").distinct())  # the smallest of equal sets stands for all
    ones = keep_or_drop(slim, again, ["_id"], "left_anti")
    held = shingle_sets(ones).select(F.explode_outer("_set").alias("_h")).groupBy(F.col("_h").bitwiseAND(F.lit(BUCKETS - 1)).alias("_b")).count().toArrow()
    counts = np.zeros(BUCKETS, np.int64)
    counts[held["_b"].to_numpy()] = held["count"].to_numpy()
    closed = gone.distinct().withColumn("_gone", F.lit(1))
    closed = F.broadcast(closed) if closed.count() <= BROADCAST_ROWS else closed
    asks = shingle_sets(ones).join(closed, "_id", "left").select("_id", F.when(F.col("_gone").isNull(), 1).otherwise(0).cast("long").alias("_open"), "_set")
    kind = slim.schema["_id"].dataType.simpleString()
    rows = asks.mapInArrow(lean(_rare_first(counts, least)), f"_id {kind}, _mark long, _key long")
    a, b = (rows.select(*[F.col(c).alias(f"{side}{c}") for c in rows.columns]) for side in "ab")  # alike on both sides, so one shuffle serves both
    size, place = (lambda s: F.shiftright(f"{s}_mark", 32)), (lambda s: F.shiftright(f"{s}_mark", 1).bitwiseAND(F.lit((1 << 31) - 1)))
    most = F.least(size("a") - place("a"), size("b") - place("b"))  # they can share, if this is the first they share
    need = F.lit(least / (1 + least)) * (size("a") + size("b")) - 1e-6
    met = a.join(b, (F.col("a_key") == F.col("b_key")) & (F.col("b_id") < F.col("a_id")) & (most * F.col("a_mark").bitwiseAND(F.lit(1)) >= need))  # 0 for those not asked
    pairs = cut(met.select(F.col("a_id").alias("_id"), F.col("b_id").alias("_lead")).distinct())
    return cut(again.union(_alike(slim, marks, pairs, least)))
