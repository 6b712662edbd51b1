"""Benchmark decontamination: size-partitioned MinHash containment search, then exact shingle containment.

The items of a test set are split into classes by the number of their distinct shingles
(powers of two). An item's sketch is its k smallest shingle hashes under one hash
function, its bottom-k MinHash; k is set for each class as the most shingles that an item of the
class may lack at the wanted containment, plus one. A document that holds enough of the
item therefore holds at least one of the k, however long it is: the search loses
nothing, and its index is a small part of the test set. All shingles of all documents are probed
against the sketches; what meets is a candidate pair.

Candidates are verified by counting the item's shingles, as strings, in the documents
of candidate pairs only. All of it is built-in functions: no Python on the main path. Work stays
in the row's task up to the counts, so a passage that a third of the corpus holds is
no hot key. Sketches and item shingles are broadcast behind a count of their rows and
joined by shuffle beyond it.

Defined results: null and empty texts hold nothing; items without words match nothing; an item with
fewer words than the shingle is one shingle of all its words. Rows that repeat a document id
are judged each on its own text, and the id is listed once an item with the best of
them. Repeated item ids are one item of all their shingles. Empty tables give no pairs.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from laxfield.llm import shingles as S
from laxfield.llm.common import BROADCAST_ROWS, cut, keep_or_drop

WIDTH, CONTAINMENT = 5, 0.8


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def item_shingles(items: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """Distinct (_item, _width, _shingle, _h) of all items."""
    words = S.with_words(items.select(F.col(id_col).alias("_item"), F.col(text_col).alias("_text")), "_text")
    words = words.filter((F.size("_words") > 0) & F.col("_item").isNotNull())
    parts = []
    for w in range(1, width + 1):
        own = words.filter(F.size("_words") >= w) if w == width else words.filter(F.size("_words") == w)
        both = F.arrays_zip(S.strings("_words", w).alias("s"), S.hashes("_words", w).alias("h"))
        parts.append(own.select("_item", F.explode(both).alias("_z")).select("_item", F.lit(w).alias("_width"), F.col("_z.s").alias("_shingle"), F.col("_z.h").alias("_h")))
    return reduce(DataFrame.unionByName, parts).distinct()


def sketches(shingles: DataFrame, containment: float) -> DataFrame:
    """The k smallest hashes of each item, k by size class."""
    size = shingles.groupBy("_item").agg(F.countDistinct("_h").alias("_m"))
    largest = F.pow(2, F.floor(F.log2("_m")) + 1) - 1
    k = F.floor(F.lit(1 - containment) * largest + 1e-9) + 1
    by_hash = Window.partitionBy("_item").orderBy("_h")
    ranked = shingles.select("_item", "_width", "_h").distinct().withColumn("_rank", F.row_number().over(by_hash))
    return ranked.join(size.select("_item", k.alias("_k")), "_item").filter("_rank <= _k").select("_item", "_width", "_h")


def _hits(docs: DataFrame, items: DataFrame, id_col: str, text_col: str, item_col: str = "item_id", item_text: str = "text", width: int = WIDTH, containment: float = CONTAINMENT) -> DataFrame:
    """_d, _copy (a hash of the text), _item, _m, _n: the pairs at or above ``containment``, row by row."""
    grams = cut(item_shingles(items, item_col, item_text, width))
    widths = sorted(r[0] for r in grams.select("_width").distinct().collect())
    slim = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    words = S.with_words(slim, "_text").select("_id", F.xxhash64("_text").alias("_copy"), "_words")

    def spread(column, to):
        def of_width(w):
            return F.transform(column("_words", w), lambda x: F.struct(F.lit(w).alias("_width"), x.alias(to)))

        every = [of_width(w) for w in widths]
        arrays = F.concat(*every) if every else F.array().cast(f"array<struct<_width:int,{to}:{'bigint' if to == '_h' else 'string'}>>")
        if len(widths) == 1:
            return lambda df, *keys: df.select(*keys, F.explode(column("_words", widths[0])).alias(to)).withColumn("_width", F.lit(widths[0]))
        return lambda df, *keys: df.select(*keys, F.explode(arrays).alias("_x")).select(*keys, "_x.*")

    index = _small(cut(sketches(grams, containment)))
    found = spread(S.hashes, "_h")(words, "_id", "_copy").join(index, ["_width", "_h"]).groupBy("_id", "_copy", "_item").agg(F.count(F.lit(1)).alias("_met"))
    found = cut(found.drop("_met"))

    size = grams.groupBy("_item").agg(F.countDistinct("_width", "_shingle").alias("_m"))
    of_docs = keep_or_drop(words, found.select("_id", "_copy").distinct(), ["_id", "_copy"], "left_semi")
    of_docs = of_docs.withColumn("_row", F.monotonically_increasing_id())  # rows may repeat
    exact = _small(grams.select("_item", "_width", "_shingle"))
    shared = (
        spread(lambda c, w: F.array_distinct(S.strings(c, w)), "_shingle")(of_docs, "_row", "_id", "_copy")
        .join(exact, ["_width", "_shingle"])
        .groupBy("_row", "_id", "_copy", "_item")
        .agg(F.count(F.lit(1)).alias("_n"))
    )
    pairs = shared.withColumnRenamed("_id", "_d").join(found.withColumnRenamed("_id", "_e"), (F.col("_d").eqNullSafe(F.col("_e"))) & (shared["_copy"] == found["_copy"]) & (shared["_item"] == found["_item"]), "left_semi")
    return pairs.join(_small(size), "_item").filter(F.col("_n") >= F.lit(containment) * F.col("_m") - 1e-9)


def contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kw) -> DataFrame:
    """doc_id, item_id, item_shingles, shared, containment of each pair at or above ``containment``."""
    out = _hits(docs, items, id_col, text_col, **kw)
    return out.groupBy(F.col("_d").alias("doc_id"), F.col("_item").alias("item_id"), F.col("_m").alias("item_shingles")).agg(F.max("_n").alias("shared")).select(
        "doc_id", "item_id", "item_shingles", "shared", F.round(F.col("shared") / F.col("item_shingles"), 6).alias("containment")
    )


def drop_contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kw) -> DataFrame:
    """``docs`` without the rows whose own text holds a test item; columns unchanged.

    A row goes by its id and text, so clean rows of the same id, or likewise without one, stay.
    """
    gone = cut(_hits(docs, items, id_col, text_col, **kw).select(F.col("_d").alias("_id"), "_copy").distinct())
    marked = docs.withColumn("_id", F.col(id_col)).withColumn("_copy", F.xxhash64(F.col(text_col)))
    return keep_or_drop(marked, gone, ["_id", "_copy"], "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
