"""Exact dedup by deterministic block naming.

A text is cut into blocks of a fixed number of characters. The distinct blocks are
sorted and numbered, so equal blocks share one integer name and different blocks
never do. Adjacent names of a document are paired, the distinct pairs are sorted
and numbered again, and so on until one name is left for each document. Together with
the number of blocks that name identifies the text, without collisions.

Distribution: distinct blocks are found by an aggregation with map-side combine, so
a block that a third of the corpus shares is sent once by each task. Blocks are sorted by a 64-bit
key; that no two blocks share a key is verified, and if two do, the run is repeated with
SHA-256 as the key. A name is the rank in the whole sorted order, found by a range
partitioning and the row counts of its parts, so names don't depend on how rows are dealt. Only keys
and names meet in joins, never texts. A document leaves the rounds once it has one name.

Defined results: null text counts as empty; runs of ASCII white space count as one
space; empty texts form one group. Among rows of equal text the smallest id stays (null ids last);
of rows that repeat both id and text exactly one is marked kept. An empty table gives an
empty result. Other columns, whatever their names, are not looked at.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from laxfield.llm.common import cut, keep_or_drop, local_frame

BLOCK_CHARS = 512
#: Single blanks stay as they are, all other runs of white space become one.
_RUNS = r"[ \t\n\x0B\f\r]{2,}|[\t\n\x0B\f\r]"


def normalise(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), _RUNS, " ")


def _blocks(text: Column, chars: int) -> Column:
    found = F.regexp_extract_all(text, F.lit(f"(?s).{{1,{chars}}}"), F.lit(0))
    return F.when(F.size(found) == 0, F.array(F.lit(""))).otherwise(found)


def _numbered(distinct: DataFrame, by: list[str]) -> DataFrame:
    """``by`` and _name, the rank of each row in the order of ``by``, from 0."""
    dealt = distinct.select(*by).repartitionByRange(*by).sortWithinPartitions(*by)
    ranked = cut(dealt.select(*by, F.spark_partition_id().alias("_part"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("_at")))
    sizes = sorted((r["_part"], r["count"]) for r in ranked.groupBy("_part").count().collect())  # one row a partition
    before, rows = 0, []
    for part, n in sizes:
        rows.append((part, before))
        before += n
    offsets = local_frame(distinct.sparkSession, rows, StructType().add("_part", "integer").add("_before", "long"))
    return ranked.join(F.broadcast(offsets), "_part").select(*by, (F.col("_before") + F.col("_at")).alias("_name"))


def _keys_of_blocks(docs: DataFrame, chars: int, key) -> tuple[DataFrame, DataFrame] | None:
    text = docs.select(F.col("_id"), normalise(F.col("_text")).alias("_t"))
    distinct = (
        text.select(F.explode(_blocks(F.col("_t"), chars)).alias("_block"))
        .select(key(F.col("_block")).alias("_key"), "_block")
        .groupBy("_key", "_block")
        .agg(F.count(F.lit(1)).alias("_uses"))
    )
    names = cut(_numbered(distinct, ["_key"]))
    if names.groupBy("_key").count().filter("count > 1").limit(1).count():
        return None
    rows = text.select(
        F.monotonically_increasing_id().alias("_row"),
        "_id",
        F.sha2(F.encode("_t", "UTF-8"), 256).alias("_sha"),
        F.transform(_blocks(F.col("_t"), chars), key).alias("_keys"),
    )
    return names, cut(rows)


def block_names(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_chars: int = BLOCK_CHARS) -> DataFrame:
    """One row a document: _row, _id, _sha, _blocks (their number) and _name, the identity of its text."""
    docs = docs.select(F.col(id_col).alias("_id"), F.col(text_col).cast("string").alias("_text"))
    found = _keys_of_blocks(docs, block_chars, lambda b: F.xxhash64(b))
    found = found or _keys_of_blocks(docs, block_chars, lambda b: F.sha2(F.encode(b, "UTF-8"), 256))
    if found is None:
        raise RuntimeError("two different blocks share a SHA-256 digest")
    names, rows = found
    most = rows.agg(F.max(F.size("_keys"))).first()[0] or 1
    state = rows.select("_row", F.size("_keys").alias("_blocks"), F.posexplode("_keys").alias("_at", "_key")).join(names, "_key").select("_row", "_blocks", "_at", "_name")
    state, done, width = cut(state), [], 1  # blocks that one name stands for
    while True:
        done.append(state.filter(F.col("_blocks") <= width).select("_row", "_name"))
        if most <= width:
            break
        pairs = state.filter(F.col("_blocks") > width).groupBy("_row", "_blocks", F.expr("_at div 2").cast("int").alias("_at")).agg(
            F.max(F.when(F.col("_at") % 2 == 0, F.col("_name"))).alias("_a"),
            F.coalesce(F.max(F.when(F.col("_at") % 2 == 1, F.col("_name"))), F.lit(-1)).alias("_b"),
        )
        pairs = cut(pairs)
        named = _numbered(pairs.select("_a", "_b").distinct(), ["_a", "_b"])
        state = cut(pairs.join(named, ["_a", "_b"]).select("_row", "_blocks", "_at", "_name"))
        width *= 2
    return rows.select("_row", "_id", "_sha", F.size("_keys").alias("_blocks")).join(reduce(DataFrame.unionByName, done), "_row")


def exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_chars: int = BLOCK_CHARS) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row of ``docs``."""
    named = cut(block_names(docs, id_col, text_col, block_chars))
    order = F.struct(F.col("_id").isNull(), F.col("_id"), F.col("_row"))
    groups = named.groupBy("_blocks", "_name").agg(F.min(order).alias("_first"), F.count(F.lit(1)).alias("_n"))
    groups = cut(groups.filter("_n > 1"))  # apart from the join, whose large partitions can then be split
    first = F.coalesce(F.col("_first._row"), F.col("_row"))
    return named.join(groups, ["_blocks", "_name"], "left").select(
        F.col("_id").alias("doc_id"),
        F.when(F.col("_n").isNull(), F.col("_id")).otherwise(F.col("_first._id")).alias("keep_id"),
        F.coalesce("_n", F.lit(1)).cast("long").alias("group_size"),
        (first == F.col("_row")).alias("kept"),
        F.col("_sha").alias("text_sha256"),
    )


def drop_exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the rows whose text an earlier row has; columns unchanged."""
    found = cut(exact_duplicates(docs, id_col, text_col))
    gone = found.filter(~F.col("kept"))
    other = gone.filter(~F.col("doc_id").eqNullSafe(F.col("keep_id"))).select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_sha"))
    twice = gone.filter(F.col("doc_id").eqNullSafe(F.col("keep_id"))).select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_sha")).distinct()
    sha = F.sha2(F.encode(normalise(F.col(text_col).cast("string")), "UTF-8"), 256)
    marked = docs.withColumn("_id", F.col(id_col)).withColumn("_sha", sha)
    marked = keep_or_drop(marked, other, ["_id", "_sha"], "left_anti")
    n = twice.count()
    if n:  # rows that repeat id and text: one of each stays
        once = keep_or_drop(marked, twice, ["_id", "_sha"], "left_semi", n).dropDuplicates(["_id", "_sha"])
        marked = keep_or_drop(marked, twice, ["_id", "_sha"], "left_anti", n).unionByName(once)
    return marked.select(*[F.col(f"`{c}`") for c in docs.columns])
