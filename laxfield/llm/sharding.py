"""Sharding on a consistent-hash ring with virtual nodes and bounded loads.

A document's key is its id. The ring is cut into cells; virtual nodes stand at cell borders, so
all keys of a cell have the same owner. Each shard has a bound, and the bounds add up to the
number of rows while none differs from another by more than one. A shard keeps its
own keys in ring order up to its bound; every key beyond continues clockwise to the
first shard that has room after all shards took their own.

Only counts of cells meet on the driver (a fixed number, whatever the input), where the walk
of the overflow is worked out as ranges of ranks. Rows get their rank inside
a cell, a window over one small part of the ring, and join the ranges by broadcast. Groups of
equal texts have different ids, so a hot group spreads over the ring.

Law: ``rows`` - shard counts differ by one at most. Defined results: null text has no bytes; null
ids hash like any value; rows that repeat an id lie side by side in the ring and may
be parted by a bound; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

CELLS, VIRTUAL = 1 << 14, 128


def ring(shards: int, cells: int = CELLS, virtual: int = VIRTUAL) -> list[int]:
    """Owner of each cell: the virtual node at or before its border, found clockwise."""
    nodes: dict[int, int] = {}
    for shard in range(shards):
        for v in range(virtual):
            at = int.from_bytes(hashlib.sha256(f"{shard}/{v}".encode()).digest()[:8], "big") % cells
            while at in nodes:  # a border holds one node
                at = (at + 1) % cells
            nodes[at] = shard
    owner, now = [0] * cells, nodes[max(nodes)]
    for cell in range(cells):
        now = nodes.get(cell, now)
        owner[cell] = now
    return owner


def bounds(rows: int, shards: int) -> list[int]:
    return [rows // shards + (s < rows % shards) for s in range(shards)]


def walk(counts: list[int], owner: list[int], bound: list[int]) -> list[tuple[int, int, int, int, int]]:
    """(cell, first rank, end rank, shard, first slot) ranges that place every key."""
    room, slot, ranges, beyond = list(bound), [0] * len(bound), [], []

    def put(cell, low, n, shard):
        ranges.append((cell, low, low + n, shard, slot[shard]))
        slot[shard] += n
        room[shard] -= n

    for cell, n in enumerate(counts):
        own = min(n, room[owner[cell]])
        if own:
            put(cell, 0, own, owner[cell])
        if n > own:
            beyond.append((cell, own, n - own))
    cells = len(counts)
    for cell, low, n in beyond:
        step = cell
        while n:
            step = (step + 1) % cells
            take = min(n, room[owner[step]])
            if take:
                put(cell, low, take, owner[step])
                low, n = low + take, n - take
    return ranges


def shard(docs: DataFrame, shards: int = 8, id_col: str = "doc_id", text_col: str = "text", cells: int = CELLS, virtual: int = VIRTUAL) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, owner_shard (where the ring alone would put the row)."""
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(
        F.col(id_col).alias("_id"),
        (F.octet_length(text) + F.lit(1)).cast("long").alias("_size"),
        F.crc32(F.encode(text, "UTF-8")).alias("_crc"),
        F.xxhash64(F.col(id_col)).alias("_h"),
    ).withColumn("_cell", F.pmod(F.col("_h"), F.lit(cells)).cast("int"))
    counted = docs.select(F.pmod(F.xxhash64(F.col(id_col)), F.lit(cells)).cast("int").alias("_cell")).groupBy("_cell").count().collect()
    counts = [0] * cells
    for cell, n in counted:
        counts[cell] = n
    owner = ring(shards, cells, virtual)
    placed = [(*r, owner[r[0]]) for r in walk(counts, owner, bounds(sum(counts), shards))]
    ranges = spark.createDataFrame(placed, "_c int, _low long, _end long, shard int, _slot long, owner_shard int")
    rank = F.row_number().over(Window.partitionBy("_cell").orderBy("_h", "_id", "_size", "_crc")) - 1
    ranked = rows.withColumn("_rank", rank.cast("long"))
    joined = ranked.join(F.broadcast(ranges), (F.col("_cell") == F.col("_c")) & (F.col("_rank") >= F.col("_low")) & (F.col("_rank") < F.col("_end")))
    return joined.select(
        F.col("_id").alias("doc_id"),
        F.col("_size").alias("size"),
        F.col("_crc").alias("text_crc32"),
        F.lit("rows").alias("law"),
        "shard",
        (F.col("_slot") + F.col("_rank") - F.col("_low")).alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
        "owner_shard",
    )
