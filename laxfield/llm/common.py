"""Helpers shared by the corpus operators: shared storage, lineage cuts, size-checked joins."""

from __future__ import annotations

import ctypes
import gc
import heapq
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

#: Rows of a key-only side (at most ~48 bytes each) up to which it is broadcast; beyond, a shuffle join.
BROADCAST_ROWS = 2_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as ``spark.checkpoint.dir`` names it.

    Only where the setting is absent in a local session, as in tests, a temporary folder
    of this machine is used; on a cluster its executors couldn't see it.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        if not sc._jsc.sc().getCheckpointDir().isDefined():
            sc.setCheckpointDir(named)
        return named.rstrip("/")
    current = sc._jsc.sc().getCheckpointDir()
    if not current.isDefined():
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="laxfield-"))
        current = sc._jsc.sc().getCheckpointDir()
    return current.get().rstrip("/")


def scratch(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/laxfield-{what}-{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared checkpoint folder; survives lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def keep_or_drop(docs: DataFrame, keys: DataFrame, on: list[str], how: str, rows: int | None = None) -> DataFrame:
    """Semi or anti join on small keys: broadcast behind a count, shuffled beyond it."""
    n = keys.count() if rows is None else rows
    right = F.broadcast(keys) if n <= BROADCAST_ROWS else keys
    cond = None
    for c in on:
        same = docs[c].eqNullSafe(right[c])
        cond = same if cond is None else cond & same
    return docs.join(right, cond, how)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def give_back() -> None:
    """Hands memory that this process has freed back to the system; without glibc only what pyarrow holds."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


#: What this process keeps from task to task, by a name that tells it from all else.
kept: dict[tuple, object] = {}


def let_go(but: tuple | None = None) -> None:
    """Forgets what is kept from task to task, except what is named ``but``."""
    for name in [k for k in kept if k != but]:
        del kept[name]


def lean(run: Callable) -> Callable:
    """``run`` of a mapInArrow. Its worker lives on through later stages, so each task gives back what it and those before it have freed.

    Of what earlier tasks have ``kept``, only what ``run.keeps`` names, if anything, stays.
    """
    keeps = getattr(run, "keeps", None)

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        let_go(keeps)
        give_back()
        try:
            yield from run(batches)
        finally:
            give_back()

    return wrapped


def local_frame(spark: SparkSession, rows: list[tuple], schema: StructType) -> DataFrame:
    """A few rows of the driver as a table. They travel as Arrow; plain ones would start Python workers of another kind on each executor, beside those of mapInArrow."""
    types = to_arrow_schema(schema)
    columns = [pa.array(c, f.type) for c, f in zip(zip(*rows), types)] if rows else [pa.array([], f.type) for f in types]
    return spark.createDataFrame(pa.Table.from_arrays(columns, schema=types), schema)


def smallest_hashes(rows: DataFrame, label: str, most: int) -> list[tuple]:
    """(_id, label) of the ``most`` ids of each label with the smallest hash; few labels are assumed.

    Counts first, then only ids below a hash that some half more than ``most`` should lie under come to the
    driver, distinct; where that proves too few the bound is raised. So no task ranks all rows of a label.
    """
    rows = rows.select(F.col("_id"), F.col(label).alias("_label"))
    count = {r["_label"]: r["count"] for r in rows.groupBy("_label").count().collect()}
    share, found = {k: min(1.0, 1.5 * most / n) for k, n in count.items()}, {k: [] for k in count}
    asked, h = set(count), F.xxhash64("_id")
    while asked:
        bound = local_frame(rows.sparkSession, [(k, share[k]) for k in asked], rows.select("_label").schema.add("_share", "double"))
        low = rows.join(F.broadcast(bound), "_label").filter(F.pmod(h, F.lit(1 << 40)) < F.col("_share") * (1 << 40))
        for k in asked:
            found[k] = []
        for r in low.select("_id", "_label", F.pmod(h, F.lit(1 << 40)).alias("_h")).distinct().collect():
            found[r["_label"]].append((r["_h"], r["_id"]))
        asked = {k for k in asked if len(found[k]) < most and share[k] < 1}
        share.update({k: min(1.0, 4 * share[k]) for k in asked})
    return sorted((i, k) for k, v in found.items() for _, i in heapq.nsmallest(most, v))
