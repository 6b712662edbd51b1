"""Toxicity by a linear classifier on character n-grams scaled by naive Bayes log-count ratios.

Lower-cased text is hashed into n-grams of 3, 4 and 5 bytes. For each hashed n-gram the
log ratio of its smoothed shares among toxic and other training texts scales the feature, and a
regularised logistic regression on the scaled features is fitted by gradient steps. Only
n-grams whose ratio stands out against chance are kept, so the many neutral n-grams of
a long text can't add up. Fitted weights times ratios make one table; a score is
the sum of the table over the distinct kept n-grams of the whole text.

The counts are aggregated by Spark, and only kept n-grams of the training texts come to the driver.
Training takes at most ``per_class`` labelled texts of each class (those with the smallest
hash of their id); the bound is a parameter. Defined results: null counts as empty; an empty text has no
n-gram and gets the score of the bias; without training rows of both classes every score
is 0. Repeated label rows count once each label; repeated rows keep their rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from laxfield.llm.common import cut, smallest_hashes

BITS, SIZES, PER_CLASS = 20, (3, 4, 5), 2500
#: Texts that must hold a kept n-gram, and the least z value that sets its shares in the two classes apart.
LEAST, APART = 4, 4.0


def hashed(raw: bytes) -> np.ndarray:
    """Hashes of all n-grams of ``raw`` (with a blank on either side), size by size."""
    b = np.frombuffer(b" " + raw + b" ", np.uint8).astype(np.uint32)
    out, h = [], b.copy()
    for n in range(2, max(SIZES) + 1):
        if len(b) < n:
            break
        h = h[: len(b) - n + 1] * np.uint32(16777619) + b[n - 1 :]
        if n in SIZES:
            out.append((h * np.uint32(2654435761) + np.uint32(n * 40503)) >> np.uint32(32 - BITS))
    return np.concatenate(out) if out else np.zeros(0, np.uint32)


def _raw(text: str | None) -> bytes:
    return (text or "").encode("utf-8", "replace").lower()


def z_value(pos, neg, n1: int, n0: int):
    """How far the smoothed shares lie apart, of arrays or columns."""
    pooled = (pos + neg + 1) / (n1 + n0 + 2)
    return ((pos + 1) / (n1 + 2) - (neg + 1) / (n0 + 2)) / (pooled * (1 - pooled) * (1 / n1 + 1 / n0)) ** 0.5


class RatioClassifier:
    def __init__(self, table: np.ndarray | None = None, bias: float = -40.0):
        self.table, self.bias = table, bias

    @classmethod
    def fit(cls, features: list[np.ndarray], y: np.ndarray, least: int = LEAST, apart: float = APART, steps: int = 400, rate: float = 0.5, penalty: float = 1e-3) -> RatioClassifier:
        """``features``: the distinct n-grams of each text; ``least`` texts must hold an n-gram, ``apart`` is its least z value."""
        if not len(y) or y.min() == y.max():
            return cls()
        pos, neg = np.zeros(1 << BITS), np.zeros(1 << BITS)
        for f, label in zip(features, y):
            (pos if label else neg)[f] += 1
        n1, n0 = y.sum(), len(y) - y.sum()
        ratio = np.log((pos + 1) / (n1 + 2) / ((neg + 1) / (n0 + 2)))
        z = z_value(pos, neg, n1, n0)
        kept = np.flatnonzero((np.abs(z) >= apart) & (pos + neg >= least))
        if not len(kept):
            return cls(None, float(np.log(n1 / n0)))
        place = np.full(1 << BITS, -1, np.int64)
        place[kept] = np.arange(len(kept))
        rows = [place[f] for f in features]
        rows = [r[r >= 0] for r in rows]
        owner, column = np.repeat(np.arange(len(rows)), [len(r) for r in rows]), np.concatenate(rows)
        r = ratio[kept]
        w, bias, weight = np.zeros(len(kept)), 0.0, np.where(y == 1, 0.5 / n1, 0.5 / n0)
        gw, gb = np.full(len(kept), 1e-8), 1e-8
        for _ in range(steps):
            s = np.bincount(owner, (w * r)[column], len(y)) + bias
            e = (1 / (1 + np.exp(-np.clip(s, -30, 30))) - y) * weight
            g = np.bincount(column, e[owner], len(kept)) * r + penalty * w
            gw, gb = gw + g * g, gb + e.sum() ** 2
            w -= rate * g / np.sqrt(gw)
            bias -= rate * e.sum() / np.sqrt(gb)
        table = np.zeros(1 << BITS, np.float32)
        table[kept] = w * r
        return cls(table, float(bias))

    def scores(self, texts: list[str | None]) -> np.ndarray:
        total = np.full(len(texts), self.bias)
        if self.table is not None:
            live = self.table != 0
            for k, t in enumerate(texts):
                h = hashed(_raw(t))
                total[k] += self.table[np.unique(h[live[h]])].sum(dtype=np.float64)
        return 1 / (1 + np.exp(-np.clip(total, -40, 40)))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", learn: Column | None = None, per_class: int = PER_CLASS) -> RatioClassifier:
    learn = F.lit(True) if learn is None else learn
    known = labels.filter(learn & F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull()).select(F.col(id_col).alias("_id"), F.col(label_col).cast("int").alias("_y")).distinct()
    chosen = docs.sparkSession.createDataFrame(smallest_hashes(known, "_y", per_class), known.schema)
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).cast("string").alias("_text")).join(F.broadcast(chosen), "_id")

    def features(batches):
        for batch in batches:
            if batch.num_rows:
                found = [np.unique(hashed(_raw(t))).astype("<u4").tobytes() for t in batch.column(2).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.binary())], names=["_id", "_y", "_f"])

    def counted(batches):
        """Texts of this partition that hold each n-gram, by class."""
        n = np.zeros((2, 1 << BITS), np.int32)
        for batch in batches:
            for y, f in zip(batch.column(1).to_pylist(), batch.column(2)):
                n[y][np.frombuffer(f.as_buffer(), "<u4")] += 1
        some = np.flatnonzero(n.any(0))
        if len(some):
            yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(n[1][some].astype(np.int64)), pa.array(n[0][some].astype(np.int64))], names=["_g", "_pos", "_neg"])

    held = cut(texts.select(F.col("_id").cast("long").alias("_id"), "_y", "_text").mapInArrow(features, "_id long, _y int, _f binary"))
    size = {r["_y"]: r["count"] for r in held.groupBy("_y").count().collect()}
    if len(size) < 2:
        return RatioClassifier()
    sums = held.mapInArrow(counted, "_g long, _pos long, _neg long").groupBy("_g").agg(F.sum("_pos").alias("_pos"), F.sum("_neg").alias("_neg"))
    apart = F.abs(z_value(F.col("_pos"), F.col("_neg"), size[1], size[0])) >= APART
    kept = np.sort(np.array([r["_g"] for r in sums.filter(apart & (F.col("_pos") + F.col("_neg") >= LEAST)).select("_g").collect()], "<u4"))

    def of_kept(batches):
        for batch in batches:
            found = [np.intersect1d(np.frombuffer(f.as_buffer(), "<u4"), kept).astype("<u4").tobytes() for f in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.binary())], names=["_id", "_y", "_f"])

    rows = held.mapInArrow(of_kept, "_id long, _y int, _f binary").collect()  # at most per_class texts of each class, kept n-grams only
    rows.sort(key=lambda r: (r["_id"], r["_y"], bytes(r["_f"])))
    return RatioClassifier.fit([np.frombuffer(bytes(r["_f"]), "<u4") for r in rows], np.array([r["_y"] for r in rows], int))


def score(docs: DataFrame, model: RatioClassifier, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and score of every row. The table goes to each executor once."""
    shared = docs.sparkSession.sparkContext.broadcast((model.table, model.bias))  # 4 MB at most

    def run(batches):
        own = RatioClassifier(*shared.value)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(own.scores(batch.column(1).to_pylist()), pa.float64())], names=["doc_id", "score"])

    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("_text"))
    return slim.mapInArrow(run, "doc_id long, score double")
