"""Twins and links strengthen each other through the evidence until nothing changes."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class Beliefs:
    links: dict[int, float]
    twins: DataFrame
    scale: float  # what raw sums of the twins were divided by
    rounds: int
    history: list[float] = field(default_factory=list)


def _norm(x: np.ndarray, how: str) -> float:
    size = {"max": np.max, "sum": np.sum, "l2": lambda v: float(np.sqrt((v * v).sum()))}[how](x) if len(x) else 0.0
    return float(size) or 1.0


def gram_matrix(evidence: DataFrame) -> DataFrame:
    """(a, b, g): sum over pairs of the products of two links' evidence. Rows of a pair meet in one array, no self-join."""
    packed = evidence.groupBy("pair_id").agg(F.collect_list(F.struct("link_id", "s")).alias("e"))  # as many as there are links
    cells = packed.select("e", F.explode("e").alias("x")).select("x", F.explode("e").alias("y"))
    return cells.groupBy(F.col("x.link_id").alias("a"), F.col("y.link_id").alias("b")).agg(F.sum(F.col("x.s") * F.col("y.s")).alias("g"))


def score_twins(evidence: DataFrame, links: dict[int, float], scale: float | None = None) -> tuple[DataFrame, float]:
    """(pair_id, d) from the links' beliefs, divided by ``scale`` (default: the largest)."""
    spark = evidence.sparkSession
    c = spark.createDataFrame([(int(k), float(v)) for k, v in links.items()], "link_id int, c double")
    raw = evidence.join(F.broadcast(c), "link_id").groupBy("pair_id").agg(F.sum(F.col("s") * F.col("c")).alias("d"))
    if scale is None:
        scale = raw.agg(F.max("d")).first()[0] or 1.0
    return raw.select("pair_id", (F.col("d") / F.lit(float(scale))).alias("d")), float(scale)


def reinforce_matrix(s: np.ndarray, c0: float = 0.5, tol: float = 1e-12, max_iter: int = 200) -> tuple[np.ndarray, np.ndarray, float, int]:
    """(links, twins, scale, rounds) of an evidence matrix (pairs by links) that fits the driver, such as a sweep's."""
    c, rounds = np.full(s.shape[1], c0), 0
    for rounds in range(1, max_iter + 1):
        d = s @ c
        new = s.T @ (d / _norm(d, "max"))
        new = new / _norm(new, "max")
        change = float(np.abs(new - c).max()) if len(c) else 0.0
        c = new
        if change < tol:
            break
    d = s @ c
    return c, d / _norm(d, "max"), _norm(d, "max"), rounds


def two_means_of(x: np.ndarray, max_iter: int = 50) -> tuple[float, float, float]:
    """``two_means`` of values on the driver."""
    if not len(x):
        return 0.0, 0.0, 0.0
    a, b = float(x.max()), float(x.min())
    for _ in range(max_iter):
        up = np.abs(x - a) <= np.abs(x - b)
        new = (float(x[up].mean()) if up.any() else a, float(x[~up].mean()) if (~up).any() else b)
        if new == (a, b):
            break
        a, b = new
    return a, b, (a + b) / 2


def reinforce(evidence: DataFrame, c0: float | dict[int, float] = 0.5, norm: str = "max", tol: float = 1e-12, max_iter: int = 200, engine: str = "gram", activation: Callable[[Column], Column] | None = None) -> Beliefs:
    """Weighted iteration from ``c0``; beliefs are rescaled in each half round.

    gram: one aggregation builds the links' Gram matrix, and the rounds are matrix products
    on the driver (the number of links squared). distributed: two aggregations a round, needed
    for an ``activation`` on the twins, which isn't linear. Both give the same beliefs.
    """
    if engine == "gram" and activation is None:
        cells = gram_matrix(evidence).collect()
        ids = sorted({r.a for r in cells})
        place = {k: n for n, k in enumerate(ids)}
        g = np.zeros((len(ids), len(ids)))
        for r in cells:
            g[place[r.a], place[r.b]] = r.g
        c = np.array([c0[k] if isinstance(c0, dict) else c0 for k in ids], float)
        history = []
        for _ in range(max_iter):
            new = g @ c
            new /= _norm(new, norm)
            history.append(float(np.abs(new - c).max()) if len(c) else 0.0)
            c = new
            if history[-1] < tol:
                break
        links = dict(zip(ids, c.tolist()))
        twins, scale = score_twins(evidence, links)
        return Beliefs(links, twins, scale, len(history), history)
    evidence = evidence.persist()
    try:
        ids = sorted(r[0] for r in evidence.select("link_id").distinct().collect())
        links = {k: (c0[k] if isinstance(c0, dict) else c0) for k in ids}
        history = []
        spark = evidence.sparkSession
        for _ in range(max_iter):
            twins, scale = score_twins(evidence, links)
            d = twins.withColumn("d", activation(F.col("d"))) if activation else twins
            raw = {r[0]: r[1] for r in evidence.join(d, "pair_id").groupBy("link_id").agg(F.sum(F.col("s") * F.col("d"))).collect()}
            x = np.array([raw.get(k, 0.0) for k in ids])
            x = x / _norm(x, norm)
            if activation and ids:  # of the few links on one row, by the same expression
                x = np.array(spark.range(1).select(*[activation(F.lit(float(v))).alias(f"x{n}") for n, v in enumerate(x)]).first(), float)
            history.append(float(np.abs(x - np.array([links[k] for k in ids])).max()) if ids else 0.0)
            links = dict(zip(ids, x.tolist()))
            if history[-1] < tol:
                break
        twins, scale = score_twins(evidence, links)
        return Beliefs(links, twins, scale, len(history), history)
    finally:
        evidence.unpersist()


@dataclass(frozen=True)
class Sigmoid:
    """Amplifies strong beliefs and damps weak ones."""

    gain: float = 10.0
    midpoint: float = 0.5

    def __call__(self, x: Column) -> Column:
        return 1 / (1 + F.exp(F.lit(-self.gain) * (x - F.lit(self.midpoint))))


def principal_residual(evidence: DataFrame, links: dict[int, float]) -> float:
    """How far the beliefs are from an eigenvector of the Gram matrix (0: converged)."""
    cells = gram_matrix(evidence).collect()
    ids = sorted(links)
    place = {k: n for n, k in enumerate(ids)}
    g = np.zeros((len(ids), len(ids)))
    for r in cells:
        g[place[r.a], place[r.b]] = r.g
    c = np.array([links[k] for k in ids])
    c = c / np.linalg.norm(c)
    image = g @ c
    return float(np.linalg.norm(image - (c @ image) * c) / np.linalg.norm(image))


def reinforce_hard(evidence: DataFrame, min_s: float = 0.0, min_links: int = 2, min_share: float = 0.5, max_iter: int = 50) -> tuple[list[int], DataFrame]:
    """Links and twins (pair_id) kept by the outline loop: a twin needs ``min_links`` live links, a link needs the support of ``min_share`` of the live twins.

    Links are a schema's and come to the driver; twins stay a table.
    """
    rows = evidence.filter(F.col("s") > min_s).select("pair_id", "link_id").distinct().persist()
    live = sorted(r[0] for r in rows.select("link_id").distinct().collect())

    def kept_of(links: list[int]) -> tuple[DataFrame, DataFrame]:
        own = rows.filter(F.col("link_id").isin(links)) if links else rows.limit(0)
        return own, own.groupBy("pair_id").count().filter(F.col("count") >= min_links).select("pair_id")

    for _ in range(max_iter):
        own, kept = kept_of(live)
        support = {r[0]: r[1] for r in own.join(kept, "pair_id").groupBy("link_id").count().collect()}
        n = kept.count()
        new = sorted(k for k in live if support.get(k, 0) >= min_share * n and n)
        if new == live:
            break
        live = new
    return live, kept_of(live)[1]


def two_means(values: DataFrame, col: str = "d", max_iter: int = 50) -> tuple[float, float, float]:
    """(high centroid, low centroid, threshold halfway) of one-dimensional two-means started at the extremes.

    Of two centroids the nearer one is told by their midpoint, so a round is one aggregation over the values, at any size.
    """
    x = values.select(F.col(col).alias("x")).filter("x is not null").persist()
    try:
        b, a = x.agg(F.min("x"), F.max("x")).first()
        if a is None:
            return 0.0, 0.0, 0.0
        for _ in range(max_iter):
            up = F.abs(F.col("x") - F.lit(a)) <= F.abs(F.col("x") - F.lit(b))
            hi, lo = x.agg(F.avg(F.when(up, F.col("x"))), F.avg(F.when(~up, F.col("x")))).first()
            new = (a if hi is None else float(hi), b if lo is None else float(lo))
            if new == (a, b):
                break
            a, b = new
        return float(a), float(b), (a + b) / 2
    finally:
        x.unpersist()
