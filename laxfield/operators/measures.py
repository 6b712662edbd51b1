"""Accuracy and cost measures."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window


def average_precision(ranked: DataFrame, score: str, label: str, ties: str = "pair_id", by: str | None = None) -> DataFrame:
    """Mean of the precisions at the relevant places of each ranking (one ranking if ``by`` is None)."""
    part = [by] if by else []
    order = Window.partitionBy(*part).orderBy(F.desc(score), ties)
    run = order.rowsBetween(Window.unboundedPreceding, 0)
    at = ranked.select(*part, F.col(label).cast("int").alias("hit"), F.row_number().over(order).alias("k"), F.sum(F.col(label).cast("int")).over(run).alias("found"))
    return at.filter("hit = 1").groupBy(*part).agg(F.round(F.avg(F.col("found") / F.col("k")), 6).alias("ap"), F.count(F.lit(1)).alias("relevant"))


def mean_average_precision(ranked: DataFrame, score: str, label: str, ties: str, by: str) -> DataFrame:
    return average_precision(ranked, score, label, ties, by).agg(F.round(F.avg("ap"), 6).alias("map"))


def precision_recall(beliefs: DataFrame, threshold: float, label: str = "label", score: str = "d") -> DataFrame:
    hit = (F.col(score) > threshold).cast("int")
    s = beliefs.agg(F.sum(hit).alias("said"), F.sum(label).alias("real"), F.sum(hit * F.col(label)).alias("both"))
    ratio = lambda a, b: F.round(F.coalesce(F.try_divide(F.col(a), F.col(b)), F.lit(0.0)), 6)
    return s.select("said", "real", "both", ratio("both", "said").alias("precision"), ratio("both", "real").alias("recall"))


def belief_histogram(beliefs: DataFrame, bins: int = 10, score: str = "d") -> DataFrame:
    cell = F.least(F.floor(F.round(F.col(score), 6) * bins), F.lit(bins - 1)).cast("int")
    return beliefs.groupBy(cell.alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def transfer_correlation(estimated: DataFrame, reference: DataFrame, on: list[str]) -> DataFrame:
    both = estimated.select(*on, F.col("p").alias("a")).join(reference.select(*on, F.col("p").alias("b")), on)
    return both.agg(F.round(F.corr("a", "b"), 6).alias("corr"), F.count(F.lit(1)).alias("n_links"))


def intended_ranks(answers: DataFrame, intended: DataFrame) -> DataFrame:
    """(query_id, n_terms, rank): place of the intended entity, null where it is missing."""
    found = answers.select(F.col("query_id").alias("q"), "entity_id", "rank")
    return intended.join(found, (F.col("query_id") == F.col("q")) & (F.col("intended_id") == F.col("entity_id")), "left").select("query_id", "n_terms", "rank")


def success_at(ranks: DataFrame, ks: tuple[int, ...] = (1, 10, 100)) -> DataFrame:
    hit = [F.round(F.avg(F.coalesce((F.col("rank") <= k).cast("double"), F.lit(0.0))), 6).alias(f"at_{k}") for k in ks]
    return ranks.groupBy("n_terms").agg(*hit)


def search_map(ranks: DataFrame) -> DataFrame:
    """With one relevant entity a query's average precision is the reciprocal of its rank."""
    return ranks.groupBy("n_terms").agg(F.round(F.avg(F.coalesce(F.lit(1.0) / F.col("rank"), F.lit(0.0))), 6).alias("map"))


@dataclass
class Trace:
    """Counters of one interactive search."""

    variants_possible: int = 0
    variants_run: int = 0
    selections_run: int = 0
    joins_run: int = 0
    cache_hits: int = 0
    first_result_s: float | None = None
    total_s: float = 0.0
