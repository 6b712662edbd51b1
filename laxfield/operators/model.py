"""Entities as long tables of terms; relationships and categories as further attributes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD_BREAK = r"[^\p{L}\p{N}]+"
KEYS = ["source", "etype", "entity_id", "attr"]


def tokens(col: Column, pattern: str = WORD_BREAK, min_len: int = 1) -> Column:
    """Lower-case words of a value, with repeats."""
    return F.filter(F.split(F.lower(col), pattern), lambda t: F.length(t) >= min_len)


#: What each pattern that words are broken at leaves as a word.
WORDS = {WORD_BREAK: r"[\p{L}\p{N}]+", "[ ]+": "[^ ]+"}


def tokens_of_many(col: Column, pattern: str = WORD_BREAK) -> Column:
    """``tokens`` for very many short values: by the words instead of the breaks, whose pattern Spark compiles anew for each value."""
    return F.regexp_extract_all(F.lower(col), F.lit(WORDS[pattern]), F.lit(0)) if pattern in WORDS else tokens(col, pattern)


def has_token(col: Column, pattern: str = WORD_BREAK) -> Column:
    return F.lower(col).rlike(WORDS[pattern]) if pattern in WORDS else F.size(tokens(col, pattern)) > 0


def to_words(values: DataFrame, pattern: str = WORD_BREAK) -> DataFrame:
    """(source, etype, entity_id, attr, term, tf) with a row for each word of a value, tf 1: nothing is gathered, so nothing is shuffled."""
    return values.select(*KEYS, F.explode(tokens(F.col("value"), pattern)).alias("term")).withColumn("tf", F.lit(1).cast("long"))


def to_terms(values: DataFrame, pattern: str = WORD_BREAK) -> DataFrame:
    """(source, etype, entity_id, attr, term, tf) from rows of values."""
    return to_words(values, pattern).groupBy(*KEYS, "term").agg(F.sum("tf").alias("tf"))


def wide_to_values(df: DataFrame, id_col: str, attrs: list[str], source: str, etype: str) -> DataFrame:
    """Values of the columns of a wide table; structs and lists are flattened, other types rendered as text."""
    flat = []
    for a in attrs:
        kind = df.schema[a].dataType.typeName()
        if kind == "struct":
            flat += [(f"{a}.{f.name}", F.array(F.col(f"{a}.{f.name}").cast("string"))) for f in df.schema[a].dataType.fields]
        else:
            flat.append((a, F.col(a).cast("array<string>") if kind == "array" else F.array(F.col(a).cast("string"))))
    cells = F.array(*[F.struct(F.lit(n).alias("attr"), c.alias("vs")) for n, c in flat])
    rows = df.select(F.col(id_col).cast("string").alias("entity_id"), F.explode(cells).alias("c"))
    return rows.select(F.lit(source).alias("source"), F.lit(etype).alias("etype"), "entity_id", "c.attr", F.explode("c.vs").alias("value")).filter("value is not null")


def pivot_category(df: DataFrame, id_col: str, col: str, prefix: str = "ISA-") -> DataFrame:
    """(entity_id, attr, term): for each category one attribute that is true or false. Categories are a small domain."""
    names = df.filter(F.col(col).isNotNull()).select(F.col(col).cast("string").alias("_cat")).distinct()
    both = df.select(F.col(id_col).cast("string").alias("entity_id"), F.col(col).cast("string").alias("_own")).crossJoin(F.broadcast(names))
    held = F.coalesce(F.col("_own") == F.col("_cat"), F.lit(False))
    return both.select("entity_id", F.concat(F.lit(prefix), "_cat").alias("attr"), F.when(held, "true").otherwise("false").alias("term"))


def relation_terms(links: DataFrame, terms: DataFrame, attrs: list[str] | None = None) -> DataFrame:
    """The terms of the entities that a relationship leads to, under the relationship's name."""
    of = terms.filter(F.col("attr").isin(attrs)) if attrs else terms
    of = of.select(F.col("entity_id").alias("target_id"), F.col("etype").alias("target_etype"), "term").distinct()
    met = links.select("source", "etype", "entity_id", F.col("rel").alias("attr"), "target_etype", "target_id").join(of, ["target_etype", "target_id"])
    return met.groupBy(*KEYS, "term").agg(F.count(F.lit(1)).alias("tf"))


def attr_stats(values: DataFrame, exact: bool = True) -> DataFrame:
    """Fill rate, distinct values (by 64-bit hash, so that no long value is shuffled), selectivity and mean bytes of each attribute."""
    total = values.groupBy("source").agg(F.count_distinct("entity_id").alias("n_entities"))
    count = F.count_distinct if exact else F.approx_count_distinct
    per = values.groupBy("source", "attr").agg(
        count("entity_id").alias("filled"), count(F.xxhash64("value")).alias("n_values"), F.count(F.lit(1)).alias("n_cells"), F.avg(F.octet_length("value")).alias("avg_bytes")
    )
    return per.join(F.broadcast(total), "source").select(
        "source", "attr", "n_entities",
        F.round(F.col("filled") / F.col("n_entities"), 6).alias("fill"), "n_values",
        F.round(F.col("n_values") / F.col("n_cells"), 6).alias("selectivity"), F.round("avg_bytes", 6).alias("avg_bytes"),
    )


def tallies(cells: DataFrame) -> DataFrame:
    """(source, attr, value, n, cells): how many cells hold a value, and for how many of them it's the first. For attributes whose values are many times fewer than their cells."""
    each = cells.select("source", "attr", F.posexplode(F.filter("vs", F.isnotnull)).alias("at", "value"))
    return each.groupBy("source", "attr", "value").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("at") == 0).alias("cells"))


def tally_stats(tallies: DataFrame, entities: dict[str, int]) -> DataFrame:
    """As ``attr_stats``, where a cell is an entity's only one of the attribute; ``entities``: by source, those with a value."""
    total = tallies.sparkSession.createDataFrame(list(entities.items()), "source string, n_entities long")
    count, size = F.sum("n"), F.sum(F.col("n") * F.octet_length("value"))
    per = tallies.groupBy("source", "attr").agg(F.sum("cells").alias("filled"), F.count(F.lit(1)).alias("n_values"), count.alias("n_cells"), (size / count).alias("avg_bytes"))
    return per.join(F.broadcast(total), "source").select(
        "source", "attr", "n_entities",
        F.round(F.col("filled") / F.col("n_entities"), 6).alias("fill"), "n_values",
        F.round(F.col("n_values") / F.col("n_cells"), 6).alias("selectivity"), F.round("avg_bytes", 6).alias("avg_bytes"),
    )


def representative(stats: DataFrame, typed: tuple[str, ...] = (), max_bytes: float = 100, min_selectivity: float = 0.05, min_fill: float = 0.30) -> DataFrame:
    """(source, attr) of the short, selective and well-filled attributes of text; ``typed`` ones (dates, numbers) aren't text."""
    return stats.filter(~F.col("attr").isin(*typed) & (F.col("avg_bytes") <= max_bytes) & (F.col("selectivity") >= min_selectivity) & (F.col("fill") > min_fill)).select("source", "attr")
