import random

import pytest
from pyspark.sql import functions as F

from laxfield.operators import search as S


def world(spark):
    """Entities with common and rare words, repeats, copies that tie, a word that all have and one without words; asks with unknown words."""
    rng = random.Random(11)
    words = {}
    for k in range(300):
        words[f"e{k}"] = ["all"] + [rng.choice(["red", "blue", "wide", f"r{rng.randrange(60)}"]) for _ in range(rng.randrange(1, 9))]
        words[f"c{k % 40}"] = list(words[f"e{k}"])
    words["only"] = ["all"]
    bags = spark.createDataFrame([*words.items(), ("none", [])], "entity_id string, words array<string>")
    asks = [(q, i, "a", rng.choice(["red", "blue", "wide", "unknown", f"r{rng.randrange(60)}"])) for q in range(80) for i in range(rng.randrange(1, 5))]
    asks += [(100, 0, "a", "all"), (101, 0, "a", "all"), (101, 1, "a", "red"), (102, 0, "a", "unknown"), (103, 0, "a", "red"), (104, 0, "a", "red"), (104, 1, "b", "red")]
    return bags, spark.createDataFrame(asks, "query_id long, pred_idx int, attr string, term string")


@pytest.mark.parametrize("top,entities", [(3, 2048), (3, 16), (100, 16), (1000, 2048)])
def test_matrix_equals_the_join_by_words(spark, monkeypatch, top, entities):
    """All answers ranked by the join, cut after it, are what the matrix gives: scores, ties and places."""
    monkeypatch.setattr(S, "ENTITIES", entities)
    bags, asks = world(spark)
    terms = bags.select("entity_id", F.explode("words").alias("term")).withColumn("tf", F.lit(1).cast("long"))
    want = sorted(tuple(r) for r in S.keyword_search(asks, terms, None).filter(F.col("rank") <= top).select("query_id", "entity_id", "p", "rank").collect())
    for found in (S.keyword_search_bags(asks, bags.repartition(5), top), S.keyword_search(asks, terms, top)):
        assert sorted(tuple(r) for r in found.collect()) == want
    assert {w[0] for w in want} >= {101, 103, 104} and 100 not in {w[0] for w in want}  # a word that all have weighs nothing


def test_no_row_for_each_query_and_entity(spark):
    """What kept the search from ending: common words join nearly every query with nearly every entity."""
    bags, asks = world(spark)
    plan = S.keyword_search_bags(asks, bags, 3)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "dot" not in plan


def test_many_words_take_the_join(spark, monkeypatch):
    monkeypatch.setattr(S, "VOCABULARY", 5)
    bags, asks = world(spark)
    assert S.keyword_search_bags(asks, bags, 3) is None
    terms = bags.select("entity_id", F.explode("words").alias("term")).withColumn("tf", F.lit(1).cast("long"))
    assert S.keyword_search(asks, terms, 3).filter("query_id = 103").count() == 3


def test_comparison_reads_orders_from_one_file(spark, sf):
    """Asks and answers of either method come from the file that the first run joins orders into, not from joins of their own."""
    from laxfield.workloads import Run, compare_search

    run = Run(spark, sf, "ORD")
    assert {r.method for r in compare_search(run).collect()} == {"relaxed", "keyword"}
    assert all("laxfield-orders" in f for f in run.right_terms.inputFiles())
    run.free()
