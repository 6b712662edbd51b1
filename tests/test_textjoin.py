import random

import pytest
from pyspark.sql import functions as F

from laxfield.operators import candidates as C
from laxfield.operators import model
from laxfield.operators import quantify as Q
from laxfield.operators import textjoin as T
from laxfield.sources.index import scratch


def runs(w):
    return {tuple(w[i : i + 3]) for i in range(len(w) - 2)}


def versions():
    """(id, side, words): texts with a common passage, in versions from copies to less than half alike, short ones and ones without a run."""
    rng, rows = random.Random(4), []
    hot = [f"h{k}" for k in range(12)]
    for k in range(30):
        base = [f"w{rng.randrange(400)}" for _ in range(rng.choice([3, 5, 20, 90]))]
        for v in range(6):
            w = [x if rng.random() > 0.06 * v else f"n{rng.randrange(400)}" for x in base]
            rows.append((10 * k + v, rng.randrange(2), w + hot * (v % 2)))
    return rows + [(1000, 0, []), (1001, 1, []), (1002, 0, ["a", "b"]), (1003, 1, ["a", "b"]), (1004, 0, None), (1005, 1, ["é", "ß", "é", "ß"]), (1006, 0, ["é", "ß", "é", "ß", "é"])]


@pytest.mark.parametrize("at_once", [3, 500])
def test_pairs_against_brute_force(spark, monkeypatch, at_once):
    """However blocks are dealt and however few cells there are, no pair is lost or there twice."""
    monkeypatch.setattr(T, "AT_ONCE", at_once)
    rows = versions()
    sets = {i: (s, runs(w or [])) for i, s, w in rows}
    want = sorted((a, b) for a, (s, x) in sets.items() for b, (t, y) in sets.items() if s == 0 and t == 1 and x and len(x & y) >= 0.5 * len(x | y))
    for about in (0, 10**6):
        found = T.similar_texts(spark.createDataFrame(rows, "id long, side int, words array<string>"), 0.5, lambda what: scratch(spark, what), about)
        assert sorted(tuple(r) for r in found.collect()) == want and len(want) > 50


def test_first_runs_are_sent_only_where_the_other_side_holds_half(spark):
    """What made the join too large: a run for each place of each text, though hardly a text has a twin."""
    texts = [(k, k % 2, [f"t{k}w{n}" for n in range(100)] + ["one", "common", "passage"]) for k in range(200)]
    sent = []
    path = lambda what: sent.append(scratch(spark, what)) or sent[-1]
    assert T.similar_texts(spark.createDataFrame(texts, "id long, side int, words array<string>"), 0.5, path, 20_000).count() == 0
    assert spark.read.parquet(sent[0]).count() == 0


def test_groups_of_copies_travel_once(spark):
    """40 texts on either side in 1600 pairs are 80 rows, not 1600 or more with the words of both."""
    pairs = spark.createDataFrame([(a, b) for a in range(40) for b in range(100, 140)] + [(50, 150)], "l long, r long")
    x = spark.range(200).select("id", F.array(F.lit("w")).alias("x"))
    rows = T.in_blocks(pairs, x, x, lambda what: scratch(spark, what)).collect()
    assert len(rows) == 82 and len({r.block for r in rows}) == 2
    assert sorted(len(r.partners) for r in rows) == [0] * 41 + [1] + [40] * 40


@pytest.mark.parametrize("at_once", [2, 500])
def test_shares_of_sets_equal_those_of_terms(spark, monkeypatch, at_once):
    monkeypatch.setattr(T, "AT_ONCE", at_once)
    rng = random.Random(6)
    word = lambda n: " ".join(f"w{rng.randrange(12)}" for _ in range(n))
    values = [("l", "e", f"a{k}", a, word(rng.randrange(6))) for k in range(9) for a in "xyz" if rng.random() < 0.8]
    values += [("r", "e", f"b{k}", a, word(rng.randrange(6))) for k in range(9) for a in "uv" if rng.random() < 0.8]
    values = spark.createDataFrame(values, "source string, etype string, entity_id string, attr string, value string")
    terms = model.to_terms(values)
    sets = values.select("source", "etype", "entity_id", "attr", model.tokens(F.col("value")).alias("words"))
    pairs = [(k, f"a{rng.randrange(10)}", f"b{n}") for k, n in enumerate(range(10))] + [(20, "a1", "b1"), (21, "a1", "b2"), (22, "a2", "b1"), (23, "a2", "b2")]
    pairs = spark.createDataFrame(list({(a, b): (k, a, b) for k, a, b in pairs}.values()), "pair_id long, l_id string, r_id string")
    links = C.link_candidates(terms)
    want = {r.link_id: r for r in Q.transfer_attr(pairs, links, terms, "l", "r").collect()}
    got = {r.link_id: r for r in Q.transfer_of_sets(pairs.select("l_id", "r_id"), links, sets, "l", "r", lambda what: scratch(spark, what)).collect()}
    assert got.keys() == want.keys() and any(r.p > 0 for r in want.values())
    for k, r in want.items():
        assert got[k].p == pytest.approx(r.p, abs=1e-12) and got[k].support == r.support
