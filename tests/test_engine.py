import hashlib
import random

import pytest
from pyspark.sql import functions as F

from laxfield.functions.sql import register
from laxfield.operators import candidates as C
from laxfield.operators import measures as M
from laxfield.operators import model
from laxfield.operators import quantify as Q
from laxfield.operators import search as S
from laxfield.operators import similarity as E
from laxfield.plans.ask import Ask, Contains, parse_ask
from laxfield.plans.execute import Engine
from laxfield.sources import index

TERMS = "source string, etype string, entity_id string, attr string, term string, tf long"


def terms_of(spark, rows):
    return spark.createDataFrame([(s, "t", e, a, t, 1) for s, e, a, ts in rows for t in ts.split()], TERMS)


@pytest.fixture(scope="module")
def world(spark):
    """Random entities whose fields overlap, and links with probabilities."""
    rng = random.Random(7)
    rows = [("r", f"e{k}", a, " ".join({f"w{rng.randrange(12)}" for _ in range(3)})) for k in range(60) for a in ("p", "q", "s") if rng.random() < 0.8]
    links = {"a": [("p", 0.9), ("q", 0.5)], "b": [("q", 0.8), ("s", 0.3), ("p", 0.3)]}
    return rows, terms_of(spark, rows).persist(), links


def brute(rows, preds, links, soft=None):
    held = {}
    for _, e, a, ts in rows:
        held.setdefault(e, {}).setdefault(a, set()).update(ts.split())
    out = {}
    for e, attrs in held.items():
        p = 1.0
        for a, t in preds:
            best = max([w for h, w in links[a] if t in attrs.get(h, ())], default=0.0)
            p *= best or (soft or 0.0)
        if p and (soft is None or any(t in attrs.get(h, ()) for a, t in preds for h, _ in links[a])):
            out[e] = round(p, 9)
    return out


def test_one_pass_best_first_and_brute_force_agree(spark, world):
    rows, terms, links = world
    transfer = spark.createDataFrame([(a, h, p) for a, hs in links.items() for h, p in hs], "want_attr string, have_attr string, p double")
    asks = [[("a", "w1"), ("b", "w2")], [("a", "w3")], [("a", "w1"), ("a", "w4"), ("b", "w5")], [("b", "nothing")]]
    load = spark.createDataFrame([(q, i, a, t) for q, ps in enumerate(asks) for i, (a, t) in enumerate(ps)], "query_id long, pred_idx int, attr string, term string")
    every = S.search_onepass(load, terms, transfer, None, identity=False).collect()
    soft = S.search_onepass(load, terms, transfer, None, identity=False, soft=0.1).collect()
    for q, preds in enumerate(asks):
        want = brute(rows, preds, links)
        assert {r.entity_id: r.p for r in every if r.query_id == q} == want
        assert {r.entity_id: r.p for r in soft if r.query_id == q} == brute(rows, preds, links, 0.1)
        ask = Ask("e", tuple(Contains("e", a, t) for a, t in preds))
        for cache in (True, False):
            engine = Engine(terms) if cache else Engine(terms, cache=None)
            got = engine.search(ask, links, k=None, batch=8, absent=frozenset("ab"))
            assert {e: round(p, 9) for e, p, _ in got} == want
        some = Engine(terms).search(ask, links, k=5, absent=frozenset("ab"))
        assert len(some) == min(5, len(want)) and sorted((p for _, p, _ in some), reverse=True) == pytest.approx(sorted(want.values(), reverse=True)[: len(some)])


def test_cache_saves_work_and_k_stops_early(world):
    _, terms, links = world
    ask = Ask("e", (Contains("e", "a", "w1"), Contains("e", "b", "w2")))
    plain, cached = Engine(terms, cache=None), Engine(terms)
    plain.search(ask, links, k=None, batch=8, absent=frozenset("ab"))
    cached.search(ask, links, k=None, batch=8, absent=frozenset("ab"))
    assert cached.trace.selections_run < plain.trace.selections_run and cached.trace.cache_hits > 0
    few = Engine(terms)
    few.search(ask, links, k=1, absent=frozenset("ab"))
    assert few.trace.variants_run < few.trace.variants_possible == 6
    assert Engine(terms).search(ask, links, k=0) == []


def test_relationships(spark):
    terms = terms_of(spark, [("r", "c1", "label", "ann"), ("r", "c2", "label", "bob"), ("r", "s1", "label", "ann")])
    rel = spark.createDataFrame([("r", "o", f"o{k}", r, "x", t) for k, r, t in ((1, "for", "c1"), (2, "for", "c2"), (3, "by", "s1"))], "source string, etype string, entity_id string, rel string, target_etype string, target_id string")
    ask = parse_ask("FIND e WHERE e.buys IS c AND c.name HAS 'ann'")
    links = {"buys": [("for", 0.9), ("by", 0.2)], "name": [("label", 0.5)]}
    got = Engine(terms, rel).search(ask, links, k=None, absent=frozenset(("buys", "name")))
    assert [(e, round(p, 3)) for e, p, _ in got] == [("o1", 0.45), ("o3", 0.1)]
    load = spark.createDataFrame([(1, 1, "buys", "name", "ann")], "query_id long, pred_idx int, rel string, attr string, term string")
    t = spark.createDataFrame([("name", "label", 0.5)], "want_attr string, have_attr string, p double")
    rt = spark.createDataFrame([("buys", "for", 0.9), ("buys", "by", 0.2)], "want_rel string, have_rel string, p double")
    flat = S.search_onepass_rel(load, rel, terms, t, rt, None, identity=False).collect()
    assert {(r.entity_id, r.p) for r in flat} == {("o1", 0.45), ("o3", 0.1)}


def test_shares_are_directed_and_entropy_weighs(spark):
    terms = terms_of(spark, [("l", "a", "x", "one two three"), ("r", "b", "y", "one two"), ("r", "b", "z", "é")])
    twins = spark.createDataFrame([(1, "a", "b")], "pair_id long, l_id string, r_id string")
    links = C.link_candidates(terms)
    named = links.select("link_id", "want_attr", F.col("have_attr").alias("h"))
    got = {(r.want_attr, r.h): r.share for r in E.shares(twins, links, terms, "l", "r").join(named, "link_id").select("want_attr", "h", "share").collect()}
    assert got == {("x", "y"): 1.0, ("y", "x"): pytest.approx(2 / 3)}
    h = {r.attr: r.h for r in E.attr_entropy(terms).collect()}
    assert h["z"] == 0 and h["y"] == pytest.approx(1) and h["x"] == pytest.approx(1.584962, abs=1e-5)
    p = {(r.want_attr, r.h): r.p for r in Q.transfer_attr(twins, links, terms, "l", "r").join(named, "link_id").collect()}
    assert p["x", "y"] == 1.0 and p["x", "z"] == 0.0
    assert E.evidence(twins.limit(0), links, terms, "l", "r").count() == 0


def test_co_occurrence_example(spark):
    t = terms_of(spark, [("s", f"e{k}", a, v) for k, (f, n) in enumerate([("ann", "lee"), ("bob", "roe")]) for a, v in (("name", f"{f} {n}"), ("first", f))])
    got = {(r.want_attr, r.have_attr): r.p for r in Q.transfer_cooccur(t).collect()}
    assert got == {("name", "first"): 1.0, ("first", "name"): 0.5}


def test_measures_and_odd_values(spark):
    ranked = spark.createDataFrame([(1, 0.9, 1), (2, 0.8, 0), (3, 0.7, 1), (4, 0.6, 0)], "pair_id long, d double, label int")
    assert M.average_precision(ranked, "d", "label").first().ap == round((1 + 2 / 3) / 2, 6)
    pr = M.precision_recall(ranked, 0.75).first()
    assert (pr.precision, pr.recall) == (0.5, 0.5)
    assert M.precision_recall(ranked.limit(0), 0.5).count() == 1
    values = spark.createDataFrame([("s", "t", "1", "a", "...!"), ("s", "t", "2", "a", "Élan élan ß")], index.VALUES)
    assert {(r.entity_id, r.term, r.tf) for r in model.to_terms(values).collect()} == {("2", "élan", 2), ("2", "ß", 1)}


def test_index_round_trip_and_pruning(spark, world, tmp_path):
    _, terms, _ = world
    index.write_index(terms, str(tmp_path / "i"))
    back = index.read_index(spark, str(tmp_path / "i"))
    assert back.select(*terms.columns).exceptAll(terms).count() == 0 == terms.count() - back.count()
    plan = back.filter("attr = 'p' and term = 'w1'")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters" in plan and "PushedFilters" in plan


def test_sql_functions(spark):
    register(spark)
    assert spark.sql("select lax_tokens('É a, b!') t").first().t == ["é", "a", "b"]
    assert spark.sql("select overlap_share(array('a','b'), array('a','c')) s").first().s == 0.5
    rows = spark.sql("""select * from expand_variants("FIND e WHERE e.a HAS 'x'", '{"a": [["b", 0.5]]}', 5)""").collect()
    assert [(r.place, r.p, r.variant) for r in rows] == [(1, 1.0, "e.a HAS 'x'"), (2, 0.5, "e.b HAS 'x'")]


def test_pre_selection_loses_no_pair_above_the_bar(spark):
    rng = random.Random(9)
    rows = [(s, f"{s}{k}", "a", " ".join(f"w{int(rng.paretovariate(0.7))}" for _ in range(rng.randrange(1, 9)))) for s in "lr" for k in range(60)]
    weights = C.tfidf(terms_of(spark, rows).groupBy("source", "etype", "entity_id", "attr", "term").agg(F.sum("tf").alias("tf"))).persist()
    every = {(r.l_id, r.r_id): r.score for r in C.brute_cosine_pairs(weights, "l", "r").collect() if r.score > 0}
    for bar in (0.0, 0.3, 0.8):
        got = {(r.l_id, r.r_id): r.score for r in C.cosine_pairs(weights, "l", "r", None, bar).collect()}
        assert got == {k: v for k, v in every.items() if v >= bar}


def test_minhash_blocking_finds_the_similar_pairs(spark):
    rng = random.Random(6)
    rows = []
    for k in range(40):
        words = [f"t{rng.randrange(400)}" for _ in range(20)]
        rows += [("l", f"l{k}", "a", " ".join(words)), ("r", f"r{k}", "a", " ".join(words[: rng.randrange(8, 21)] + ["x"]))]
    terms = terms_of(spark, rows)
    bag = {(s, e): set(t.split()) for s, e, _, t in rows}
    j = lambda a, b: len(a & b) / len(a | b)
    want = {(f"l{a}", f"r{b}") for a in range(40) for b in range(40) if j(bag["l", f"l{a}"], bag["r", f"r{b}"]) >= 0.5}
    got = {(r.l_id, r.r_id) for r in C.minhash_pairs(terms, "l", "r").collect()}
    assert got <= want and len(got) >= 0.95 * len(want) > 10


def test_minhash_compares_only_sets_that_may_be_similar(spark):
    """Sets of a third in common meet in some band nearly always, and copies everywhere; put side by side are the similar sets alone."""
    rng = random.Random(8)
    common = [f"c{k}" for k in range(100)]
    rows = [(s, f"{s}{k}", "a", " ".join(common + [f"{s}{k}x{n}" for n in range(100)])) for s in "lr" for k in range(30)]
    base = [f"b{k}" for k in range(60)]
    rows += [(s, f"{s}copy{k}", "a", " ".join(base)) for s in "lr" for k in range(20)]
    rows += [(s, f"{s}near{k}", "a", " ".join(rng.sample(base, 54) + ["y"])) for s in "lr" for k in range(5)] + [("l", "l-long", "a", " ".join(f"v{k}" for k in range(3000))), ("r", "r-long", "a", " ".join(f"v{k}" for k in range(300, 3000)))]
    bag = {(s, e): set(t.split()) for s, e, _, t in rows}
    j = {(a[1], b[1]): len(bag[a] & bag[b]) / len(bag[a] | bag[b]) for a in bag for b in bag if a[0] == "l" and b[0] == "r"}
    seen, plain = [], C.met_sets
    C.met_sets = lambda *a: seen.append(plain(*a)) or seen[0]
    try:
        got = {(r.l_id, r.r_id): r.jaccard for r in C.minhash_pairs(terms_of(spark, rows), "l", "r", least=0.8).collect()}
    finally:
        C.met_sets = plain
    assert got == {k: pytest.approx(v) for k, v in j.items() if v >= 0.8} and len(got) > 400
    assert seen[0].count() < 60  # of 37 x 37 sets, 1332 pairs at a third and more


def test_words_of_a_text_are_split_once(spark):
    import time

    from laxfield.sources.catalogs import document_catalogs, each_gram, web_catalogs

    for make in (document_catalogs, web_catalogs):
        plan = make(spark, "/root/testdata/sf0.001").truth._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("split(") == plan.count("Relation ")
    long = spark.createDataFrame([(1, " ".join(f"w{k}" for k in range(20_000)))], "doc_id long, text string")
    began = time.time()
    assert each_gram(long.select("doc_id", model.tokens(F.col("text")).alias("w")), "w").groupBy("doc_id", "n").count().collect()[0]["count"] == 19_998
    assert time.time() - began < 30


def test_relationship_pieces_are_cached(spark):
    terms = terms_of(spark, [("r", f"c{k}", "label", "ann") for k in range(3)] + [("r", f"o{k}", a, "red") for k in range(3) for a in ("x", "y")])
    rel = spark.createDataFrame([("r", "o", f"o{k}", "for", "x", f"c{k}") for k in range(3)], "source string, etype string, entity_id string, rel string, target_etype string, target_id string")
    ask = parse_ask("FIND e WHERE e.a HAS 'red' AND e.buys IS c AND c.name HAS 'ann'")
    links = {"a": [("x", 0.9), ("y", 0.5)], "buys": [("for", 0.9)], "name": [("label", 0.5)]}
    plain, cached = Engine(terms, rel, cache=None), Engine(terms, rel)
    absent = frozenset(("a", "buys", "name"))
    want = plain.search(ask, links, k=None, absent=absent)
    assert cached.search(ask, links, k=None, absent=absent) == want and len(want) == 3
    assert cached.trace.cache_hits > 0 and cached.trace.selections_run < plain.trace.selections_run and cached.trace.joins_run < plain.trace.joins_run
    assert sorted((r.entity_id, r.p) for r in Engine(terms, rel).answers(ask, links, absent=absent).collect()) == sorted((e, p) for e, p, _ in want)


def test_a_part_of_a_catalog_is_that_part_of_the_whole(spark, sf):
    """Terms and twins of some entities, read from the filtered tables, are those of the whole catalogs; nothing is kept in a run but small tables."""
    from laxfield.workloads import Run

    for name in ("ORD", "ORD-sparse", "DOC", "WEB", "PARTY"):
        run = Run(spark, sf, name)
        truth = {tuple(r) for r in run.catalog.truth.collect()}
        assert truth
        lefts = sorted({x for x, _ in truth})[:7]
        pairs = spark.createDataFrame([(x, y) for x, y in sorted(truth) if x in lefts], "l_id string, r_id string")
        assert {tuple(r) for r in run.truth_of(pairs).collect()} == {(x, y) for x, y in truth if x in lefts}
        ids = {x for p in pairs.collect() for x in p}
        whole = sorted(tuple(r) for r in run.terms.filter(F.col("entity_id").isin(*ids)).collect())
        assert whole == sorted(tuple(r) for r in run.terms_of(pairs).collect())
        keys = ["source", "etype", "entity_id", "attr", "term"]
        assert {tuple(r) for r in run.catalog.held.select(keys).collect()} == {tuple(r) for r in run.terms.select(keys).collect()}
        assert not (run.terms.storageLevel.useMemory or run.words.storageLevel.useMemory or run.catalog.values.storageLevel.useMemory)
        if name == "DOC":
            test = sorted({x for x, _ in truth if hashlib.md5(x.encode()).hexdigest()[0] >= "8"}, key=lambda x: hashlib.md5(x.encode()).hexdigest())
            for n in (1, 2, 10**6):
                assert {tuple(r) for r in run.first_truth(n).collect()} == {p for p in truth if p[0] in test[:n]}


def test_best_answers_of_a_workload_are_those_of_all_answers(spark, monkeypatch):
    """Words that nearly all entities hold, ties, repeated sets of predicates and links of probability 0, in blocks of a few entities."""
    rng = random.Random(4)
    word = lambda: f"w{min(int(rng.paretovariate(0.5)), 30)}"
    terms = spark.createDataFrame([(f"e{k}", a, word()) for k in range(120) for a in "xyz" for _ in range(4)], "entity_id string, attr string, term string")
    asks = [(q, n, rng.choice("abcx"), word()) for q in range(60) for n in range(rng.randrange(1, 6))] + [(900 + q, 0, "a", "w1") for q in range(3)] + [(950, 0, "a", "none"), (951, 0, "none", "w1")]
    workload = spark.createDataFrame(asks, "query_id long, pred_idx int, attr string, term string")
    transfer = spark.createDataFrame([("a", "x", 0.913), ("a", "y", 0.417), ("b", "y", 0.913), ("b", "z", 0.031), ("c", "z", 0.0), ("c", "x", 0.211)], "want_attr string, have_attr string, p double")
    monkeypatch.setattr(S, "ENTITIES", 16)
    shapes = [(top, identity, soft) for top, identity in ((1, True), (7, False), (1000, True)) for soft in (None, 0.0513)]
    ask = lambda top, *how: sorted(tuple(r) for r in S.search_onepass(workload, terms, transfer, top, *how).collect())
    got = [ask(*x) for x in shapes]
    monkeypatch.setattr(S, "SMALL", -1)  # by rows
    assert got == [ask(*x) for x in shapes] and all(got)


def test_best_answers_make_no_row_for_each_ask_and_entity(spark, monkeypatch):
    """400 asks share a word that all 3000 entities hold and have one that none holds: 3000 words come together, not 1.2 million rows."""
    terms = spark.createDataFrame([(f"e{k}", "x", "all") for k in range(3000)], "entity_id string, attr string, term string")
    workload = spark.createDataFrame([(q, n, "x", f"no{q}" if n else "all") for q in range(400) for n in range(2)], "query_id long, pred_idx int, attr string, term string")
    seen, frame = [], type(terms)
    plain = frame.mapInArrow
    monkeypatch.setattr(frame, "mapInArrow", lambda df, *a: seen.append(df) or plain(df, *a))
    assert S.search_onepass(workload, terms, spark.createDataFrame([], "want_attr string, have_attr string, p double"), 10).count() == 0
    assert [df.count() for df in seen] == [3000]


def test_first_run_of_orders_moves_no_words_of_all_orders(spark, sf, tmp_path):
    """What is counted row by row in the kept orders equals what comes of all terms; an order that is there twice takes the plain way."""
    from laxfield.sources.catalogs import CATALOGS
    from laxfield.workloads import Run

    rows = lambda df: sorted(tuple(r) for r in df.collect())
    for name in ("ORD", "ORD-sparse"):
        run = Run(spark, sf, name)
        pairs, plain = rows(run.twins), run.catalog
        assert "weights" not in run.__dict__ and run.kept.sides and run.terms_of(run.twins).count() == plain.of(run.twins.select(F.explode(F.array("l_id", "r_id")).alias("entity_id"))).terms.count()
        assert rows(run.kept.terms) == rows(plain.terms)
        attrs = model.representative(model.attr_stats(plain.values), ("placed", "year", "shipped"), min_selectivity=plain.min_selectivity)
        assert rows(run.representative) == rows(attrs) and attrs.count()
        assert rows(run.links) == rows(C.link_candidates(plain.words))
        h = lambda df: [(s, a, pytest.approx(x, abs=1e-9)) for s, a, x in rows(df)]
        assert rows(run.entropy) == h(E.attr_entropy(plain.words, "scaled"))
        weights = C.tfidf(plain.words, attrs).persist()
        assert [(*r[:3], pytest.approx(r[3], abs=1e-8), r[4]) for r in rows(C.twin_candidates(weights, "ledger", "shop"))] == pairs
        weights.unpersist()
    folder = tmp_path / "twice"
    folder.mkdir()
    for t in ("orders", "customer", "nation", "lineitem", "part", "supplier"):
        df = spark.read.parquet(f"{sf}/{t}.parquet")
        (df.union(df.limit(5)) if t == "orders" else df).write.parquet(str(folder / f"{t}.parquet"))
    twice = CATALOGS["ORD"](spark, str(folder)).keep()
    assert not twice.sides and rows(twice.terms) == rows(CATALOGS["ORD"](spark, str(folder)).terms)


def test_parts_of_many_kinds_are_joined_as_before(spark, sf, monkeypatch):
    from laxfield.sources import catalogs

    few = sorted(tuple(sorted(x) if isinstance(x, list) else x for x in r) for r in catalogs.order_base(spark, sf, whole=True).collect())
    monkeypatch.setattr(catalogs, "SMALL_KINDS", 1)
    many = sorted(tuple(sorted(x) if isinstance(x, list) else x for x in r) for r in catalogs.order_base(spark, sf, whole=True).collect())
    plain = sorted(tuple(sorted(x) if isinstance(x, list) else x for x in r) for r in catalogs.order_base(spark, sf).collect())
    assert few == many == plain


def test_links_are_counted_by_target(spark, sf):
    """As many as there are rows of links; those of some orders are read from filtered tables."""
    from laxfield.sources.catalogs import count_links, order_links

    links, by = order_links(spark, sf), ["source", "rel", "target_etype", "target_id"]
    rows = lambda df: sorted(tuple(r) for r in df.collect())
    assert rows(links.groupBy(*by).count()) == rows(count_links(spark, sf).select(*by, "n")) and links.count() == links.distinct().count()
    some = spark.createDataFrame([("L1",), ("S5",), ("S14",)], "entity_id string")
    assert rows(order_links(spark, sf, some)) == rows(links.join(some, "entity_id", "left_semi").select(links.columns))
