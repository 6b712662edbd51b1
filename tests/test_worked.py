"""The worked examples and figures that the method's description prints."""

import pytest

from laxfield.operators import reinforce as R
from laxfield.plans.ask import Ask, Contains, Relates, parse_ask, split_terms, to_dnf, widen
from laxfield.plans.execute import plan_cover
from laxfield.plans.lattice import VariantLattice

TWO_BY_THREE = [(1, 1, 1.0), (1, 2, 0.7), (2, 1, 1.0), (2, 2, 0.7), (3, 2, 0.7), (3, 3, 1.0)]


@pytest.fixture(scope="module")
def evidence(spark):
    return spark.createDataFrame(TWO_BY_THREE, "pair_id int, link_id int, s double").persist()


def test_beliefs_of_the_example(evidence):
    for engine in ("gram", "distributed"):
        b = R.reinforce(evidence, engine=engine, tol=1e-10)
        assert [round(b.links[k], 2) for k in (1, 2, 3)] == [1.0, 0.89, 0.28]
        assert {r.pair_id: round(r.d, 2) for r in b.twins.collect()} == {1: 1.0, 2: 1.0, 3: 0.56}
    assert R.principal_residual(evidence, b.links) < 1e-6


def test_start_and_norm_do_not_matter(evidence):
    base = R.reinforce(evidence).links
    for kw in ({"c0": {1: 0.1, 2: 0.9, 3: 0.4}}, {"norm": "l2"}, {"norm": "sum"}):
        other = R.reinforce(evidence, **kw).links
        top = max(other.values())
        assert all(abs(other[k] / top - base[k]) < 1e-6 for k in base)


def test_outline_loop_drops_the_dates(spark):
    # links: 1 title-subject, 2 author-writer, 3 the two dates; pairs as in the six-entity example
    ev = spark.createDataFrame([(1, 1, 1.0), (1, 2, 1.0), (2, 1, 1.0), (2, 2, 1.0), (3, 2, 1.0), (3, 3, 1.0)], "pair_id int, link_id int, s double")
    links, twins = R.reinforce_hard(ev)
    assert links == [1, 2] and sorted(r.pair_id for r in twins.collect()) == [1, 2]


def test_edges_of_reinforcement(spark):
    schema = "pair_id int, link_id int, s double"
    none = R.reinforce(spark.createDataFrame([], schema))
    assert none.links == {} and none.twins.count() == 0
    one = R.reinforce(spark.createDataFrame([(1, 1, 0.3)], schema))
    assert one.links == {1: 1.0}
    blocks = R.reinforce(spark.createDataFrame([(1, 1, 1.0), (2, 1, 1.0), (3, 2, 1.0)], schema))
    assert blocks.links[2] < 1e-6 < blocks.links[1]  # the dominant block wins
    assert R.two_means(spark.createDataFrame([(0.4,), (0.4,)], "d double")) == (0.4, 0.4, 0.4)
    assert R.two_means(spark.createDataFrame([], "d double")) == (0.0, 0.0, 0.0)
    hi, lo, t = R.two_means(spark.createDataFrame([(x,) for x in (0.9, 1.0, 0.1, 0.2)], "d double"))
    assert (round(hi, 6), round(lo, 6), round(t, 6)) == (0.95, 0.15, 0.55)
    many = spark.range(1000).selectExpr("case when id % 4 = 0 then 0.9 else 0.1 end + id * 1e-6 as d")
    import numpy as np

    assert R.two_means(many) == pytest.approx(R.two_means_of(np.array([r.d for r in many.collect()])))


def test_matrix_form_agrees(evidence):
    import numpy as np

    s = np.zeros((3, 3))
    for p, k, x in TWO_BY_THREE:
        s[p - 1, k - 1] = x
    c, d, scale, _ = R.reinforce_matrix(s)
    b = R.reinforce(evidence)
    assert c == pytest.approx([b.links[k] for k in (1, 2, 3)]) and scale == pytest.approx(b.scale)
    assert d == pytest.approx([r.d for r in b.twins.orderBy("pair_id").collect()])


LINKS = {"A": [("A1", 0.95), ("A2", 0.85)], "B": [("B1", 0.90)], "R": [("R1", 0.60)]}
DRAWN = parse_ask("FIND e WHERE e.A HAS 'x' AND e.R IS f AND f.B HAS 'y'")


def test_lattice_of_the_drawn_example():
    lat = VariantLattice(DRAWN, LINKS)
    assert lat.variant_count() == 12 and lat.levels() == [1, 3, 4, 3, 1]
    order = [(n, round(p, 4)) for n, p in lat]
    assert [p for _, p in order] == [1.0, 0.95, 0.9, 0.855, 0.85, 0.765, 0.6, 0.57, 0.54, 0.513, 0.51, 0.459]
    seen = set()
    for node, p in order:
        assert all(q in seen for q in lat.parents(node))
        seen.add(node)
    assert round(lat.probability((1, 1, 0)), 3) == 0.57 and round(lat.probability((2, 0, 1)), 3) == 0.765


def test_case_on_two_attributes():
    links = {"Title": [("title", 0.619), ("akatitles", 0.097), ("movielinks", 0.050)], "Directors": [("directors", 0.753), ("producers", 0.072), ("writers", 0.173), ("proddesigners", 0.002), ("cinematographers", 0.023)]}
    ask = Ask("e", (Contains("e", "Title", "titanic"), Contains("e", "Directors", "cameron")))
    lat = VariantLattice(ask, links, absent=frozenset(("Title", "Directors")))
    got = [tuple(p.attr for p in lat.variant(n)) for n, _ in lat]
    printed = [("title", "directors"), ("title", "writers"), ("akatitles", "directors"), ("title", "producers"), ("movielinks", "directors"), ("akatitles", "writers"), ("movielinks", "writers"), ("akatitles", "producers")]
    it = iter(got)
    assert all(v in it for v in printed)  # in this order, with others between


def test_case_on_one_attribute():
    links = {"Review": [("keywords", 0.086), ("plots", 0.076), ("taglines", 0.056)]}
    ask = Ask("e", tuple(split_terms("e", "Review", "Chinese Disney")))
    lat = VariantLattice(ask, links, absent=frozenset(("Review",)))
    first = [(tuple(p.attr for p in lat.variant(n)), round(p, 4)) for n, p in lat][:6]
    assert first == [(("keywords", "keywords"), 0.0074), (("keywords", "plots"), 0.0065), (("plots", "keywords"), 0.0065), (("plots", "plots"), 0.0058), (("keywords", "taglines"), 0.0048), (("taglines", "keywords"), 0.0048)]
    both = VariantLattice(ask, links, per="attribute", absent=frozenset(("Review",)))
    assert [round(p, 6) for _, p in both] == [round(x * x, 6) for x in (0.086, 0.076, 0.056)]


def test_asks():
    assert parse_ask("find orders as e where e.buyer has 'Ann B' and e.sold_by is s and s.name has 'z'").preds == (Contains("e", "buyer", "ann"), Contains("e", "buyer", "b"), Relates("e", "sold_by", "s"), Contains("s", "name", "z"))
    for bad in ("e.a HAS 'x'", "FIND e WHERE NOT e.a HAS 'x'", "FIND e WHERE e.a HAS 'x' OR e.b HAS 'y'", "FIND e WHERE f.a HAS 'x'"):
        with pytest.raises(ValueError):
            parse_ask(bad)
    a, b, c = (Contains("e", k, "x") for k in "abc")
    assert to_dnf(("and", a, ("or", b, c))) == [(a, b), (a, c)]
    with pytest.raises(ValueError):
        to_dnf(("not", a))
    assert [w.preds[0].attr for w in widen(Ask("e", (a, b)), a, ["a", "z"])] == ["a", "z"]


def test_cover_leaves_the_fewest_joins():
    p = [Contains("e", k, "x") for k in "abcd"]
    pieces = [frozenset(p[:2]), frozenset(p[1:]), frozenset(p[:1]), frozenset(p[3:])]
    assert plan_cover(frozenset(p), pieces) == [frozenset(p[1:]), frozenset(p[:1])]
    tricky = [frozenset(p[:3]), frozenset(p[:2]), frozenset(p[2:])]
    assert len(plan_cover(frozenset(p), tricky)) == 1 and len(plan_cover(frozenset(p), tricky, exact=True)) == 2
    assert plan_cover(frozenset(p[:1]), []) == []


def test_worked_iteration_reads_orders(spark, sf):
    """Customers and priorities of the given orders get the beliefs that plain alternating sums give."""
    from collections import Counter

    from laxfield.queries import QUERIES

    rows = [(r[0], int(r[1][0])) for r in spark.read.parquet(f"{sf}/orders.parquet").select("o_custkey", "o_orderpriority").collect()]
    n, of = Counter(rows), Counter(k for k, _ in rows)
    c = {p: 0.5 for _, p in n}
    for _ in range(60):
        d = Counter()
        for (k, p), x in n.items():
            d[k] += x / of[k] * c[p]
        new = Counter()
        for (k, p), x in n.items():
            new[p] += x / of[k] * d[k]
        c = {p: v / max(new.values()) for p, v in new.items()}
    got = {(r.kind, r.id): r.belief for r in QUERIES["worked_reinforce"](spark, sf).collect()}
    want = {("link", p): v for p, v in c.items()} | {("twin", k): v / max(d.values()) for k, v in d.items()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 2e-6 for k in want)
