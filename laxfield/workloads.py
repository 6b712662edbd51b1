"""The experiment workloads on the given tables: first run, sweeps, generated asks, comparisons."""

from __future__ import annotations

import hashlib
import time
from functools import cached_property, reduce
from itertools import combinations

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from laxfield.operators import candidates as C
from laxfield.operators import measures as M
from laxfield.operators import model
from laxfield.operators import quantify as Q
from laxfield.operators import reinforce as R
from laxfield.operators import search as S
from laxfield.operators import similarity as E
from laxfield.operators.textjoin import SMALL
from laxfield.plans.ask import Ask, Contains
from laxfield.plans.execute import Engine
from laxfield.sources.catalogs import CATALOGS, DATES, Catalog

SAMPLE, TOP, RANDOM, MORE = 1000, 100, 100, 200
ASK_ATTRS = {"ORD": ("buyer", "vendors", "goods"), "ORD-sparse": ("buyer", "vendors", "goods"), "DOC": ("headline", "digest", "content"), "WEB": ("title", "h1", "article")}
ASK_ENTITIES, MAX_TERMS = 143, 3


def local(df: DataFrame) -> DataFrame:
    """A table whose size a parameter bounds (candidates, links), held as rows so that plans start from it."""
    return df.sparkSession.createDataFrame(df.collect(), df.schema)


def half(col: str, salt: str = "") -> F.Column:
    """train or test by the first hex digit of the id's md5. The sample of a run has the smallest md5, so it's split with a ``salt``."""
    return F.when(F.substring(F.md5(F.concat(F.col(col), F.lit(salt)).cast("binary")), 1, 1) < "8", "train").otherwise("test")


class Run:
    """The first run over a pair of catalogs: each step once, reused by what follows."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str):
        self.spark, self.catalog = spark, CATALOGS[name](spark, sf_dir)
        self.name, self.left, self.right = name, self.catalog.left, self.catalog.right

    @cached_property
    def terms(self) -> DataFrame:
        """All terms. They are many times the tables' size, so they are never kept: what looks at few entities takes ``terms_of``, what gathers or looks up words itself ``words``."""
        return self.catalog.terms

    @cached_property
    def words(self) -> DataFrame:
        return self.catalog.words

    @cached_property
    def truth(self) -> DataFrame:
        found = self.catalog.find_truth() if self.catalog.find_truth else self.catalog.truth
        return found.persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def kept(self) -> Catalog:
        """The catalog for what goes over all entities several times; its joins may come from a file."""
        return self.catalog.keep() if self.catalog.keep else self.catalog

    @property
    def near(self) -> Catalog:
        """The catalog for what looks at few entities: the file, if there is one by now."""
        return self.__dict__.get("kept", self.catalog)

    def terms_of(self, pairs: DataFrame) -> DataFrame:
        """The terms of the entities of ``pairs``, a table that a parameter bounds."""
        return self.near.of(pairs.select(F.col("l_id").alias("entity_id")).union(pairs.select("r_id"))).terms

    def sets_of(self, pairs: DataFrame) -> DataFrame:
        """The distinct words of each cell of the entities of ``pairs``, which may be as many as the catalog has."""
        ids = pairs.select(F.col("l_id").alias("entity_id")).union(pairs.select("r_id")).distinct()
        if ids.limit(SMALL + 1).count() <= SMALL:
            return self.near.of(ids).word_sets
        return self.near.word_sets.join(ids, "entity_id", "left_semi")

    def truth_of(self, lefts: DataFrame) -> DataFrame:
        """The real twins of some left entities (l_id), a table that a parameter bounds; their own search of the right side, not of all pairs."""
        return self.near.of(lefts.select(F.col("l_id").alias("entity_id"))).truth

    def first_truth(self, entities: int) -> DataFrame:
        """The real twins of the ``entities`` first left entities of the test half that have any, in the order of their md5.

        Looks go along that order, each twice as long as the last, until enough have one or none is left.
        """
        digest = F.md5(F.col("l_id").cast("binary"))
        order = self.catalog.lefts.filter(half("l_id") == "test").select("l_id").distinct().orderBy(digest, "l_id")
        found, have, at, step = [], set(), 0, 2 * entities
        while len(have) < entities:
            look = local(order.offset(at).limit(step))
            if look.isEmpty():
                break
            found += self.truth_of(look).distinct().collect()
            have = {r.l_id for r in found}
            at, step = at + step, 2 * step
        keep = set(sorted(have, key=lambda e: (hashlib.md5(e.encode()).hexdigest(), e))[:entities])
        return self.spark.createDataFrame([r for r in found if r.l_id in keep], "l_id string, r_id string")

    @cached_property
    def representative(self) -> DataFrame:
        """(source, attr) of the attributes that pre-selection looks at."""
        kept = self.kept
        stats = model.tally_stats(self.tallies, {s.source: n for s, (n, _) in zip(kept.sides, self.census)}) if kept.sides else model.attr_stats(kept.values)
        return local(model.representative(stats, DATES, min_selectivity=kept.min_selectivity))

    @cached_property
    def tallies(self) -> DataFrame:
        return model.tallies(self.kept.cells).persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def census(self) -> list[tuple[int, int]]:
        return [s.census(self.kept.pattern) for s in self.kept.sides]

    @cached_property
    def bags(self) -> list[DataFrame]:
        """(entity_id, words) of the left and the right side, by representative attributes; not kept."""
        attrs = self.representative.collect()
        return [s.bags(sorted(r.attr for r in attrs if r.source == s.source), self.kept.pattern) for s in self.kept.sides]

    @cached_property
    def bag_df(self) -> DataFrame:
        return C.bag_df(*self.bags).persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def weights(self) -> DataFrame:
        return C.tfidf(self.kept.words, self.representative).persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def links(self) -> DataFrame:
        return local(C.link_candidates(self.entropy if self.kept.sides else self.words))

    @cached_property
    def entropy(self) -> DataFrame:
        if not self.kept.sides:
            return local(E.attr_entropy(self.kept.words, "scaled"))
        words = self.tallies.select("source", "attr", F.explode(model.tokens(F.col("value"), self.kept.pattern)).alias("term"), F.col("n").alias("tf"))
        return local(E.attr_entropy(words, "scaled"))

    @cached_property
    def cosine(self) -> DataFrame:
        if not self.kept.sides:
            return C.cosine_pairs(self.weights, self.left, self.right, SAMPLE).persist(StorageLevel.MEMORY_AND_DISK)
        self.met = C.met_weights(*self.bags, self.left, self.right, self.bag_df, sum(n for _, n in self.census), SAMPLE).persist(StorageLevel.MEMORY_AND_DISK)
        return C.cosine_pairs(self.met, self.left, self.right, None).persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def twins(self) -> DataFrame:
        unrelated = C.pair_up(self.bags, RANDOM) if self.kept.sides else C.random_pairs(self.weights, self.left, self.right, RANDOM)
        return local(C.number_pairs(self.cosine, unrelated, TOP))

    def evidence_of(self, pairs: DataFrame, terms: DataFrame | None = None, **kw) -> DataFrame:
        """``terms``: those of the pairs' entities by default, for pairs that a parameter bounds."""
        return E.evidence(pairs, self.links, self.terms_of(pairs) if terms is None else terms, self.left, self.right, kw.pop("entropy", self.entropy), **kw)

    @cached_property
    def evidence(self) -> DataFrame:
        return self.evidence_of(self.twins).persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def beliefs(self) -> R.Beliefs:
        out = R.reinforce(self.evidence)
        out.twins = local(out.twins)  # TOP + RANDOM rows
        return out

    @cached_property
    def threshold(self) -> tuple[float, float, float]:
        return R.two_means(self.beliefs.twins)

    @cached_property
    def expanded(self) -> DataFrame:
        """Pairs that weren't learnt from, scored by what was learnt, in the order of pre-selection until ``MORE`` are found.

        Each look goes over twice as many pairs as the one before and ends with the last pair, so none is left out.
        """
        tried = self.twins.select("l_id", "r_id")
        ranked = self.cosine.join(tried, ["l_id", "r_id"], "left_anti").withColumn("pair_id", F.xxhash64("l_id", "r_id")).orderBy(F.desc("score"), "l_id", "r_id")
        found, at, step = [], 0, 2 * MORE
        while len(found) < MORE:
            look = local(ranked.offset(at).limit(step))
            if look.isEmpty():
                break
            found += Q.expand_twins(look, self.links, self.terms_of(look), self.left, self.right, self.beliefs.links, self.threshold[2], self.beliefs.scale, MORE - len(found), self.entropy).collect()
            at, step = at + step, 2 * step
        return self.spark.createDataFrame(found, "pair_id long, l_id string, r_id string, d double")

    @cached_property
    def all_twins(self) -> DataFrame:
        """(l_id, r_id, d): every pair of the two catalogs at the bar of pre-selection that the learnt links take for twins."""
        pairs = C.cosine_pairs(self.weights, self.left, self.right, None).withColumn("pair_id", F.xxhash64("l_id", "r_id"))
        d, _ = R.score_twins(self.evidence_of(pairs, self.terms), self.beliefs.links, self.beliefs.scale)
        return pairs.join(d.filter(F.col("d") > self.threshold[2]), "pair_id").select("l_id", "r_id", "d").persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def confirmed(self) -> DataFrame:
        """Training twins above the threshold and those found later: (pair_id, l_id, r_id)."""
        sure = self.twins.join(Q.sample_twins(self.beliefs.twins, self.threshold[2]), "pair_id").select("l_id", "r_id")
        both = sure.union(self.expanded.select("l_id", "r_id")).distinct()
        return local(both.select(F.row_number().over(Window.orderBy("l_id", "r_id")).cast("long").alias("pair_id"), "l_id", "r_id"))

    @cached_property
    def transfer_by_link(self) -> DataFrame:
        return local(Q.transfer_attr(self.confirmed, self.links, self.terms_of(self.confirmed), self.left, self.right))

    @cached_property
    def report(self) -> DataFrame:
        return local(Q.link_report(self.links, self.beliefs.links, self.transfer_by_link))

    def transfer(self, min_confidence: float = 0.05) -> DataFrame:
        """(want_attr, have_attr, p) for asks on the left put to the right, significant links only."""
        return self.report.filter((F.col("want_source") == self.left) & (F.col("c") > min_confidence)).select("want_attr", "have_attr", "p")

    @cached_property
    def right_terms(self) -> DataFrame:
        """Which words the entities of the searched side hold, for lookups."""
        return self.near.held.filter(F.col("source") == self.right)

    @cached_property
    def asks(self) -> DataFrame:
        truth = self.first_truth(ASK_ENTITIES)
        return generate_asks(truth, self.terms_of(truth), self.left, ASK_ATTRS[self.name]).persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def answers(self) -> DataFrame:
        return S.search_onepass(self.asks, self.right_terms, self.transfer(), 100, identity=False).persist(StorageLevel.MEMORY_AND_DISK)

    @cached_property
    def keyword_answers(self) -> DataFrame:
        kept = self.kept  # before the asks, which look their entities up in the same file
        found = None
        if kept.sides:
            right = next(s for s in kept.sides if s.source == self.right)
            found = S.keyword_search_bags(self.asks, right.bags(right.attrs, kept.pattern), 100)
        if found is None:
            found = S.keyword_search(self.asks, kept.words.filter(F.col("source") == self.right), 100)
        return found.persist(StorageLevel.MEMORY_AND_DISK)

    def intended(self) -> DataFrame:
        return self.asks.select("query_id", "n_terms", "intended_id").distinct()

    def labelled(self) -> DataFrame:
        """(pair_id, l_id, r_id, d, label) of the run's candidates."""
        real = self.truth_of(self.twins).select(F.col("l_id").alias("tl"), F.col("r_id").alias("tr"))
        scored = self.twins.join(self.beliefs.twins, "pair_id", "left").withColumn("d", F.coalesce("d", F.lit(0.0)))
        return scored.join(real, (F.col("l_id") == F.col("tl")) & (F.col("r_id") == F.col("tr")), "left").select("pair_id", "l_id", "r_id", "score", "d", F.col("tl").isNotNull().cast("int").alias("label"))

    def free(self) -> None:
        for v in self.__dict__.values():
            if isinstance(v, DataFrame):
                v.unpersist()


_runs: dict[tuple[str, str, str], Run] = {}


def run_of(spark: SparkSession, sf_dir: str, name: str = "ORD") -> Run:
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _runs:
        _runs[key] = Run(spark, sf_dir, name)
    return _runs[key]


def forget_runs() -> None:
    for run in _runs.values():
        run.free()
    _runs.clear()


def generate_asks(truth: DataFrame, terms: DataFrame, left: str, attrs: tuple[str, ...], entities: int = ASK_ENTITIES, max_terms: int = MAX_TERMS, subsets: list[tuple[str, ...]] | None = None) -> DataFrame:
    """(query_id, pred_idx, attr, term, intended_id, n_terms): for true twins of the test half, every
    non-empty subset of ``attrs`` (or ``subsets``) with 1 to ``max_terms`` terms each, drawn by md5."""
    digest = F.md5(F.col("l_id").cast("binary"))
    some = truth.filter(half("l_id") == "test").groupBy("l_id").agg(F.min("r_id").alias("intended_id")).orderBy(digest, "l_id").limit(entities)
    some = some.withColumn("e", F.row_number().over(Window.orderBy(digest, "l_id")))  # ``entities`` rows
    own = terms.filter((F.col("source") == left) & F.col("attr").isin(*attrs)).join(F.broadcast(some), F.col("entity_id") == F.col("l_id"))
    pick = Window.partitionBy("e", "attr").orderBy(F.md5(F.concat_ws("|", "entity_id", "attr", "term").cast("binary")), "term")
    own = own.withColumn("r", F.row_number().over(pick)).filter(F.col("r") <= max_terms).select("e", "intended_id", "attr", "term", "r")
    subsets = subsets or [s for n in range(1, len(attrs) + 1) for s in combinations(attrs, n)]
    shapes = [(t, n, a) for t, s in enumerate(subsets) for n in range(1, max_terms + 1) for a in s]
    shape = truth.sparkSession.createDataFrame(shapes, "t int, n_terms int, attr string")
    rows = own.join(F.broadcast(shape), "attr").filter("r <= n_terms")
    query = ((F.col("e") - 1) * len(subsets) + F.col("t")) * max_terms + F.col("n_terms")
    rows = rows.select(query.cast("long").alias("query_id"), "attr", "term", "intended_id", "n_terms")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("attr", "term"))
    return rows.select("query_id", place.alias("pred_idx"), "attr", "term", "intended_id", "n_terms")


def compare_search(run: Run) -> DataFrame:
    """Success at 1, 10, 100 and MAP of relaxed and keyword search, by terms per attribute."""
    parts, _ = [], run.kept  # first of all, so that asks and answers come from its file too
    for method, answers in (("relaxed", run.answers), ("keyword", run.keyword_answers)):
        ranks = M.intended_ranks(answers, run.intended()).persist()
        parts.append(M.success_at(ranks).join(M.search_map(ranks), "n_terms").withColumn("method", F.lit(method)))
    return reduce(DataFrame.unionByName, parts)


SWEEPS = {"candidates": [0, 5, 10, 15, 20, 25, 30, 40, 50], "true": list(range(11)), "false": [0, 42, 92, 142], "quantify": [5, 10, 15, 20, 25, 30, 40, 50]}
JUDGED_TRUE, JUDGED_FALSE, JUDGED_RANDOM = 150, 450, 400


def sweep(run: Run, kind: str = "candidates", counts: list[int] | None = None, random: int = 150, true_twins: int = 8, mixed: int = 50) -> list[dict]:
    """Learn on the train half from changing mixtures, judge on labelled pairs of the test half.

    candidates: the best ``x`` pairs by cosine; true: ``x`` true twins among ``mixed`` pairs; false: ``true_twins`` true
    twins and ``x`` false ones; quantify: as candidates, with the correlation of transfer probabilities; all
    with ``random`` unrelated pairs. The parameters bound the pairs of a sweep, so their evidence is gathered once and
    every mixture is learnt from rows of that one matrix.
    """
    counts = SWEEPS[kind] if counts is None else counts
    sampled = C.sample_ids(run.weights, run.left, SAMPLE).withColumnRenamed("entity_id", "l_id")  # the left side of ``cosine``
    real = local(run.truth_of(local(sampled)).select("l_id", "r_id").join(run.cosine, ["l_id", "r_id"], "left_semi")).withColumn("label", F.lit(1))
    ranked = run.cosine.withColumn("half", half("l_id", "half")).join(real, ["l_id", "r_id"], "left").withColumn("label", F.coalesce("label", F.lit(0))).persist()

    def best(n: int, where: str) -> list[tuple[str, str]]:
        return [(r.l_id, r.r_id) for r in ranked.filter(where).orderBy(F.desc("score"), "l_id", "r_id").limit(n).select("l_id", "r_id").collect()]

    most = max([*counts, mixed])
    train, yes, no = best(most, "half = 'train'"), best(max(most, true_twins), "half = 'train' and label = 1"), best(most, "half = 'train' and label = 0")
    noise = [(r.l_id, r.r_id) for r in C.random_pairs(run.weights, run.left, run.right, random, "s").collect()]
    judged = best(JUDGED_TRUE, "half = 'test' and label = 1") + best(JUDGED_FALSE, "half = 'test' and label = 0")
    judged += [(r.l_id, r.r_id) for r in C.random_pairs(run.weights, run.left, run.right, JUDGED_RANDOM, "t").collect()]
    ranked.unpersist()
    place = {p: n for n, p in enumerate(sorted({*train, *yes, *no, *noise, *judged}))}
    pairs = run.spark.createDataFrame([(n, *p) for p, n in place.items()], "pair_id long, l_id string, r_id string")
    links = {r.link_id: n for n, r in enumerate(run.links.select("link_id").orderBy("link_id").collect())}
    matrix, share = np.zeros((len(place), len(links))), np.zeros((len(place), len(links)))
    found = E.shares(pairs, run.links, run.terms_of(pairs), run.left, run.right)
    h = run.entropy.select(F.col("source").alias("have_source"), F.col("attr").alias("have_attr"), "h")
    for r in found.join(F.broadcast(h), ["have_source", "have_attr"]).select("pair_id", "link_id", "share", "h").collect():
        share[r.pair_id, links[r.link_id]], matrix[r.pair_id, links[r.link_id]] = r.share, r.share * r.h
    known = {(r.l_id, r.r_id) for r in run.truth_of(pairs).join(pairs, ["l_id", "r_id"], "left_semi").collect()}
    test = sorted({place[p] for p in judged})
    label = np.array([int(p in known) for p in sorted({*judged})])
    if kind == "quantify":
        reference = run.truth.filter(half("l_id", "half") == "test").select(F.xxhash64("l_id", "r_id").alias("pair_id"), "l_id", "r_id")
        wanted = {r.link_id: r.p for r in Q.transfer_attr(reference, run.links, run.terms, run.left, run.right).collect()}
    out = []
    for x in counts:
        mix = {"candidates": train[:x], "quantify": train[:x], "true": yes[:x] + no[: mixed - x], "false": yes[:true_twins] + no[:x]}[kind]
        rows = sorted({place[p] for p in mix + noise})
        c, d, scale, rounds = R.reinforce_matrix(matrix[rows])
        threshold = R.two_means_of(d[d > 0])[2]
        score = np.round(matrix[test] @ c / scale, 9)
        said = score > threshold
        order = np.lexsort((test, -score))
        hits = np.cumsum(label[order])
        at = np.flatnonzero(label[order])
        row = {
            "x": x, "rounds": rounds,
            "map": round(float((hits[at] / (at + 1)).mean()), 6) if len(at) else 0.0,
            "precision": round(float(label[said].mean()), 6) if said.any() else 0.0,
            "recall": round(float(said[label == 1].mean()), 6) if label.any() else 0.0,
        }
        if kind == "quantify":
            strong = np.array(rows)[d > threshold]
            p = share[strong].mean(0) if len(strong) else np.zeros(len(links))
            q = np.array([wanted[k] for k in links])
            row["corr"] = round(float(np.corrcoef(p, q)[0, 1]), 6) if p.std() and q.std() else None
        out.append(row)
    return out


def five_asks(run: Run, attrs: tuple[str, ...], entities: int = 100) -> DataFrame:
    """(query_id, pred_idx, attr, term, intended_id, n_terms): ``entities`` true twins asked on the first 1, 2, ... of ``attrs``, one term each."""
    truth = run.first_truth(entities)
    return generate_asks(truth, run.terms_of(truth), run.left, attrs, entities, 1, [attrs[: n + 1] for n in range(len(attrs))])


def time_search(run: Run, attrs: tuple[str, ...], thresholds: tuple[float, ...] = (0.2, 0.1, 0.05), interactive: int = 5, k: int = 10) -> list[dict]:
    """Seconds an ask of relaxed and keyword search by number of attributes and threshold.

    relaxed, keyword: the whole workload of a size in one plan, divided by its asks. best_first, first_result: the mean of
    ``interactive`` asks, each walked best first until ``k`` are found, and the time to its first answer.
    """
    asks = five_asks(run, attrs).persist()
    terms, words = run.right_terms.persist(), run.words.filter(F.col("source") == run.right).persist()
    terms.count(), words.count()
    rows = []
    for n in range(1, len(attrs) + 1):
        some = asks.join(asks.groupBy("query_id").count().filter(F.col("count") == n).select("query_id"), "query_id", "left_semi")
        total = some.select("query_id").distinct().count()
        if not total:
            continue

        def took(frame: DataFrame) -> float:
            began = time.time()
            frame.write.format("noop").mode("overwrite").save()
            return (time.time() - began) / total

        keyword = took(S.keyword_search(some, words, k))
        for t in thresholds:
            transfer = run.transfer(t)
            relaxed = took(S.search_onepass(some, terms, transfer, k, identity=False))
            links = {a: [] for a in attrs}
            for r in transfer.collect():
                links.setdefault(r.want_attr, []).append((r.have_attr, r.p))
            spent, first = [], []
            for q in [r.query_id for r in some.select("query_id").distinct().orderBy("query_id").limit(interactive).collect()]:
                preds = tuple(Contains("e", r.attr, r.term) for r in some.filter(F.col("query_id") == q).orderBy("pred_idx").collect())
                engine = Engine(terms)
                engine.search(Ask("e", preds), links, k=k, batch=4, absent=frozenset(attrs))
                spent.append(engine.trace.total_s)
                first.append(engine.trace.first_result_s)
            got = [x for x in first if x is not None]
            rows.append({"threshold": t, "attributes": n, "asks": total, "relaxed": relaxed, "keyword": keyword, "best_first": sum(spent) / len(spent), "first_result": sum(got) / len(got) if got else None})
    for held in (asks, terms, words):
        held.unpersist()
    return rows
