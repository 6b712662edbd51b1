"""Relaxed search of whole workloads in one plan, and the keyword baseline.

A workload is (query_id, pred_idx, attr, term). For an entity the best variant that returns it takes
the best link of each predicate on its own, since a variant's probability is a product;
so the maximum over links, the product over predicates, and the condition that no predicate is
left out give what the best-first walk gives, for all queries at once.

Where the best ``top`` are wanted, no row is made for each query and entity that meet in a word (every entity has some of the
words that are asked most): the words asked come together by entity, and each task scores its entities, in the order of their ids,
on all queries as rows of one matrix. A query whose bound isn't above its ``top`` best so far can't gain from a block and is left out of it.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

#: Workload and link rows up to which they are broadcast.
SMALL = 500_000
#: Different words up to which their weights are broadcast.
VOCABULARY = 3_000_000
#: Entities scored at once, and queries at once on them.
ENTITIES, QUERIES = 2048, 256


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.limit(SMALL + 1).count() <= SMALL else df


def _ranked(answers: DataFrame, top: int | None) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.desc("p"), "entity_id")
    ranked = answers.withColumn("rank", F.row_number().over(order))
    return ranked if top is None else ranked.filter(F.col("rank") <= top)


def widened(workload: DataFrame, transfer: DataFrame, identity: bool = True) -> DataFrame:
    """(query_id, pred_idx, attr, term, p): every predicate on every attribute that may stand for its own."""
    t = transfer.select(F.col("want_attr"), F.col("have_attr"), F.col("p"))
    out = workload.join(F.broadcast(t), F.col("attr") == F.col("want_attr")).select("query_id", "pred_idx", F.col("have_attr").alias("attr"), "term", "p")
    if identity:
        out = out.unionByName(workload.select("query_id", "pred_idx", "attr", "term", F.lit(1.0).alias("p")))
    return out.groupBy("query_id", "pred_idx", "attr", "term").agg(F.max("p").alias("p"))


def search_onepass(workload: DataFrame, terms: DataFrame, transfer: DataFrame, top: int | None = 10, identity: bool = True, soft: float | None = None) -> DataFrame:
    """(query_id, entity_id, p, rank). ``soft``: a predicate that isn't met counts as this probability instead of ruling the entity out."""
    if top is not None and workload.limit(SMALL + 1).count() <= SMALL:
        return _best_answers(workload, terms, transfer, top, identity, soft)
    asked = _small(widened(workload, transfer, identity))
    hits = terms.select("entity_id", "attr", "term").join(asked, ["attr", "term"])
    best = hits.groupBy("query_id", "entity_id", "pred_idx").agg(F.max("p").alias("p"))
    per = best.groupBy("query_id", "entity_id").agg(F.product("p").alias("p"), F.count(F.lit(1)).alias("met"))
    need = _small(workload.groupBy("query_id").agg(F.count_distinct("pred_idx").alias("k")))
    both = per.join(need, "query_id")
    if soft is None:
        both = both.filter("met = k")
    else:
        both = both.withColumn("p", F.col("p") * F.pow(F.lit(float(soft)), F.col("k") - F.col("met")))
    return _ranked(both.select("query_id", "entity_id", F.round("p", 9).alias("p")), top)


def _best_answers(workload: DataFrame, terms: DataFrame, transfer: DataFrame, top: int, identity: bool, soft: float | None) -> DataFrame:
    """``search_onepass`` for the ``top`` best of a workload that fits the driver. Queries of the same predicates are answered once."""
    spark = workload.sparkSession
    preds = workload.groupBy("query_id", "pred_idx").agg(F.sort_array(F.collect_set(F.struct("attr", "term"))).alias("any_of"))  # nearly always one
    sets = preds.groupBy("query_id").agg(F.sort_array(F.collect_list("any_of")).alias("preds")).withColumn("preds", F.to_json("preds"))
    distinct = [r.preds for r in sets.select("preds").distinct().orderBy("preds").collect()]
    place = {x: n for n, x in enumerate(distinct)}
    stands: dict[str, dict[str, float]] = {}
    for r in transfer.select("want_attr", "have_attr", "p").collect():
        own = stands.setdefault(r.want_attr, {})
        own[r.have_attr] = max(r.p, own.get(r.have_attr, r.p))
    words: dict[tuple[str, str], int] = {}
    known: dict[str, int] = {}
    options: list[tuple[int, int, float]] = []  # (word, predicate, p)
    queries = []
    for one in map(json.loads, distinct):
        row = []
        for any_of in one:
            if (key := json.dumps(any_of)) not in known:
                known[key] = len(known)
                best: dict[tuple[str, str], float] = {}
                for x in any_of:
                    ways = [*stands.get(x["attr"], {}).items(), *([(x["attr"], 1.0)] if identity else [])]
                    for attr, p in ways:
                        best[attr, x["term"]] = max(p, best.get((attr, x["term"]), p))
                options += [(words.setdefault(w, len(words)), known[key], float(p)) for w, p in best.items()]
            row.append(known[key])
        queries.append(row)
    asked = spark.createDataFrame([(*w, n) for w, n in words.items()], "attr string, term string, word int")
    hits = terms.select("entity_id", "attr", "term").join(F.broadcast(asked), ["attr", "term"]).select("entity_id", "word")
    kind = terms.schema["entity_id"].dataType.simpleString()
    found = hits.repartition("entity_id").sortWithinPartitions("entity_id").mapInArrow(_scorer(queries, options, len(words), top, soft), f"entity_id {kind}, s int, p double")
    best = _ranked(found.withColumnRenamed("s", "query_id"), top).withColumnRenamed("query_id", "s")
    names = sets.join(F.broadcast(spark.createDataFrame(list(place.items()), "preds string, s int")), "preds").select("query_id", "s")
    return best.join(F.broadcast(names), "s").select("query_id", "entity_id", "p", "rank")


def _scorer(queries: list[list[int]], options: list[tuple[int, int, float]], n_words: int, top: int, soft: float | None) -> Callable:
    """The best ``top`` of a task's entities for each query, of (entity_id, word) rows in the order of entity_id."""
    shapes = {k: np.array([n for n, q in enumerate(queries) if len(q) == k], int) for k in {len(q) for q in queries} if k}
    rows = {k: np.array([queries[n] for n in at], int) for k, at in shapes.items()}
    n_preds = max([d for _, d, _ in options], default=-1) + 1
    n_preds = max([n_preds, *[int(r.max()) + 1 for r in rows.values()]])
    by_word = np.array(sorted((w, d) for w, d, _ in options), int).reshape(-1, 2)
    weight = {(w, d): p for w, d, p in options}
    pred, p_of = by_word[:, 1], np.array([weight[w, d] for w, d in by_word.tolist()])
    start = np.searchsorted(by_word[:, 0], np.arange(n_words + 1))

    def block(word: np.ndarray, at: np.ndarray, n: int, bar: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(query, places of entities, p) above the bar; ``at``: the place of each word's entity."""
        many = start[word + 1] - start[word]
        of = np.repeat(start[word] - (np.cumsum(many) - many), many) + np.arange(many.sum())
        live, d = np.unique(pred[of], return_inverse=True)
        score = np.full((len(live) + 1, n), np.nan)  # the last row: a predicate that nothing here meets
        low_first = np.argsort(p_of[of], kind="stable")  # of several, the last one written stays
        score[d[low_first], np.repeat(at, many)[low_first]] = p_of[of][low_first]
        met = ~np.isnan(score)
        most = np.append(np.nanmax(score[:-1], axis=1) if len(live) else [], np.nan if soft is None else soft)
        if soft is not None:
            most = np.maximum(most, soft)
            score[~met] = 1.0
        row_of = np.full(n_preds, len(live))
        row_of[live] = np.arange(len(live))
        for k, which in shapes.items():
            r = row_of[rows[k]]
            can = most[r].prod(axis=1) > bar[which]  # false where nan: a predicate that nothing here meets
            if soft is not None:
                can &= (r < len(live)).any(axis=1)
            can = np.flatnonzero(can)
            for some in (can[i : i + QUERIES] for i in range(0, len(can), QUERIES)):
                p = score[r[some, 0]]
                for j in range(1, k):
                    p *= score[r[some, j]]
                if soft is not None:
                    held = met[r[some, 0]].astype(np.int16)
                    for j in range(1, k):
                        held += met[r[some, j]]
                    p *= np.power(soft, k - np.arange(k + 1))[held]
                    p[held == 0] = np.nan
                good = p > bar[which[some]][:, None]
                for i in np.flatnonzero(good.any(axis=1)):
                    where = np.flatnonzero(good[i])
                    yield which[some[i]], where, _round9(p[i, where])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bar = np.full(len(queries), -1.0)  # what p must be above: a little over the last of ``top``, ids only rise
        kept: dict[int, tuple[list, np.ndarray]] = {}
        schema = None

        def take(rows: pa.Table) -> None:
            ids, word = rows.column(0).combine_chunks(), rows.column(1).to_numpy()
            first = np.append(0, np.flatnonzero(_changes(ids)) + 1)
            for a in range(0, len(first), ENTITIES):
                heads = first[a : a + ENTITIES]
                end = first[a + ENTITIES] if a + ENTITIES < len(first) else len(word)
                at = np.searchsorted(heads, np.arange(heads[0], end), side="right") - 1
                for q, where, p in block(word[heads[0] : end], at, len(heads), bar):
                    old_ids, old_p = kept.get(q, ([], np.zeros(0)))
                    if len(where) > top:
                        best = np.sort(np.argsort(-p, kind="stable")[:top])
                        where, p = where[best], p[best]
                    every, every_p = old_ids + ids.take(pa.array(heads[where])).to_pylist(), np.append(old_p, p)
                    order = np.argsort(-every_p, kind="stable")[:top]
                    order.sort()
                    kept[q] = [every[i] for i in order], every_p[order]
                    if len(order) == top:
                        bar[q] = kept[q][1].min() + 0.25e-9

        rest = None
        for b in batches:
            schema = b.schema
            t = pa.Table.from_batches([b])
            t = t if rest is None else pa.concat_tables([rest, t])
            if t.num_rows < 16 * ENTITIES:
                rest = t
                continue
            ends = np.flatnonzero(_changes(t.column(0).combine_chunks()))
            cut = int(ends[-1]) + 1 if len(ends) else 0  # the last entity may go on
            rest = t.slice(cut)
            if cut:
                take(t.slice(0, cut))
        if rest is not None and rest.num_rows:
            take(rest)
        for q, (ids, p) in kept.items():
            yield pa.RecordBatch.from_arrays([pa.array(ids, schema.field(0).type), pa.array([int(q)] * len(ids), pa.int32()), pa.array(p)], ["entity_id", "s", "p"])

    return run


def _round9(p: np.ndarray) -> np.ndarray:
    """Nine places, halves up as Spark's ``round`` has it, which goes by the shortest decimal."""
    out = np.floor(p * 1e9 + 0.5) / 1e9
    for x in np.unique(p[np.abs(p * 1e9 % 1 - 0.5) < 1e-5]):
        out[p == x] = float(Decimal(repr(float(x))).quantize(Decimal("1e-9"), ROUND_HALF_UP))
    return out


def _changes(ids: pa.Array) -> np.ndarray:
    """Where the next id is another one."""
    return pc.not_equal(ids.slice(1), ids.slice(0, max(len(ids) - 1, 0))).to_numpy(zero_copy_only=False)


def search_onepass_rel(workload: DataFrame, relations: DataFrame, terms: DataFrame, transfer: DataFrame, rel_transfer: DataFrame, top: int | None = 10, identity: bool = True) -> DataFrame:
    """Tree-shaped asks: (query_id, pred_idx, rel, attr, term) predicates on the entity that ``rel`` leads to.

    The inner entities are scored first; an entity gets the best of link probability
    times inner score for each relationship, then the product over relationships.
    """
    flat = workload.select(F.struct("query_id", "rel").alias("query_id"), "pred_idx", "attr", "term")
    inner = search_onepass(flat, terms, transfer, None, identity).select(F.col("query_id.query_id").alias("q"), F.col("query_id.rel").alias("want_rel"), F.col("entity_id").alias("target_id"), F.col("p").alias("inner_p"))
    rels = rel_transfer.select("want_rel", "have_rel", F.col("p").alias("rel_p"))
    if identity:
        rels = rels.unionByName(relations.select(F.col("rel").alias("want_rel"), F.col("rel").alias("have_rel")).distinct().withColumn("rel_p", F.lit(1.0)))
    met = relations.select("entity_id", F.col("rel").alias("have_rel"), "target_id").join(F.broadcast(rels), "have_rel").join(inner, ["want_rel", "target_id"])
    best = met.groupBy("q", "entity_id", "want_rel").agg(F.max(F.col("rel_p") * F.col("inner_p")).alias("p"))
    per = best.groupBy("q", "entity_id").agg(F.product("p").alias("p"), F.count(F.lit(1)).alias("met"))
    need = workload.groupBy(F.col("query_id").alias("q")).agg(F.count_distinct("rel").alias("k"))
    out = per.join(_small(need), "q").filter("met = k").select(F.col("q").alias("query_id"), "entity_id", F.round("p", 9).alias("p"))
    return _ranked(out, top)


def keyword_search(workload: DataFrame, terms: DataFrame, top: int | None = 10) -> DataFrame:
    """(query_id, entity_id, p, rank) by TF-IDF cosine of the query's terms with the whole entity."""
    own = terms.select("entity_id", "term", "tf").repartition("entity_id")  # the one shuffle of words: bags, weights and norms follow from it in place
    if top is not None:
        words = own.groupBy("entity_id").agg(F.flatten(F.collect_list(F.array_repeat("term", F.col("tf").cast("int")))).alias("words"))
        found = keyword_search_bags(workload, words, top)
        if found is not None:
            return found
    bag = own.groupBy("entity_id", "term").agg(F.sum("tf").alias("tf"))
    n = bag.select("entity_id").distinct().agg(F.count(F.lit(1)).cast("double").alias("n"))
    df = bag.groupBy("term").agg(F.count(F.lit(1)).alias("df")).crossJoin(F.broadcast(n)).select("term", F.log(F.col("n") / F.col("df")).alias("idf")).persist()
    weight = bag.join(_small(df), "term").select("entity_id", "term", (F.col("tf") * F.col("idf")).alias("w"))
    norm = weight.groupBy("entity_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    asked = workload.select("query_id", "term").groupBy("query_id", "term").agg(F.count(F.lit(1)).alias("qtf"))
    asked = asked.join(df, "term").select("query_id", "term", (F.col("qtf") * F.col("idf")).alias("qw"))
    qnorm = asked.groupBy("query_id").agg(F.sqrt(F.sum(F.col("qw") * F.col("qw"))).alias("qnorm"))
    dot = weight.join(_small(asked), "term").groupBy("query_id", "entity_id").agg(F.sum(F.col("w") * F.col("qw")).alias("dot"))
    both = dot.join(_small(qnorm), "query_id").join(norm, "entity_id").filter("norm > 0 and qnorm > 0")
    return _ranked(both.select("query_id", "entity_id", F.round(F.col("dot") / (F.col("norm") * F.col("qnorm")), 9).alias("p")), top)


def keyword_search_bags(workload: DataFrame, bags: DataFrame, top: int) -> DataFrame | None:
    """``keyword_search`` from (entity_id, words), the words of each entity with repeats; None where the asks or the different words are too many for it.

    No row is made for an entity and word, nor for a query and entity that meet in a word: each task weighs its entities' words and scores them
    on all distinct queries at once, leaving out those whose bound can't reach the best so far.
    """
    spark = workload.sparkSession
    if workload.limit(SMALL + 1).count() > SMALL:
        return None
    df = bags.select(F.explode(F.array_distinct("words")).alias("term")).groupBy("term").agg(F.count(F.lit(1)).alias("df")).persist(StorageLevel.MEMORY_AND_DISK)
    try:
        if df.limit(VOCABULARY + 1).count() > VOCABULARY:
            return None
        known = df.toArrow()
    finally:
        df.unpersist()
    vocabulary = known["term"].combine_chunks()
    idf = np.log(float(bags.filter(F.size("words") > 0).count()) / known["df"].to_numpy())
    asked = workload.groupBy("query_id", "term").agg(F.count(F.lit(1)).alias("qtf")).groupBy("query_id").agg(F.sort_array(F.collect_list(F.struct("term", "qtf"))).alias("bag"))
    sets = asked.withColumn("bag", F.to_json("bag"))
    distinct = [r.bag for r in sets.select("bag").distinct().orderBy("bag").collect()]
    each = [[(x["term"], x["qtf"]) for x in json.loads(bag)] for bag in distinct]
    every = sorted({t for q in each for t, _ in q})
    at = dict(zip(every, pc.index_in(pa.array(every, vocabulary.type), value_set=vocabulary).to_pylist()))
    word = {t: k for k, t in enumerate(t for t in every if at[t] is not None)}
    queries = [[(word[t], n * float(idf[at[t]])) for t, n in q if t in word] for q in each]
    asked_at = np.array([at[t] for t in word], np.int64)
    shared = spark.sparkContext.broadcast((vocabulary, idf))
    kind = bags.schema["entity_id"].dataType.simpleString()
    found = bags.mapInArrow(_keyword_scorer(queries, asked_at, shared, top), f"entity_id {kind}, s int, p double")
    best = _ranked(found.withColumnRenamed("s", "query_id"), top).withColumnRenamed("query_id", "s")
    names = sets.join(F.broadcast(spark.createDataFrame([(bag, k) for k, bag in enumerate(distinct)], "bag string, s int")), "bag").select("query_id", "s")
    return best.join(F.broadcast(names), "s").select("query_id", "entity_id", "p", "rank")


def _keyword_scorer(queries: list[list[tuple[int, float]]], asked_at: np.ndarray, shared, top: int) -> Callable:
    """The best ``top`` of a task's entities for each query, of (entity_id, words) rows; ``asked_at``: places of the words asked in the vocabulary."""
    n_words, most = len(asked_at), max([len(q) for q in queries], default=0)
    term, weight = np.full((len(queries), most), n_words), np.zeros((len(queries), most))  # the last word is one that no entity has
    for i, q in enumerate(queries):
        for j, (t, w) in enumerate(q):
            term[i, j], weight[i, j] = t, w
    qnorm = np.sqrt((weight * weight).sum(axis=1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary, idf = shared.value
        place = np.full(len(vocabulary), -1)
        place[asked_at] = np.arange(n_words)
        bar = np.full(len(queries), -1.0)  # the last of ``top``
        kept: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        schema = None
        for batch in batches:
            schema = batch.schema
            for start in range(0, batch.num_rows, ENTITIES):
                part = batch.slice(start, ENTITIES)
                n, words = part.num_rows, part.column(1)
                coded = words.flatten().dictionary_encode()
                if not len(coded):
                    continue
                size = np.nan_to_num(words.value_lengths().to_numpy(zero_copy_only=False)).astype(np.int64)
                m = len(coded.dictionary)
                own = pc.index_in(coded.dictionary, value_set=vocabulary).to_numpy()
                cell, tf = np.unique(np.repeat(np.arange(n), size) * m + coded.indices.to_numpy(), return_counts=True)
                of, w = cell // m, tf * idf[own[cell % m]]
                norm = np.sqrt(np.bincount(of, w * w, n))
                to = place[own[cell % m]]
                use = to >= 0
                held, there = np.zeros((n_words + 1, n)), np.zeros((n_words + 1, n), bool)
                held[to[use], of[use]], there[to[use], of[use]] = w[use], True
                with np.errstate(divide="ignore", invalid="ignore"):
                    highest = np.where(norm > 0, held / norm, 0).max(axis=1)
                    can = np.flatnonzero((qnorm > 0) & ((highest[term] * weight).sum(axis=1) / qnorm >= bar - 1e-8))
                ids = np.array(part.column(0).to_pylist())
                for some in (can[i : i + QUERIES] for i in range(0, len(can), QUERIES)):
                    dot, met = np.zeros((len(some), n)), np.zeros((len(some), n), bool)
                    for j in range(most):
                        dot += held[term[some, j]] * weight[some, j][:, None]
                        met |= there[term[some, j]]
                    with np.errstate(divide="ignore", invalid="ignore"):
                        p = dot / (norm * qnorm[some][:, None])
                    good = met & (norm > 0) & (p >= bar[some][:, None] - 1e-9)
                    for i in np.flatnonzero(good.any(axis=1)):
                        q, where = some[i], np.flatnonzero(good[i])
                        if len(where) > top:  # well below the last of ``top`` needs no look at ids
                            where = where[p[i, where] >= np.partition(p[i, where], len(where) - top)[len(where) - top] - 2e-9]
                        x, y = ids[where], _round9(p[i, where])
                        if q in kept:
                            x, y = np.concatenate([kept[q][0], x]), np.concatenate([kept[q][1], y])
                        order = np.lexsort((x, -y))[:top]
                        kept[q] = x[order], y[order]
                        if len(order) == top:
                            bar[q] = kept[q][1][-1]
        for q, (x, y) in kept.items():
            yield pa.RecordBatch.from_arrays([pa.array(x.tolist(), schema.field(0).type), pa.array([int(q)] * len(x), pa.int32()), pa.array(y)], ["entity_id", "s", "p"])

    return run
