import random

import numpy as np
import xxhash

from laxfield.llm import simhash as S


def brute_fp(text):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    grams = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [b" ".join(words)]
    h = [xxhash.xxh64_intdigest(g, seed=42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_roots(ids, fps, radius=2):
    root = dict(zip(ids, ids))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(ids)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= radius:
                a, b = find(ids[i]), find(ids[j])
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_query_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = docs.select("doc_id", "text").collect()
    fps = [brute_fp(r.text) for r in rows]
    want = brute_roots([r.doc_id for r in rows], fps)
    got = {r.doc_id: r for r in S.near_duplicate_groups(docs).collect()}
    assert len(got) == len(rows)
    for r, fp in zip(rows, fps):
        assert got[r.doc_id].fingerprint == f"{fp:016x}"
        assert got[r.doc_id].component_id == want[r.doc_id]


def test_forest_finds_every_link():
    rng = random.Random(1)
    base = [rng.getrandbits(64) for _ in range(40)]
    fps = sorted({b ^ sum(1 << k for k in rng.sample(range(64), rng.randrange(5))) for b in base for _ in range(12)})
    shard = np.array([x % 3 for x in range(len(fps))])
    arr = np.array(fps, np.uint64)
    got = {(int(a), int(b)) for q, m in S.BKForest(shard, arr).links(2) for a, b in zip(q, m)}
    want = {(i, j) for i in range(len(fps)) for j in range(len(fps)) if i != j and shard[i] == shard[j] and (fps[i] ^ fps[j]).bit_count() <= 2}
    assert got == want


def test_planted_chains_and_edges(spark):
    rng = random.Random(2)
    fps = {0}
    for _ in range(60):
        x = rng.getrandbits(64)
        for _ in range(rng.randrange(6)):
            fps.add(x)
            x ^= sum(1 << k for k in rng.sample(range(64), rng.randrange(1, 4)))
    fps = sorted(fps)
    signed = [int(np.uint64(x).astype(np.int64)) for x in fps]
    df = spark.createDataFrame([(x,) for x in signed], "_fp long")
    roots = {r._node: r._root for r in S.components(S.fingerprint_links(df)).collect()}
    want = brute_roots(signed, fps)
    groups = lambda m: {frozenset(k for k in signed if m.get(k, k) == r) for r in {m.get(k, k) for k in signed}}
    assert groups(roots) == groups(want)


def test_odd_rows(docs_of):
    rows = [(1, None), (2, ""), (3, "One two"), (4, "one  TWO"), (5, "É x y"), (6, "é x y"), (None, "one two"), (3, "One two")]
    got = S.near_duplicate_groups(docs_of(rows)).collect()
    assert len(got) == len(rows)
    by = {}
    for r in got:
        by.setdefault(r.doc_id, r)
    assert by[1].fingerprint == "0" * 16 and by[2].component_id == by[1].component_id == 1
    assert by[3].component_id == by[4].component_id == by[None].component_id == 3
    assert by[5].fingerprint != by[6].fingerprint
    assert S.near_duplicate_groups(docs_of([])).count() == 0


def test_shards_of_any_size_give_the_same_links(spark):
    rng = random.Random(4)
    base = [rng.getrandbits(64) for _ in range(150)]
    fps = sorted({b ^ sum(1 << k for k in rng.sample(range(64), rng.randrange(6))) for b in base for _ in range(6)})
    signed = [int(np.uint64(x).astype(np.int64)) for x in fps]
    df = spark.createDataFrame([(x,) for x in signed], "_fp long")
    for radius in (2, 4):
        want = brute_roots(signed, fps, radius)
        for in_shard in (4, 100_000):
            roots = {r._node: r._root for r in S.components(S.fingerprint_links(df, radius, in_shard=in_shard)).collect()}
            assert {k: roots.get(k, k) for k in signed} == {k: roots.get(want[k], want[k]) for k in signed}
            assert len({roots.get(k, k) for k in signed}) == len(set(want.values()))


def test_shards_are_read_a_few_at_a_time():
    import pyarrow as pa

    fp = np.arange(4000, dtype=np.int64)
    rows = [pa.RecordBatch.from_arrays([pa.array(fp[a : a + 300]), pa.array(fp[a : a + 300] // 500)], names=["_fp", "_shard"]) for a in range(0, 4000, 300)]
    edges = [(a, b) for part in S._shard_edges(2, at_once=600)(iter(rows)) for a, b in zip(part.column(0).to_pylist(), part.column(1).to_pylist())]
    assert all(a // 500 == b // 500 for a, b in edges)
    want = [(a, b) for part in S._shard_edges(2)(iter(rows)) for a, b in zip(part.column(0).to_pylist(), part.column(1).to_pylist())]
    assert edges == want and len(edges) > 3900
    assert list(S._shard_edges(2)(iter([]))) == [] == list(S._shard_edges(2)(iter([rows[0].slice(0, 0)])))
