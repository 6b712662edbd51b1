import zlib
from collections import Counter

from laxfield.llm import sharding as X


def test_given_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    text = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    got = X.shard(docs, 8).collect()
    assert sorted(r.doc_id for r in got) == sorted(text)
    counts = Counter(r.shard for r in got)
    assert set(counts) == set(range(8)) and max(counts.values()) - min(counts.values()) <= 1
    for s in range(8):
        assert sorted(r.slot for r in got if r.shard == s) == list(range(counts[s]))
    for r in got:
        assert r["size"] == len(text[r.doc_id].encode()) + 1 and r.text_crc32 == zlib.crc32(text[r.doc_id].encode())
        assert r.law == "rows" and r.grown_shard is None


def test_overflow_walks_clockwise_and_little_moves():
    owner = X.ring(4, 64, 3)
    counts = [7] * 64
    ranges = X.walk(counts, owner, X.bounds(7 * 64, 4))
    held, own = Counter(), [0] * 64
    for cell, low, end, s, slot in ranges:
        assert slot == held[s]
        held[s] += end - low
        own[cell] += end - low
    assert own == counts and sorted(held.values()) == [112] * 4
    need = Counter()
    for cell, n in enumerate(counts):
        need[owner[cell]] += n
    moved = sum(e - a for c, a, e, s, _ in ranges if s != owner[c])
    assert moved == sum(max(0, need[s] - 112) for s in need)  # only what a bound refuses


def test_bounded_ring_moves_little_when_it_grows(spark):
    docs = spark.range(6000).selectExpr("id as doc_id", "'t' as text")
    a = {r.doc_id: r.owner_shard for r in X.shard(docs, 8).collect()}
    b = {r.doc_id: r.owner_shard for r in X.shard(docs, 9).collect()}
    moved = [k for k in a if a[k] != b[k]]
    assert all(b[k] == 8 for k in moved) and len(moved) < 6000 / 9 * 1.6


def test_odd_rows(spark):
    rows = [(None, None), (None, "é"), (1, ""), (1, ""), (1, "x"), (2, "x" * 300_000), (-5, "\U0001f600")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as shard", "2 as _cell")
    got = X.shard(df, 3).collect()
    assert Counter((r.doc_id, r["size"]) for r in got) == Counter((d, len((t or "").encode()) + 1) for d, t in rows)
    assert sorted(Counter(r.shard for r in got).values()) == [2, 2, 3]
    assert X.shard(df.limit(0), 3).count() == 0
