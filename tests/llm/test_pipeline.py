import os
import random
import re
import subprocess
import sys
from pathlib import Path

import pytest

from laxfield.llm import near_verify, simhash


def sets(t):
    w = [x for x in re.split(r"[\W_]+", (t or "").lower()) if x]
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or {tuple(w)}


def test_near_stage_drops_copies_and_keeps_the_rest(spark):
    rng = random.Random(5)
    rows, copies = [], {}
    for k in range(60):
        w = [f"w{rng.randrange(3000)}" for _ in range(rng.choice([30, 120, 400]))]
        rows.append((k, " ".join(w)))
        if k < 30 and len(w) > 100:
            v = list(w)
            v[rng.randrange(len(v))] = "changed"
            copies[1000 + k] = k
            rows.append((1000 + k, " ".join(v)))
    rows += [(2000 + k, " ".join(rng.sample(["a", "b", "c", "d"], 2))) for k in range(8)] + [(None, "x"), (None, "x"), (3000, None), (3001, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as _fp", "2 as _group")
    out = simhash.drop_near_duplicates(df)
    assert out.columns == df.columns
    kept = [r.doc_id for r in out.collect()]
    gone = [r for r in rows if r[0] is not None and r[0] not in kept]
    text = dict(rows)
    for i, t in gone:  # each is at least 0.8 similar to a kept document with a smaller id
        s = sets(t)
        assert any(o in kept and o < i and len(s & sets(text[o])) >= 0.8 * len(s | sets(text[o])) for o in text if o is not None)
    assert len(set(copies) - set(kept)) >= 0.9 * len(copies) and kept.count(None) == 2
    assert simhash.drop_near_duplicates(df.limit(0)).count() == 0


def test_copies_behind_a_shared_passage(spark):
    """A smaller document that shares a long passage with both, though less than 0.8, doesn't hide a pair."""
    rows, near = [], []
    for t in range(40):
        word = iter(f"t{t}w{n}" for n in range(1000))
        passage, own, other = ([next(word) for _ in range(n)] for n in (180, 24, 30))
        rows += [(10 * t, " ".join(passage + other)), (10 * t + 1, " ".join(passage + own)), (10 * t + 2, " ".join(passage + own[:-4]))]
        near += [(10 * t, 2 * t), (10 * t + 1, 2 * t + 1), (10 * t + 2, 2 * t + 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    gone = near_verify.verified_drops(docs, spark.createDataFrame(near, "_id long, _group long"), "doc_id", "text", 0.8)
    text = dict(rows)
    alike = lambda a, b: len(sets(text[a]) & sets(text[b])) / len(sets(text[a]) | sets(text[b]))
    assert alike(0, 1) < 0.8 and alike(0, 2) < 0.8 <= alike(1, 2)
    assert sorted(r._id for r in gone.collect()) == [10 * t + 2 for t in range(40)]


def test_whole_pipeline(spark, sf):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame([(10**6, None, None, None, None), (10**6 + 1, "123 !", "en", "x", 5)], docs.schema)
    step = pipeline.language(spark, docs.unionByName(odd), sf)
    assert step.columns == docs.columns and step.count() == docs.count()
    out = pipeline.run(spark, sf).collect()
    ids = {r.doc_id for r in out}
    texts = {r.doc_id: re.sub(r"\s+", " ", r.text) for r in docs.collect()}
    assert len({texts[i] for i in ids}) == len(ids)
    for bench in spark.read.parquet(f"{sf}/benchmark.parquet").collect():
        s = sets(bench.text)
        assert not [i for i in ids if len(s & sets(texts[i])) >= 0.8 * len(s)]


def drops_by_brute_force(text):
    s = {i: sets(t) for i, t in text.items()}
    return sorted(i for i in s if any(o < i and len(s[i] & s[o]) >= 0.8 * len(s[i] | s[o]) for o in s))


def test_versions_of_one_text_against_brute_force(spark):
    """Many versions below 0.8 hold the same minima as the true originals of the copies among them."""
    rng = random.Random(3)
    base, text, edit = [f"w{k}" for k in range(300)], {}, {}
    for k in range(150):
        at = rng.sample(range(60), 12)  # versions are all alike in four fifths of the text
        edit[k] = [f"v{k}n{n}" if n in at else w for n, w in enumerate(base)]
        text[k] = " ".join(edit[k])
        copy = list(edit[k])
        copy[rng.randrange(300)] = "changed"
        text[1000 + k] = " ".join(copy)
    docs = spark.createDataFrame(list(text.items()), "doc_id long, text string")
    near = docs.selectExpr("doc_id as _id", "1L as _group")
    got = sorted(r._id for r in near_verify.verified_drops(docs, near, "doc_id", "text", 0.8).distinct().collect())
    want = drops_by_brute_force(text)
    assert got == want and 150 <= len(want) < 300


def test_copies_by_punctuation_and_case(spark):
    """Fingerprints are those of the words that the verification compares: such copies are in one group."""
    rng = random.Random(8)
    text = {}
    for k in range(40):
        w = [f"é{rng.randrange(3000)}ß" for _ in range(rng.choice([40, 200]))]
        text[k] = " ".join(x + rng.choice(["", ",", ".", "!"]) for x in w)
        text[100 + k] = " ".join(w)
        text[200 + k] = " ".join(x.replace("é", "É") for x in w)
    docs = spark.createDataFrame(list(text.items()), "doc_id long, text string")
    words = simhash.S.with_words(docs.selectExpr("doc_id as _id", "text as _text"), "_text").select("_id", "_words")
    fps = {r._id: tuple(r._fps) for r in words.mapInArrow(simhash._word_fingerprints(4, 42), "_id long, _fps array<long>").collect()}
    assert all(fps[k] == fps[100 + k] == fps[200 + k] for k in range(40))
    kept = {r.doc_id for r in simhash.drop_near_duplicates(docs).collect()}
    assert sorted(set(text) - kept) == drops_by_brute_force(text)


def test_copies_by_kind_of_edit_against_brute_force(spark):
    """Added and removed passages move word fingerprints beyond the radius; the stage still loses no pair."""
    rng = random.Random(13)
    text = {}
    for k in range(40):
        n = rng.choice([5, 30, 120, 400])
        w = [f"w{rng.randrange(3000)}" for _ in range(n)]
        text[k] = " ".join(w)
        text[100 + k] = " ".join(w + [f"n{rng.randrange(3000)}" for _ in range(n // 5)])
        text[200 + k] = " ".join(w[: n * 9 // 10])
        text[300 + k] = " ".join(w[n // 10 :])
    text[400], text[401], text[402] = "", "!?", "w1 w2"
    docs = spark.createDataFrame(list(text.items()), "doc_id long, text string")
    kept = {r.doc_id for r in simhash.drop_near_duplicates(docs).collect()}
    assert sorted(set(text) - kept) == drops_by_brute_force(text)


def test_near_stage_keeps_other_texts_of_a_repeated_id(spark):
    text = " ".join(f"w{k}" for k in range(200))
    rows = [(1, text), (2, text + " more"), (2, "a text of its own under a repeated id"), (None, text)]
    kept = simhash.drop_near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {tuple(r) for r in kept} == {rows[0], rows[2], rows[3]}


def test_bound_of_parities_loses_no_similar_pair():
    """What differs in the bits differs in the sets, whatever their sizes; most unlike pairs are told by it."""
    import numpy as np

    rng, told = np.random.default_rng(3), 0
    for n in (1, 5, 40, 300, 5000):
        for share in (0.0, 0.5, 0.75, 0.8, 0.9, 1.0):
            a = rng.integers(-(2**63), 2**63, n, np.int64)
            b = np.r_[a[: round(share * n)], rng.integers(-(2**63), 2**63, max(1, round((1 - share) * n * rng.choice([1, 3]))), np.int64)]
            bits = near_verify.odd_bits(np.r_[a, b].view(np.uint64), np.array([len(a), len(b)]))
            apart = len({*a.tolist()} ^ {*b.tolist()})
            assert near_verify.least_apart(*bits) <= apart and near_verify.least_apart(*bits[::-1]) <= apart
            if n >= 40 and share <= 0.5:
                told += near_verify.least_apart(*bits) > (len(a) + len(b)) / 9
    assert told == 6


def test_word_fingerprints_of_a_batch_are_those_of_each_text():
    import pyarrow as pa

    texts = [["a", "b", "a"], [], ["é", "b"], ["x"], None, ["b", "a"]]
    run = simhash._word_fingerprints(3, 42)
    got = [r for b in run([pa.RecordBatch.from_arrays([pa.array(range(6)), pa.array(texts, pa.list_(pa.string()))], names=["_id", "_words"])]) for r in b.column(1).to_pylist()]
    for t, fps in zip(texts, got):
        assert fps == [r for b in run([pa.RecordBatch.from_arrays([pa.array([0]), pa.array([t], pa.list_(pa.string()))], names=["_id", "_words"])]) for r in b.column(1).to_pylist()][0]
    assert got[1] == got[4] == [0, 0, 0] and got[0] == got[5] and got[0] != got[2]


LEFT_OVER = """
from laxfield.llm.common import lean

def rss():
    return int(open("/proc/self/statm").read().split()[1]) * 4096 / 1e6

kept = []

def task(batches):
    x = [bytes(200) for _ in range(500_000)]
    kept.append(x[-1])  # near the top of the heap
    yield from batches

began = rss()
assert list(lean(task)([1, 2])) == [1, 2]
print(rss() - began)
"""


def test_a_worker_gives_back_what_its_tasks_have_freed():
    out = subprocess.run([sys.executable, "-c", LEFT_OVER], capture_output=True, text=True, check=True, cwd=Path(__file__).parents[2], env=os.environ | {"PYTHONMALLOC": "malloc"})
    assert float(out.stdout) < 20


def test_stages_of_the_pipeline_run_lean(spark, monkeypatch):
    from laxfield.llm import langid, near_verify, packing, simhash

    seen = []
    for module in (langid, near_verify, packing, simhash):
        monkeypatch.setattr(module, "lean", lambda run, name=module.__name__.rsplit(".", 1)[1]: seen.append(name) or run)
    packing.pack(spark.createDataFrame([(1, "a word")], "doc_id long, text string"), "unread")
    langid.identify(spark.createDataFrame([(1, "a word")], "doc_id long, text string"), langid.ByteCNN(["en"]))
    simhash.fingerprints(spark.createDataFrame([(1, "a word")], "doc_id long, text string"))
    assert seen == ["packing", "langid", "simhash"]


def test_a_worker_forgets_the_encoder_in_tasks_of_other_stages():
    import pyarrow as pa

    from laxfield.llm import common, packing
    from laxfield.llm.queries import tokenizer

    texts = [pa.RecordBatch.from_arrays([pa.array([1]), pa.array(["a word"])], names=["_id", "_text"])]
    name = tokenizer("word_bpe_49k.json"), 100
    for _ in range(2):
        first = common.kept.get(name)
        assert list(common.lean(packing._pack(name[0], 2, 4096, False, name[1]))(texts))
        assert name in common.kept and first in (None, common.kept[name])  # it stays from one task of packing to the next
    assert list(common.lean(lambda batches: batches)([1])) == [1]
    assert not common.kept


def test_small_tables_of_the_driver_need_no_python_worker(spark):
    from pyspark.sql.types import StructType

    from laxfield.llm import langid
    from laxfield.llm.common import local_frame

    schema = StructType().add("a", "long").add("b", "string").add("c", "double")
    for rows in ([(1, "x", 0.5), (None, None, None)], []):
        df = local_frame(spark, rows, schema)
        assert df.schema == schema and [tuple(r) for r in df.collect()] == rows
    shapes = []
    plain, spark_class = type(spark).createDataFrame, type(spark)
    try:
        spark_class.createDataFrame = lambda self, data, *a, **b: shapes.append(type(data).__name__) or plain(self, data, *a, **b)
        docs = plain(spark, [(1, "a text", "en"), (2, "ein Text", "de")], "doc_id long, text string, lang string")
        langid.train(docs)
    finally:
        spark_class.createDataFrame = plain
    assert shapes == ["Table"] * 2


def test_stages_in_python_get_small_batches(spark):
    import corpus_pipeline
    import pyarrow as pa

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows])], names=["n"])

    key, docs = "spark.sql.execution.arrow.maxRecordsPerBatch", spark.createDataFrame([(1, "a text", "en")], "doc_id long, text string, lang string")
    before = spark.conf.get(key)
    try:
        for stage in (corpus_pipeline.language, corpus_pipeline.near, corpus_pipeline.packed):
            spark.conf.set(key, "10000")
            stage(spark, docs, "")
            got = [r.n for r in spark.range(0, 3500, 1, 1).mapInArrow(sizes, "n long").collect()]
            assert sum(got) == 3500 and max(got) <= corpus_pipeline.ROWS_AT_ONCE
        spark.conf.set(key, "300")  # a smaller limit is left alone
        corpus_pipeline.packed(spark, docs, "")
        assert spark.conf.get(key) == "300"
    finally:
        spark.conf.set(key, before)
