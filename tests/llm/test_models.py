import zlib

import numpy as np

from laxfield.llm import langid, toxicity
from laxfield.llm.queries import QUERIES


def test_language_held_out(spark):
    sf = "/root/testdata/sf0.01"
    got = QUERIES["op7_language"](spark, sf).toPandas()
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").toPandas()
    both = got.merge(docs, on="doc_id")
    assert len(both) == len(docs) == len(got)
    assert (both.held_out == [zlib.crc32(str(i).encode()) % 4 == 2 for i in both.doc_id]).all()
    held = both[both.held_out]
    assert (held.lang_pred == held.lang).mean() > 0.97 and both.score.between(0, 1).all()


def test_language_odd_rows(spark):
    rows = [(k, ("le chat est la " if k % 2 else "the cat is of ") * (1 + k % 9), "fr" if k % 2 else "en") for k in range(60)]
    df = spark.createDataFrame([*rows, (None, "x", "en"), (91, None, "en"), (92, "12 !", "fr"), (93, "", None), (94, "the cat is of the " * 40_000, None), (94, "le", None)], "doc_id long, text string, lang string")
    model = langid.train(df)
    assert model.languages == ["en", "fr"]
    got = [(r.doc_id, r.lang_pred, r.score) for r in langid.identify(df.selectExpr("*", "1 as score"), model).collect()]
    by = {}
    for d, lang, s in got:
        by.setdefault(d, []).append((lang, s))
    assert len(got) == 66 and by[91] == by[92] == by[93] == [("und", 0.0)] and by[94][0][0] == "en"
    assert langid.train(df.limit(0)).languages == [] and langid.identify(df, langid.train(df.limit(0))).filter("lang_pred <> 'und'").count() == 0
    kept = langid.keep_identified(df, model)
    assert kept.columns == df.columns and kept.count() == 63


def test_windows_cover_every_byte():
    rng = np.random.default_rng(0)
    for n in (0, 1, 255, 256, 257, 1000, 5000):
        raw = rng.integers(1, 256, n).astype(np.uint8).tobytes()
        view, weight = langid.windows(raw)
        step = langid.WINDOW - max(langid.WIDTHS) + 1
        whole = bytearray(len(view) * step + langid.WINDOW)
        for k, w in enumerate(view):
            whole[k * step : k * step + langid.WINDOW] = w.tobytes()
        assert bytes(whole[:n]) == raw and (weight > 0).all() or n == 0


def test_convolution_by_hand():
    model = langid.ByteCNN(["a", "b"])
    x = np.frombuffer(b"hello world" + bytes(245), np.uint8)[None]
    got = model._features(x)[1][0]
    k = 0
    for w, f in zip(langid.WIDTHS, model.filters):
        padded = np.r_[x[0], np.zeros(w - 1, np.uint8)]
        for j in range(langid.FILTERS):
            best = max(float(model.table[padded[t : t + w]].ravel() @ f[:, j]) for t in range(256))
            assert abs(max(best + model.shift[k], 0) - got[k]) < 1e-4
            k += 1


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.01"
    got = QUERIES["op9_toxicity"](spark, sf).toPandas()
    assert len(got) == 1000 and got.score.between(0, 1).all() and ((got.score >= 0.5) == (got.predicted == 1)).all()
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in got.doc_id]).all()
    both = got.merge(spark.read.parquet(f"{sf}/labels.parquet").toPandas(), on="doc_id")
    held = both[both.held_out]
    assert (held.predicted == held.toxic).mean() > 0.9


def test_hashes_are_of_all_ngrams():
    def one(g):
        h = g[0]
        for c in g[1:]:
            h = (h * 16777619 + c) % 2**32
        return ((h * 2654435761 + len(g) * 40503) % 2**32) >> (32 - toxicity.BITS)

    raw = "çaf é".encode()
    padded = b" " + raw + b" "
    want = [one(padded[i : i + n]) for n in toxicity.SIZES for i in range(len(padded) - n + 1)]
    assert toxicity.hashed(raw).tolist() == want
    assert len(toxicity.hashed(b"")) == 0


def test_toxicity_odd_rows(spark):
    docs = spark.createDataFrame([(k, ("you idiot " if k % 4 == 0 else "nice day ") + "and so on " * (k % 7)) for k in range(200)] + [(500, None), (501, ""), (502, "and so on " * 100_000 + "you idiot"), (None, "you idiot "), (3, "x")], "doc_id long, text string")
    labels = spark.createDataFrame([(k, int(k % 4 == 0)) for k in range(200)] + [(None, 1), (5, None), (999, 1), (4, 1)], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    got = toxicity.score(docs.selectExpr("*", "2 as score"), model).collect()
    by = {r.doc_id: r.score for r in got}
    assert len(got) == 205 and by[502] > 0.5 and by[None] > 0.5 and by[500] == by[501] < 0.5 and by[1] < 0.5 < by[8]
    assert toxicity.score(docs, toxicity.train(docs, labels.limit(0))).filter("score > 0.01").count() == 0
    assert toxicity.score(docs.limit(0), model).count() == 0


def test_smallest_hashes_are_those_of_a_full_ranking(spark):
    from pyspark.sql import functions as F

    from laxfield.llm.common import smallest_hashes

    rows = [(k, "a") for k in range(3000)] + [(k, "b") for k in range(20)] + [(7, "a")] * 2000 + [(9, "c")] * 500
    df = spark.createDataFrame(rows, "_id long, _y string")
    ranked = df.distinct().withColumn("h", F.pmod(F.xxhash64("_id"), F.lit(1 << 40))).orderBy("h", "_id").collect()
    want = sorted((r._id, y) for y in "abc" for r in [x for x in ranked if x._y == y][:100])
    assert smallest_hashes(df, "_y", 100) == want and smallest_hashes(df.limit(0), "_y", 100) == []


def test_language_stage_follows_the_network(spark):
    """A text of four languages in turn goes, one language stays; with a network that knows nothing, all long texts go."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").dropna()
    model = langid.train(docs)
    by = {r.lang: r.text for r in docs.filter("n_chars between 2000 and 4000").orderBy("doc_id").collect()}
    pure = [(k, t) for k, t in enumerate(by.values())]
    parts = [t.encode()[a : a + 253].decode("utf-8", "replace") for a in range(0, 1012, 253) for t in by.values()]
    mixed = [(100, "".join(parts)), (101, "".join(parts[::-1]))]
    df = spark.createDataFrame(pure + mixed, "doc_id long, text string")
    kept = {r.doc_id for r in langid.keep_identified(df, model, least=0.9).collect()}
    assert kept == {k for k, _ in pure}
    blank = langid.ByteCNN(model.languages)
    blank.out[:] = 0
    assert langid.keep_identified(df, blank).count() == 0
