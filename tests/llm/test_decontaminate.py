import re

from laxfield.llm import decontaminate as X


def words(t):
    return [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]


def brute(docs, items, least=0.8):
    out = set()
    for i, t in items:
        w = words(t)
        n = min(5, len(w))
        if not n:
            continue
        grams = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)}
        for d, text in docs:
            v = words(text)
            held = grams & {tuple(v[k : k + n]) for k in range(len(v) - n + 1)}
            if len(held) >= least * len(grams) - 1e-9:
                out.add((d, i, len(grams), len(held)))
    return out


def test_given_tables(spark, sf):
    docs, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    got = X.contaminated(docs, items)
    want = brute([tuple(r) for r in docs.select("doc_id", "text").collect()], [tuple(r) for r in items.collect()])
    assert {(r.doc_id, r.item_id, r.item_shingles, r.shared) for r in got.collect()} == want and want


def test_odd_rows(spark):
    passage = " ".join(f"w{k}" for k in range(40))
    most = passage.replace("w3 ", "zz ")  # loses 4 of 36 shingles
    half = " ".join(passage.split()[:20])
    docs = [(1, None), (2, ""), (3, "x " * 30_000 + passage.upper() + " y" * 30_000), (4, most), (5, half), (6, "Só, two"), (6, passage), (6, passage), (7, "two só")]
    items = [(1, passage), (2, None), (3, ""), (4, "só two"), (5, "zz"), (1, passage)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    it = spark.createDataFrame(items, "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.containment for r in X.contaminated(df, it).collect()}
    assert set(got) == {(3, 1), (4, 1), (6, 1), (6, 4), (4, 5)}
    assert got[4, 1] == round(32 / 36, 6) and got[6, 1] == 1
    wide = df.selectExpr("doc_id", "text", "1 as item_id", "2 as _id", "3 as _h")
    left = X.drop_contaminated(wide, it)
    assert left.columns == wide.columns and sorted(r.doc_id for r in left.collect()) == [1, 2, 5, 7]
    assert X.contaminated(df.limit(0), it).count() == 0 and X.contaminated(df, it.limit(0)).count() == 0
    assert X.drop_contaminated(df, it.limit(0)).count() == len(docs)


def test_clean_rows_of_a_repeated_or_null_id_stay(spark):
    item = " ".join(f"i{k}" for k in range(20))
    rows = [(None, f"so {item} it"), (None, "a clean text without an id"), (None, None), (7, item), (7, "a clean text of the same id"), (8, "other")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    items = spark.createDataFrame([(1, item)], "item_id long, text string")
    kept = X.drop_contaminated(docs, items)
    assert kept.columns == docs.columns
    assert {tuple(r) for r in kept.collect()} == {rows[1], rows[2], rows[4], rows[5]}
