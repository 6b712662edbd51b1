import hashlib
import re
from collections import defaultdict

from laxfield.llm import exact_dedup as X

ROWS = [(5, "a  b"), (3, "a\tb"), (9, None), (7, ""), (1, "x" * 50), (2, "x" * 50), (4, "x" * 49 + "y"), (6, "ab" * 9), (8, "ab" * 9 + "c"), (8, "ab" * 9 + "c"), (None, "solo"), (None, "a b"), (12, " a b "), (13, " a b")]


def brute(rows):
    groups = defaultdict(list)
    for i, t in rows:
        groups[re.sub(r"[\x20\x09-\x0D]+", " ", t or "")].append(i)
    out = []
    for i, t in rows:
        t = re.sub(r"[\x20\x09-\x0D]+", " ", t or "")
        ids = [x for x in groups[t] if x is not None]
        out.append((i, min(ids) if ids else None, len(groups[t]), hashlib.sha256(t.encode()).hexdigest()))
    return out


def test_blocks_of_any_size_name_the_same_groups(docs_of):
    for chars in (2, 7, 16384):
        got = X.exact_duplicates(docs_of(ROWS), block_chars=chars).collect()
        assert sorted(((r.doc_id, r.keep_id, r.group_size, r.text_sha256) for r in got), key=str) == sorted(brute(ROWS), key=str)
        kept = [r for r in got if r.kept]
        assert len({r.text_sha256 for r in kept}) == len(kept) == len({r.text_sha256 for r in got})


def test_stage_keeps_one_row_of_each_text_and_all_columns(docs_of):
    df = docs_of(ROWS).withColumnRenamed("source", "kept")
    out = X.drop_exact_duplicates(df)
    assert out.columns == df.columns
    texts = [re.sub(r"[\x20\x09-\x0D]+", " ", r.text or "") for r in out.collect()]
    assert len(texts) == len(set(texts)) == len({re.sub(r"[\x20\x09-\x0D]+", " ", t or "") for _, t in ROWS})


def test_empty_table(docs_of):
    assert X.exact_duplicates(docs_of([])).count() == 0


def test_names_do_not_depend_on_partitions(docs_of):
    rows = [(k, "".join(chr(97 + (k * 7 + j * j) % 5) for j in range(k % 60))) for k in range(200)] * 2
    df = docs_of(rows)
    names = [sorted({(r._id, r._blocks, r._name) for r in X.block_names(df.repartition(n), block_chars=4).collect()}) for n in (1, 3, 7)]
    assert names[0] == names[1] == names[2] and len(names[0]) == 200


def test_very_long_texts_and_clashing_columns(docs_of):
    long = "word and so on " * 60_000
    rows = [(1, long), (2, long + "x"), (3, long.replace(" ", "\n")), (4, "short")]
    df = docs_of(rows).selectExpr("doc_id", "text", "1 as _id", "2 as _text", "3 as _sha")
    got = {r.doc_id: r.keep_id for r in X.exact_duplicates(df).collect()}
    assert got == {1: 1, 2: 2, 3: 1, 4: 4}
    out = X.drop_exact_duplicates(df)
    assert out.columns == df.columns and sorted(r.doc_id for r in out.collect()) == [1, 2, 4]
