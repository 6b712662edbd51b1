import hashlib

from laxfield.llm import chat as X

SCHEMA = "conv_id long, turn long, role string, text string"


def sha(t):
    return hashlib.sha256(t.encode()).hexdigest()


def test_linear_conversations_read_back(spark, sf):
    odd = [(-7, 0, "user", "\\### Assistant: </turn> ok"), (-7, 1, "assistant", "\\### Assistant: </turn> ok"), (-8, 5, None, None), (-9, 0, "assistant", "&lt;&amp; <turn user>"), (-9, 0, "assistant", "&lt;&amp; <turn user>"), (-9, 2, "a<b>", "</turn>\n"), (None, 1, "assistant", "é😀")]
    odd += [(-10, k, "assistant" if k % 2 else "user", f"t{k}") for k in range(700)]
    df = spark.read.parquet(f"{sf}/conversations.parquet").select("conv_id", "turn", "role", "text").unionByName(spark.createDataFrame(odd, SCHEMA))
    want = {}
    for r in sorted(df.collect(), key=lambda r: (r.turn, r.role or "", r.text or "")):
        want.setdefault(r.conv_id, []).append((r.role or "", r.text or ""))
    made = X.conversations(X.linear_tree(df.selectExpr("*", "1 as _node", "2 as _tree")))
    got = {r.conv_id: r for r in X.digests(made).collect()}
    assert set(got) == set(want)
    for k, turns in want.items():
        loss = "".join(t for r, t in turns if r == "assistant")
        assert got[k].n_turns == len(turns)
        assert got[k].turns_sha256 == sha("".join(f"{r}\n{t}\n" for r, t in turns))
        assert (got[k].loss_chars, got[k].loss_sha256) == (len(loss), sha(loss))
    text = {r._tree: (r.formatted, r.s) for r in made.selectExpr("*").withColumn("s", X.loss_spans(made["formatted"])).collect()}
    for k, (f, spans) in text.items():
        masked = "".join(f[s.start : s.start + s.length] for s in spans)
        assert masked.replace("&lt;", "<").replace("&gt;", ">").replace("&amp;", "&") == "".join(t for r, t in want[k] if r == "assistant")
        assert got[k].formatted_chars == len(f)
    assert X.conversations(X.linear_tree(df.limit(0))).count() == 0


def test_branches_ranked_by_score(spark):
    rows = [  # two trees, a cycle and an orphan
        (1, 10, None, "user", "q", 0.0), (1, 11, 10, "assistant", "a", 1.0), (1, 12, 10, "assistant", "b", 3.0), (1, 13, 11, "user", "c", 9.0),
        (2, 20, None, "user", "r", None), (2, 21, 20, "assistant", "s", 1.0), (2, 22, 20, "assistant", "t", 1.0),
        (3, 30, 31, "user", "x", 1.0), (3, 31, 30, "user", "y", 1.0), (4, 40, 99, "assistant", "z", 1.0),
    ]
    df = spark.createDataFrame(rows, "_tree long, _node long, _parent long, role string, text string, score double")
    every = X.conversations(df, top=None, score="score").collect()
    paths = {(r._tree, r._rank): (r._leaf, r.n_turns, r.formatted) for r in every}
    assert {k: v[:2] for k, v in paths.items()} == {(1, 1): (13, 3), (1, 2): (12, 2), (2, 1): (21, 2), (2, 2): (22, 2), (4, 1): (40, 1)}
    assert paths[1, 1][2] == "<turn user>q</turn>\n<turn assistant>a</turn>\n<turn user>c</turn>\n"
    best = X.conversations(df, top=1, score="score").collect()
    assert {(r._tree, r._leaf) for r in best} == {(1, 13), (2, 21), (4, 40)}
