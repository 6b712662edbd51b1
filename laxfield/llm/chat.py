"""Chat formatting of reply trees.

Nodes point to their parent. Iterative self-joins double the reach of each pointer, so the
root, depth and summed score of all nodes are known after about log2(depth) rounds, whatever the
number of branches. The leaves of a tree are its branches; they are ranked by the mean
score of their path, and only the paths of chosen branches are then enumerated, with the same doubled
pointers. Each chosen path becomes one conversation.

Built-in functions only. No step needs all nodes of a tree in one task: nodes are joined by their own
number, and a long path is first joined to runs of 256 turns. The finished text of
a conversation is one value, so it must fit in a row.

Template: ``<turn ROLE>TEXT</turn>`` and a line feed for each turn. Inside roles and
texts ``& < >`` become ``&amp; &lt; &gt;``, so no text can form a mark, and reading undoes it
exactly. The loss mask covers the text of assistant turns.

Defined results: null role or text counts as empty; null scores as 0; a parent that is missing makes
its child a root; nodes on a cycle have no root and are in no path; ties between branches go to
the smaller leaf; an empty table gives no conversation.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from laxfield.llm.common import cut

#: Fixed values of the template.
OPEN, CLOSE, END = "<turn ", ">", "</turn>\n"
ESCAPES = (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"))
RUN = 256


def escape(text: Column) -> Column:
    return reduce(lambda c, e: F.replace(c, F.lit(e[0]), F.lit(e[1])), ESCAPES, text)


def unescape(text: Column) -> Column:
    return reduce(lambda c, e: F.replace(c, F.lit(e[1]), F.lit(e[0])), reversed(ESCAPES), text)


def format_turn(role: Column, text: Column) -> Column:
    return F.concat(F.lit(OPEN), escape(F.coalesce(role, F.lit(""))), F.lit(CLOSE), escape(F.coalesce(text, F.lit(""))), F.lit(END))


def read_turns(formatted: Column) -> Column:
    """array<struct<role, text, loss>> back from a formatted conversation."""

    def one(piece: Column) -> Column:
        at = F.instr(piece, CLOSE)
        role = unescape(F.substring(piece, F.lit(len(OPEN) + 1), at - F.lit(len(OPEN) + 1)))
        text = unescape(F.substring(piece, at + F.lit(1), F.length(piece)))
        return F.struct(role.alias("role"), text.alias("text"), (role == "assistant").alias("loss"))

    return F.transform(F.filter(F.split(formatted, END), lambda p: p != ""), one)


def loss_spans(formatted: Column) -> Column:
    """array<struct<start, length>>: code points of the formatted text that are under the loss mask."""
    sizes = F.transform(
        F.filter(F.split(formatted, END), lambda p: p != ""),
        lambda p: F.struct(F.instr(p, CLOSE).alias("head"), F.length(p).alias("all"), p.startswith(OPEN + "assistant" + CLOSE).alias("loss")),
    )
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans"))

    def step(done: Column, s: Column) -> Column:
        span = F.struct((done["at"] + s["head"]).alias("start"), (s["all"] - s["head"]).alias("length"))
        return F.struct((done["at"] + s["all"] + F.lit(len(END))).alias("at"), F.when(s["loss"], F.concat(done["spans"], F.array(span))).otherwise(done["spans"]).alias("spans"))

    return F.aggregate(sizes, start, step, lambda done: done["spans"])


def numbered(rows: DataFrame, order: list[str], to: str = "_node") -> DataFrame:
    """Rows with their place in the sorted table: ranges are sorted apart and shifted by the sizes of those before."""
    part = cut(rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()))
    sizes = sorted((r[0], r[1]) for r in part.groupBy(F.shiftright("_at", 33).alias("_p")).count().collect())
    offsets, total = [], 0
    for p, n in sizes:
        offsets.append((p, total))
        total += n
    shift = rows.sparkSession.createDataFrame(offsets, "_p long, _before long")
    low = F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    return part.join(F.broadcast(shift), F.shiftright("_at", 33) == F.col("_p")).withColumn(to, F.col("_before") + low).drop("_at", "_p", "_before")


def linear_tree(turns: DataFrame, conv: str = "conv_id", turn: str = "turn") -> DataFrame:
    """_tree, _node, _parent, role, text of conversations whose turns follow each other."""
    slim = turns.select(F.col(conv).alias("_tree"), F.col(turn).alias("_turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    rows = cut(numbered(slim, ["_tree", "_turn", "role", "text"]))
    before = rows.select(F.col("_tree").alias("_t"), (F.col("_node") + 1).alias("_n"))
    linked = rows.join(before, (F.col("_node") == F.col("_n")) & F.col("_tree").eqNullSafe(F.col("_t")), "left")
    return linked.select("_tree", "_node", F.when(F.col("_n").isNotNull(), F.col("_node") - 1).alias("_parent"), "role", "text")


def best_paths(nodes: DataFrame, top: int | None = 1, score: str | None = None) -> DataFrame:
    """_tree, _leaf, _rank, _score, _node, _at (place in the path) of the ``top`` branches of each tree (None: all)."""
    worth = F.coalesce(F.col(score), F.lit(0.0)).cast("double") if score else F.lit(0.0)
    base = nodes.select("_tree", "_node", "_parent", worth.alias("_s"))
    known = base.select(F.col("_node").alias("_k"))
    base = cut(base.join(known, F.col("_parent") == F.col("_k"), "left").select("_tree", "_node", F.col("_k").alias("_parent"), "_s"))
    n = base.count()
    roots = base.filter("_parent is null").select("_node", F.col("_node").alias("_up"), F.lit(0.0).alias("_sum"), F.lit(0).cast("long").alias("_depth"), F.lit(True).alias("_there"))
    above = base.select(F.col("_node").alias("_k"), F.col("_parent").isNull().alias("_there"))
    near = base.join(above, F.col("_parent") == F.col("_k")).select("_node", F.col("_parent").alias("_up"), F.col("_s").alias("_sum"), F.lit(1).cast("long").alias("_depth"), "_there")
    jumps, far = [cut(near)], 1
    done, open_ = cut(roots.unionByName(jumps[0].filter("_there"))), jumps[0].filter("not _there")
    while far <= n and open_.limit(1).count():  # only nodes that haven't reached their root go on
        ahead = done.unionByName(open_).select(F.col("_node").alias("_a"), F.col("_up").alias("_b"), F.col("_sum").alias("_c"), F.col("_depth").alias("_d"), F.col("_there").alias("_e"))
        jumps.append(cut(open_.join(ahead, F.col("_up") == F.col("_a")).select("_node", F.col("_b").alias("_up"), (F.col("_sum") + F.col("_c")).alias("_sum"), (F.col("_depth") + F.col("_d")).alias("_depth"), F.col("_e").alias("_there"))))
        done, open_ = done.unionByName(jumps[-1].filter("_there")), jumps[-1].filter("not _there")
        far *= 2
    worths = base.filter("_parent is null").select(F.col("_node").alias("_r"), F.col("_s").alias("_rs"))
    placed = done.join(worths, F.col("_up") == F.col("_r")).select(F.col("_node").alias("_p"), "_depth", ((F.col("_sum") + F.col("_rs")) / (F.col("_depth") + 1)).alias("_score"))
    parents = base.select(F.col("_parent").alias("_k")).filter("_k is not null").distinct()
    leaves = base.join(parents, F.col("_node") == F.col("_k"), "left_anti").select("_tree", "_node").join(placed, F.col("_node") == F.col("_p")).drop("_p")
    ranked = leaves.withColumn("_rank", F.row_number().over(Window.partitionBy("_tree").orderBy(F.desc("_score"), "_node")))
    if top is not None:
        ranked = ranked.filter(F.col("_rank") <= top)
    chosen = cut(ranked.select("_tree", F.col("_node").alias("_leaf"), "_rank", "_score", "_depth"))
    path = chosen.select("_leaf", F.col("_leaf").alias("_node"), F.col("_depth").alias("_at"))
    for k in range(len(jumps) - 1, -1, -1):  # an ancestor's distance in binary, the largest step first
        step = 1 << k
        hop = jumps[k].filter(F.col("_depth") == step).select(F.col("_node").alias("_a"), F.col("_up").alias("_b"))
        more = path.join(hop, F.col("_node") == F.col("_a")).select("_leaf", F.col("_b").alias("_node"), (F.col("_at") - step).alias("_at"))
        path = cut(path.unionByName(more))
    heads = chosen.select("_tree", F.col("_leaf").alias("_l"), "_rank", "_score")
    return path.join(heads, F.col("_leaf") == F.col("_l")).drop("_l")


def conversations(nodes: DataFrame, top: int | None = 1, score: str | None = None) -> DataFrame:
    """_tree, _leaf, _rank, _score, n_turns, formatted: one row a chosen branch."""
    path = best_paths(nodes, top, score)
    texts = nodes.select(F.col("_node").alias("_k"), format_turn(F.col("role"), F.col("text")).alias("_turn"))
    turns = path.join(texts, F.col("_node") == F.col("_k"))

    def joined(parts: str, by: str) -> Column:
        return F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(F.col(by).alias("a"), F.col(parts).alias("b")))), lambda x: x["b"]), "")

    keys = ["_tree", "_leaf", "_rank", "_score"]
    runs = turns.groupBy(*keys, F.expr(f"_at div {RUN}").alias("_run")).agg(joined("_turn", "_at").alias("_part"), F.count(F.lit(1)).alias("_n"))
    return runs.groupBy(*keys).agg(F.sum("_n").alias("n_turns"), joined("_part", "_run").alias("formatted"))


def digests(formatted: DataFrame) -> DataFrame:
    """What op8 reports, read back from the formatted text."""
    turns = formatted.select(F.col("_tree").alias("conv_id"), "formatted", read_turns(F.col("formatted")).alias("_t"))
    said = F.array_join(F.transform("_t", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    loss = F.array_join(F.transform(F.filter("_t", lambda x: x["loss"]), lambda x: x["text"]), "")
    return turns.select(
        "conv_id",
        F.size("_t").cast("long").alias("n_turns"),
        F.sha2(F.encode(said, "UTF-8"), 256).alias("turns_sha256"),
        F.length(loss).cast("long").alias("loss_chars"),
        F.sha2(F.encode(loss, "UTF-8"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
