"""SimHash near-dedup over BK-trees.

A fingerprint has bit b set if more than half of the hashes of the document's word
shingles have it. Fingerprints within a small Hamming radius are linked; a
component of the link graph is one group of near copies.

Search: the 64 bits are cut into blocks, one more than the radius. Two fingerprints within the
radius agree on at least one block, so each distinct fingerprint goes to one shard for each
block, named by the first bits of that block, as many as make shards of about a thousand fingerprints; every link lies
inside one shard. In each shard a BK-tree is grown (children keyed by the integer
distance to their parent) and searched by the shard's own fingerprints, following only edges
whose key differs from the node's distance by the radius or less. Trees stay in the task
that owns their shards: all trees together grow with the corpus, so they can't be broadcast.
A task reads its shards in order and holds a few at a time.

A shard hands on one edge from each member to the smallest of its local component, never
all pairs; components over shards come from alternating large-star and small-star
rounds. Copies collapse to one fingerprint before any of this, with map-side combine.

Defined results: null text counts as empty; a text without words has fingerprint zero and is
linked like any other; a text with fewer words than the shingle has one shingle, the
whole sequence. Repeated rows keep their rows. Null ids take part, as the largest id.
"""

from __future__ import annotations

import math
from itertools import islice

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from laxfield.llm import shingles as S
from laxfield.llm.common import cut, keep_or_drop, lean

SEED, SHINGLE, RADIUS = 42, 3, 2


def fingerprint(text: str | None, width: int = SHINGLE, seed: int = SEED) -> int:
    """SimHash of one text."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: only ASCII case and white space
    if not words:
        return 0
    if len(words) <= width:
        grams = [b" ".join(words)]
    else:
        grams = map(b" ".join, zip(*(words[k:] for k in range(width))))
    n, counts, grams = 0, np.zeros(64, np.int64), iter(grams)
    while chunk := [xxhash.xxh64_intdigest(g, seed) for g in islice(grams, 1 << 16)]:
        bits = np.unpackbits(np.array(chunk, np.uint64).astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        counts += bits.sum(0, dtype=np.int64)
        n += len(chunk)
    return int.from_bytes(np.packbits(counts * 2 > n).tobytes(), "big")


def _fingerprints(width: int, seed: int):
    def run(batches):
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            found = np.array([fingerprint(x.as_py(), width, seed) for x in texts], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([ids, pa.array(found)], names=["_id", "_fp"])

    return run


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """_id and _fp, the fingerprint as a signed 64-bit integer."""
    slim = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).cast("string").alias("_text"))
    return slim.mapInArrow(lean(_fingerprints(width, seed)), "_id long, _fp long")


class BKForest:
    """BK-trees of many shards at once, grown and searched level by level with array operations."""

    def __init__(self, shard: np.ndarray, fp: np.ndarray):
        n = len(fp)
        self.fp = fp
        self.root = np.full(n, -1, np.int64)  # of each member, the root of its shard's tree
        parents, edges, kids = [], [], []
        left = np.lexsort((fp, shard))
        cell = np.unique(shard[left], return_inverse=True)[1].astype(np.int64)
        above = np.full(n, -1, np.int64)  # the parent that a waiting member hangs under
        edge = np.zeros(n, np.int64)
        while len(left):
            first = np.r_[True, cell[1:] != cell[:-1]]
            head = left[first]
            group = np.cumsum(first) - 1
            old = above[head] >= 0
            parents.append(above[head][old])
            edges.append(edge[head][old])
            kids.append(head[old])
            if not old.all():
                self.root[left] = np.where(above[left] < 0, head[group], self.root[left])
            rest = ~first
            left, node = left[rest], head[group[rest]]
            far = np.bitwise_count(fp[left] ^ fp[node]).astype(np.int64)
            above[left], edge[left] = node, far
            order = np.lexsort((left, far, node))
            left = left[order]
            cell = node[order] * 65 + far[order]
        self.kid_key = np.concatenate(parents) * 65 + np.concatenate(edges) if parents else np.zeros(0, np.int64)
        self.kid = np.concatenate(kids) if kids else np.zeros(0, np.int64)
        order = np.argsort(self.kid_key, kind="stable")
        self.kid_key, self.kid = self.kid_key[order], self.kid[order]

    def links(self, radius: int, at_once: int = 1 << 16):
        """Yields arrays (query, member) of other members within the radius, each link from both ends."""
        for start in range(0, len(self.fp), at_once):
            query = np.arange(start, min(len(self.fp), start + at_once))
            stack = [(query, self.root[query])]
            while stack:
                query, node = stack.pop()
                if len(query) > 4 * at_once:  # bounded frontier
                    half = len(query) // 2
                    stack += [(query[:half], node[:half]), (query[half:], node[half:])]
                    continue
                far = np.bitwise_count(self.fp[query] ^ self.fp[node]).astype(np.int64)
                hit = (far <= radius) & (query != node)
                if hit.any():
                    yield query[hit], node[hit]
                asked, came = [], []
                for step in range(-radius, radius + 1):
                    key = node * 65 + far + step
                    ok = (far + step >= 0) & (far + step <= 64)
                    at = np.searchsorted(self.kid_key, key)
                    at = np.minimum(at, max(0, len(self.kid) - 1))
                    ok &= (self.kid_key[at] == key) if len(self.kid) else False
                    asked.append(query[ok])
                    came.append(self.kid[at[ok]])
                query, node = np.concatenate(asked), np.concatenate(came)
                if len(query):
                    stack.append((query, node))


def _find(up: np.ndarray) -> np.ndarray:
    while True:
        nxt = up[up]
        if (nxt == up).all():
            return up
        up = nxt


def _local_components(n: int, links) -> np.ndarray:
    up = np.arange(n)
    for a, b in links:
        while len(a):
            ra, rb = up[a], up[b]
            lo, hi = np.minimum(ra, rb), np.maximum(ra, rb)
            open_ = lo != hi
            if not open_.any():
                break
            a, b, lo, hi = a[open_], b[open_], lo[open_], hi[open_]
            np.minimum.at(up, hi, lo)
            up = _find(up)
    return up


def _shard_edges(radius: int, at_once: int = 1 << 16):
    def edges(fp: np.ndarray, shard: np.ndarray):
        if not len(fp):
            return
        same = shard[1:] == shard[:-1]
        many = np.r_[False, same] | np.r_[same, False]  # a shard of one has no links
        fp, shard = fp[many].view(np.uint64), shard[many]
        if not len(fp):
            return
        order = np.lexsort((fp, shard))
        fp, shard = fp[order], shard[order]
        up = _local_components(len(fp), BKForest(shard, fp).links(radius))
        own = up != np.arange(len(fp))
        if own.any():
            signed = fp.view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(signed[own]), pa.array(signed[up[own]])], names=["_a", "_b"])

    def run(batches):
        fp, shard = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for batch in batches:  # sorted by shard
            fp, shard = np.r_[fp, batch.column(0).to_numpy()], np.r_[shard, batch.column(1).to_numpy()]
            whole = np.searchsorted(shard, shard[-1]) if len(shard) >= at_once else 0  # the last shard may go on
            if whole:
                yield from edges(fp[:whole], shard[:whole])
                fp, shard = fp[whole:], shard[whole:]
        yield from edges(fp, shard)

    return run


def fingerprint_links(distinct: DataFrame, radius: int = RADIUS, family: Column | None = None, in_shard: int = 1000) -> DataFrame:
    """Edges (_a, _b) between distinct fingerprints that keep the components of all links within ``radius``.

    Only fingerprints of the same ``family`` meet. ``in_shard`` is the mean size of a shard, unless the blocks have too few bits for it; it doesn't change the links.
    """
    family = F.lit(0) if family is None else family
    blocks = radius + 1
    ends = [64 * k // blocks for k in range(blocks + 1)]
    bits = min(64 // blocks, max(0, math.ceil(math.log2(max(1, distinct.count()) / in_shard))))
    shards = []  # one integer a shard: the bits below, family and block above
    for n, a in enumerate(ends[:-1]):
        of = F.shiftrightunsigned("_fp", a).bitwiseAND(F.lit((1 << bits) - 1))
        shards.append(F.shiftleft((family * 1000 + F.lit(n)).cast("long"), 44).bitwiseOR(of))
    rows = distinct.select("_fp", F.explode(F.array(*shards)).alias("_shard"))
    return rows.repartition("_shard").sortWithinPartitions("_shard").mapInArrow(lean(_shard_edges(radius)), "_a long, _b long")


def components(edges: DataFrame, most: int = 60) -> DataFrame:
    """_node and _root (the smallest node) of each component; alternating star rounds on (_a, _b)."""
    edges = cut(edges.select(F.greatest("_a", "_b").alias("_a"), F.least("_a", "_b").alias("_b")).filter("_a <> _b").distinct())
    for _ in range(most):
        both = edges.select("_a", "_b").union(edges.select(F.col("_b").alias("_a"), F.col("_a").alias("_b")))
        low = both.groupBy("_a").agg(F.min("_b").alias("_m")).select("_a", F.least("_a", "_m").alias("_m"))
        large = both.filter("_b > _a").join(low, "_a").select(F.col("_b").alias("_a"), F.col("_m").alias("_b"))
        large = large.distinct()
        least = large.groupBy("_a").agg(F.min("_b").alias("_m"))
        small = large.join(least, "_a").select(F.when(F.col("_b") == F.col("_m"), F.col("_a")).otherwise(F.col("_b")).alias("_a"), F.col("_m").alias("_b"))
        new = cut(small.filter("_a <> _b").distinct())
        same = new.count() == edges.count() and not new.exceptAll(edges).limit(1).count()
        edges = new
        if same:
            break
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("_a").alias("_node"), F.col("_b").alias("_root"))


def near_duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = SHINGLE, seed: int = SEED, radius: int = RADIUS) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (smallest doc_id in reach) for every row."""
    rows = cut(fingerprints(docs, id_col, text_col, width, seed))
    return groups_of(rows, radius).select(
        "doc_id",
        F.lower(F.lpad(F.hex("_fp"), 16, "0")).alias("fingerprint"),
        "component_id",
    )


def _word_fingerprints(families: int, seed: int):
    """SimHashes over the distinct words of a text, one for each family of hash functions."""

    def some(lists: pa.ListArray) -> np.ndarray:
        out = np.zeros((len(lists), families), np.uint64)
        size = np.nan_to_num(lists.value_lengths().to_numpy(zero_copy_only=False)).astype(np.int64)
        coded = lists.flatten().dictionary_encode()  # each word of a batch is hashed once
        if not len(coded):
            return out
        hashed = np.array([xxhash.xxh64_intdigest(w.encode("utf-8", "surrogatepass"), seed) for w in coded.dictionary.to_pylist()], np.uint64)
        held = np.unique(np.repeat(np.arange(len(size)), size) * len(hashed) + coded.indices.to_numpy())
        of, word = np.divmod(held, len(hashed))
        base, (doc, first, n) = hashed[word], np.unique(of, return_index=True, return_counts=True)
        for k in range(families):
            h = base + np.uint64(0x9E3779B97F4A7C15 * k % 2**64)  # splitmix finish
            h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            bits = np.unpackbits((h ^ (h >> np.uint64(31))).astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
            out[doc, k] = np.packbits(np.add.reduceat(bits, first, axis=0, dtype=np.int64) * 2 > n[:, None], axis=1).view(">u8")[:, 0]
        return out

    def run(batches):
        for batch in batches:
            for start in range(0, batch.num_rows, 200):
                part = batch.slice(start, 200)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(list(some(part.column(1)).view(np.int64)), pa.list_(pa.int64()))], names=["_id", "_fps"])

    return run


def groups_of(rows: DataFrame, radius: int) -> DataFrame:
    """doc_id and component_id from (_id, _fp): the smallest id among linked fingerprints."""
    distinct = cut(rows.groupBy("_fp").agg(F.min("_id").alias("_least")))
    roots = components(fingerprint_links(distinct.select("_fp"), radius))
    linked = distinct.join(roots, distinct["_fp"] == roots["_node"], "left").select("_fp", "_least", F.coalesce("_root", "_fp").alias("_root"))
    group = linked.groupBy("_root").agg(F.min("_least").alias("_component"))
    of = linked.join(group, "_root").select(F.col("_fp").alias("_f"), "_component")
    return rows.join(of, F.col("_fp") == F.col("_f")).select(F.col("_id").alias("doc_id"), "_fp", F.col("_component").alias("component_id"))


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", families: int = 4, radius: int = 4, least: float = 0.8) -> DataFrame:
    """``docs`` without the near copies of a document with a smaller id; columns unchanged.

    At a similarity of 0.8 on five-word shingles the SimHash of those shingles differs in some ten
    bits, too many for a search by radius. So groups are found by the SimHash of distinct words
    (several families of hash functions), which settles most copies. A document goes if, and only if, its
    five-word shingles have a Jaccard similarity of ``least`` with a smaller document's, kept or not:
    the last search is an exact one over all documents, whatever their fingerprints.
    Rows with a null id stay. Rows that repeat an id are judged each on its own text, ordered by its hash.
    """
    from laxfield.llm.near_verify import verified_drops

    text = F.col(text_col).cast("string")
    marked = docs.withColumn("_row", F.col(id_col).cast("long")).withColumn("_copy", F.xxhash64(text))
    slim = marked.filter("_row IS NOT NULL").select("_row", "_copy", text.alias("_text"))
    keys, names = ["_row"], None
    if not slim.select("_row", "_copy").distinct().groupBy("_row").count().filter("count > 1").isEmpty():
        keys = ["_row", "_copy"]  # ids repeat: number the rows in order of id and text
        names = cut(slim.select(keys).distinct().orderBy(keys).withColumn("_id", F.nullif(F.monotonically_increasing_id(), F.lit(-1))))  # nullable: checkpoints of later unions fail over a column that isn't
        slim = slim.join(names, keys)
    else:
        slim = slim.withColumn("_id", F.col("_row"))
    slim = slim.select("_id", "_text")
    words = S.with_words(slim, "_text").select("_id", "_words")  # the words that the verification sees
    fps = cut(words.mapInArrow(lean(_word_fingerprints(families, SEED)), "_id long, _fps array<long>"))
    each = fps.select("_id", F.posexplode("_fps").alias("_family", "_fp"))
    distinct = cut(each.groupBy("_family", "_fp").agg(F.count(F.lit(1)).alias("_n")))
    edges = cut(fingerprint_links(distinct, radius, F.col("_family"), 100).distinct())
    heads = edges.select(F.col("_b").alias("_fp"), F.col("_b").alias("_group"))
    alike = distinct.filter("_n > 1").select("_fp", F.col("_fp").alias("_group"))
    member = cut(edges.toDF("_fp", "_group").unionByName(heads).unionByName(alike).distinct())
    near = cut(each.select("_id", "_fp").join(member, "_fp").select("_id", "_group").distinct())
    gone = verified_drops(slim, near, "_id", "_text", least).distinct()
    gone = cut(gone.join(names, "_id").select(keys) if names is not None else gone.withColumnRenamed("_id", "_row"))
    return keep_or_drop(marked, gone, keys, "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
