"""All pairs of texts of two sides that have enough runs of words in common, without a row for each run.

Two texts at a Jaccard similarity of ``least`` share one of the first runs of each, in any order that is the same for all: all but as
many as they must have in common, and one more. Here runs that the other side lacks come first. They can't be shared, so they are never
sent: a text sends what is left of its first runs, which is nothing unless the other side holds ``least`` of it.

Which side holds a run is read from a map of bits, one for each cell that runs are hashed into; runs that share a cell only send more
rows. After it the order goes by how often a cell is met, rare first. Pairs that meet are compared by the words themselves.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Cells of the map of bits at most (8 MB a side), cells that runs are counted in, parts a map is put together in, and texts looked at together.
CELLS, COUNTED, PARTS, AT_ONCE = 1 << 26, 1 << 18, 64, 500
#: Ids up to which they are broadcast.
SMALL = 2_000_000


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)  # splitmix finish
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _runs(coded: np.ndarray, size: np.ndarray, width: int, put: Callable) -> tuple[np.ndarray, np.ndarray]:
    """(text, run) of the distinct runs of ``width`` words in order; ``size``: words of each text; ``put`` makes one number of a run so far and a word."""
    of = np.repeat(np.arange(len(size)), size)
    n = max(len(coded) - width + 1, 0)
    run = coded[:n]
    for k in range(1, width):
        run = put(run, coded[k : k + n])
    whole = of[:n] == of[width - 1 : width - 1 + n]
    of, run = of[:n][whole], run[whole]
    order = np.lexsort((run, of))
    of, run = of[order], run[order]
    new = np.ones(len(run), bool)
    new[1:] = (of[1:] != of[:-1]) | (run[1:] != run[:-1])
    return of[new], run[new]


def _lengths(words: pa.ListArray) -> np.ndarray:
    return np.nan_to_num(words.value_lengths().to_numpy(zero_copy_only=False)).astype(np.int64)


def _hashed(words: pa.ListArray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, key): a 64-bit hash of each distinct run."""
    coded = words.flatten().dictionary_encode()
    word = np.array([xxhash.xxh64_intdigest(w.encode("utf-8", "surrogatepass")) for w in coded.dictionary.to_pylist()], np.uint64)
    return _runs(word[coded.indices.to_numpy()], _lengths(words), width, lambda a, b: _mixed(a * np.uint64(0x9E3779B97F4A7C15) + b))


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start in range(0, batch.num_rows, AT_ONCE):
            yield batch.slice(start, AT_ONCE)


def _mark(cells: int, width: int) -> Callable:
    """(part, bits, counts) of a task's texts; bits: two maps, of the left and of the right side."""

    def run(batches):
        bits, counts = np.zeros((2, cells // 8), np.uint8), np.zeros(COUNTED, np.int64)
        for part in _slices(batches):
            of, key = _hashed(part.column(2), width)
            side = part.column(1).cast(pa.int8()).to_numpy()[of]
            counts += np.bincount((key & np.uint64(COUNTED - 1)).astype(np.int64), minlength=COUNTED)
            cell = (key & np.uint64(cells - 1)).astype(np.int64)
            for s in (0, 1):
                for b in range(8):
                    bits[s, cell[(side == s) & (cell & 7 == b)] >> 3] |= np.uint8(1 << b)
        held, seen = bits.reshape(2, PARTS, -1), counts.reshape(PARTS, -1)
        for p in range(PARTS):
            if seen[p].any() or held[:, p].any():
                rows = [pa.compress(x.tobytes(), "lz4", asbytes=True) for x in (np.ascontiguousarray(held[:, p]), seen[p])]
                yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), *[pa.array([x], pa.binary()) for x in rows]], names=["part", "bits", "counts"])

    return run


def _put_together(cells: int) -> Callable:
    def run(batches):
        found: dict[int, list] = {}
        for batch in batches:
            for p, bits, counts in zip(*(c.to_pylist() for c in batch.columns)):
                b = np.frombuffer(pa.decompress(bits, 2 * cells // 8 // PARTS, "lz4"), np.uint8)
                c = np.frombuffer(pa.decompress(counts, 8 * COUNTED // PARTS, "lz4"), np.int64)
                own = found.setdefault(p, [np.zeros_like(b), np.zeros_like(c)])
                own[0] |= b
                own[1] += c
        for p, (b, c) in found.items():
            yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), pa.array([b.tobytes()], pa.binary()), pa.array([c.tobytes()], pa.binary())], names=["part", "bits", "counts"])

    return run


def _first_runs(shared, cells: int, width: int, least: float) -> Callable:
    """(id, side, key, size, place) of those of each text's first runs that the other side may hold."""

    def run(batches):
        bits, counts = shared.value
        for part in _slices(batches):
            of, key = _hashed(part.column(2), width)
            side = part.column(1).cast(pa.int8()).to_numpy()[of]
            cell = (key & np.uint64(cells - 1)).astype(np.int64)
            met = (bits[1 - side, cell >> 3] >> (cell & 7).astype(np.uint8)) & 1
            order = np.lexsort((key, counts[(key & np.uint64(COUNTED - 1)).astype(np.int64)], met, of))
            of, key, met, side = of[order], key[order], met[order], side[order]
            size = np.bincount(of, minlength=part.num_rows)
            place = np.arange(len(of)) - np.repeat(np.cumsum(size) - size, size)
            size = size[of]
            use = (met == 1) & (place < size - np.ceil(least * size - 1e-9).astype(np.int64) + 1)
            yield pa.RecordBatch.from_arrays(
                [part.column(0).take(pa.array(of[use])), pa.array(side[use]), pa.array(key[use].view(np.int64)), pa.array(size[use].astype(np.int32)), pa.array(place[use].astype(np.int32))],
                names=["id", "side", "key", "size", "place"],
            )

    return run


def in_blocks(pairs: DataFrame, left: DataFrame, right: DataFrame, path: Callable[[str], str]) -> DataFrame:
    """(block, side, id, partners, x) of pairs (l, r) and what is known of either side, (id, x): all rows of a block are to be looked at together.

    Left ones whose smallest partner is the same come together, with all their partners. So a group of copies travels once, not once for
    each pair of it; beyond ``AT_ONCE`` of a side it's dealt over several blocks. A left one and a right one are together in one block at most.
    The ids of each block are written to a file that ``path`` names, so that what follows has a small plan.
    """
    lead = pairs.groupBy("l").agg(F.min("r").alias("lead"))
    met = pairs.join(lead, "l")
    size = met.groupBy("lead").agg(F.count_distinct("l").alias("nl"), F.count_distinct("r").alias("nr"))
    part = lambda c, n: F.pmod(F.xxhash64(c), F.ceil(F.col(n) / AT_ONCE))
    met = met.join(size, "lead").select(F.struct("lead", part("l", "nl").alias("l"), part("r", "nr").alias("r")).alias("block"), "l", "r")
    of_l = met.groupBy("block", F.lit(0).alias("side"), F.col("l").alias("id")).agg(F.collect_list("r").alias("partners"))
    of_r = met.select("block", F.lit(1).alias("side"), F.col("r").alias("id")).distinct().withColumn("partners", F.slice(F.array("id"), 1, 0))
    of_l.unionByName(of_r).write.parquet(file := path("blocks"))
    dealt = pairs.sparkSession.read.parquet(file)
    rows = [dealt.filter(F.col("side") == s).join(x, "id").select("block", "side", "id", "partners", "x") for s, x in ((0, left), (1, right))]
    return rows[0].unionByName(rows[1])


def _sides(rows: pa.Table) -> list[pa.Table]:
    rows = rows.combine_chunks()
    return [rows.filter(pc.equal(rows["side"], s)).combine_chunks() for s in (0, 1)]


def _column(rows: pa.Table, name: str) -> pa.Array:
    c = rows[name].combine_chunks()
    return pa.concat_arrays(c.chunks) if isinstance(c, pa.ChunkedArray) else c


def _compared(width: int, least: float) -> Callable:
    """(l, r) of a block whose words (x) are similar enough; runs are compared as numbers of their words, not as hashes."""

    def run(rows: pa.Table) -> pa.Table:
        sides = _sides(rows)
        words = [_column(t, "x") for t in sides]
        coded, n_left = pa.concat_arrays([w.flatten() for w in words]).dictionary_encode(), len(words[0])
        n = max(len(coded.dictionary), 1)
        put = (lambda a, b: a * n + b) if n**width < 1 << 63 else (lambda a, b: np.unique(a * n + b, return_inverse=True)[1])
        of, key = _runs(coded.indices.to_numpy().astype(np.int64), np.concatenate([_lengths(w) for w in words]), width, put)
        key = np.unique(key, return_inverse=True)[1]
        size = np.bincount(of, minlength=n_left + len(words[1]))
        right, start = of >= n_left, np.searchsorted(of, np.arange(n_left + 1))
        of_r, key_r, size_r = of[right] - n_left, key[right], size[n_left:]
        pairs, held = [], np.zeros(len(key) + 1)
        for i in range(n_left):
            own = key[start[i] : start[i + 1]]
            held[own] = 1
            common = np.bincount(of_r, held[key_r], len(size_r))
            held[own] = 0
            good = np.flatnonzero((common > 0) & (common >= least * (size[i] + size_r - common)))
            pairs.append((np.full(len(good), i), good))
        l, r = (np.concatenate([x[k] for x in pairs] or [np.zeros(0, int)]) for k in (0, 1))
        return pa.table({"l": _column(sides[0], "id").take(pa.array(l)), "r": _column(sides[1], "id").take(pa.array(r))})

    return run


def _summed(rows: pa.Table) -> pa.Table:
    """(l_attr, r_attr, of_r, of_l, support) over the pairs of a block by their cells (x: attr and distinct words): sums of the share of the right
    cell's words that the left one has, of the left one's that the right has, and how many pairs have any."""
    sides = _sides(rows)
    cells = [_column(t, "x") for t in sides]
    row = [np.repeat(np.arange(len(c)), _lengths(c)) for c in cells]
    flat = [c.flatten() for c in cells]
    attrs = [f.field("attr").dictionary_encode() for f in flat]
    names, attr = [a.dictionary.to_pylist() for a in attrs], [a.indices.to_numpy() for a in attrs]
    words = [f.field("words") for f in flat]
    size = [_lengths(w) for w in words]
    coded = pa.concat_arrays([w.flatten() for w in words]).dictionary_encode()
    word, n = coded.indices.to_numpy(), int(size[0].sum())
    of_r, word_r = np.repeat(np.arange(len(size[1])), size[1]), word[n:]
    place = {x: k for k, x in enumerate(_column(sides[1], "id").to_pylist())}
    met = np.zeros((len(cells[0]), len(cells[1])), bool)
    for i, partners in enumerate(_column(sides[0], "partners").to_pylist()):
        met[i, [place[x] for x in partners if x in place]] = True
    total = np.zeros((3, len(names[0]), len(names[1])))
    held, ends = np.zeros(len(coded.dictionary) + 1), np.cumsum(size[0])
    for c in range(len(size[0])):
        own = word[ends[c] - size[0][c] : ends[c]]
        held[own] = 1
        common = np.bincount(of_r, held[word_r], len(size[1])) * met[row[0][c], row[1]]
        held[own] = 0
        for k, x in enumerate((common / size[1], common / size[0][c], common > 0)):
            total[k, attr[0][c]] += np.bincount(attr[1], x, len(names[1]))
    out = [(a, b, *total[:, i, j].tolist()) for i, a in enumerate(names[0]) for j, b in enumerate(names[1]) if total[2, i, j]]
    return pa.table([pa.array(c, t) for c, t in zip(list(zip(*out)) or [()] * 5, (pa.string(), pa.string(), *[pa.float64()] * 3))], ["l_attr", "r_attr", "of_r", "of_l", "support"])


def summed_shares(pairs: DataFrame, left: DataFrame, right: DataFrame, path: Callable[[str], str]) -> DataFrame:
    """(l_attr, r_attr, of_r, of_l, support) over all pairs (l, r), as ``_summed`` has them; left and right: (id, x), x a list of attributes and their distinct words, none empty."""
    each = in_blocks(pairs, left, right, path).groupBy("block").applyInArrow(_summed, "l_attr string, r_attr string, of_r double, of_l double, support double")
    return each.groupBy("l_attr", "r_attr").agg(F.sum("of_r").alias("of_r"), F.sum("of_l").alias("of_l"), F.sum("support").cast("long").alias("support"))


def _named(texts: DataFrame, side: int, pairs: DataFrame, name: str) -> DataFrame:
    """(id, x) of the texts of one side that pairs name, x their words."""
    ids = pairs.select(F.col(name).alias("id")).distinct()
    few = F.broadcast(ids) if ids.limit(SMALL + 1).count() <= SMALL else ids
    return texts.filter(F.col("side") == side).join(few, "id", "left_semi").select("id", F.col("words").alias("x"))


def similar_texts(texts: DataFrame, least: float, path: Callable[[str], str], about: int, width: int = 3) -> DataFrame:
    """(l, r) of (id, side, words), sides 0 and 1: the pairs of a text of either side whose distinct runs of ``width`` words have a Jaccard
    similarity of ``least`` or more. Texts without a run have no pair.

    ``about``: how many words there are, roughly; results don't depend on it. ``texts`` is gone through twice, and once more for those that
    met. First runs, the pairs that met and those found are written to files in the shared folder, which ``path`` names.
    """
    spark, kind = texts.sparkSession, texts.schema["id"].dataType.simpleString()
    texts = texts.select("id", F.col("side").cast("int").alias("side"), "words")
    cells = 1 << min(max(math.ceil(math.log2(2 * about + 2)), 18), CELLS.bit_length() - 1)
    maps = texts.mapInArrow(_mark(cells, width), "part int, bits binary, counts binary")
    maps = maps.repartition(PARTS, "part").mapInArrow(_put_together(cells), "part int, bits binary, counts binary").collect()
    bits, counts = np.zeros((2, PARTS, cells // 8 // PARTS), np.uint8), np.zeros((PARTS, COUNTED // PARTS), np.int64)
    for r in maps:
        bits[:, r.part], counts[r.part] = np.frombuffer(r.bits, np.uint8).reshape(2, -1), np.frombuffer(r.counts, np.int64)
    shared = spark.sparkContext.broadcast((bits.reshape(2, -1), counts.reshape(-1)))
    first, met = path("first"), path("met")
    texts.mapInArrow(_first_runs(shared, cells, width, least), f"id {kind}, side tinyint, key long, size int, place int").write.parquet(first)
    shared.destroy()
    rows = spark.read.parquet(first)
    a, b = (rows.filter(F.col("side") == s).select(*[F.col(c).alias(f"{t}_{c}") for c in ("id", "key", "size", "place")]) for s, t in ((0, "l"), (1, "r")))
    most = F.least(F.col("l_size") - F.col("l_place"), F.col("r_size") - F.col("r_place"))  # they can share, if this is the first they share
    need = F.lit(least / (1 + least)) * (F.col("l_size") + F.col("r_size")) - 1e-6
    a.join(b, (F.col("l_key") == F.col("r_key")) & (most >= need)).select(F.col("l_id").alias("l"), F.col("r_id").alias("r")).distinct().write.parquet(met)
    pairs = spark.read.parquet(met)
    both = in_blocks(pairs, _named(texts, 0, pairs, "l"), _named(texts, 1, pairs, "r"), path)
    both.groupBy("block").applyInArrow(_compared(width, least), f"l {kind}, r {kind}").write.parquet(found := path("found"))
    return spark.read.parquet(found)
