"""Token ids in word-aligned Simple-8b files.

A 64-bit word has a selector in its top four bits; the other 60 hold 1 to 60 ids of equal
bit width. Blocks of 512 ids are coded on their own, and the file keeps the offset of each
block, so blocks are coded and decoded side by side with array operations. A value of 2**60
or more is an escape: its word points into a table of whole values.

Layout of a file, little endian: magic; the words; then for the index: words before each
block (u64), escaped values (u64), document ids (i64), ids in each document (u64); last
their four lengths, the number of ids (u64 each) and the magic again.

Files are written by the tasks of one range-partitioned and sorted pass, each under a
temporary name that is renamed when complete, so a repeated task does no harm. The driver sees one
manifest row a file, not a document.

Defined results: null text counts as empty and gives the end id alone; an empty table gives no
file and an empty result; null ids come first; repeated rows keep their rows.
"""

from __future__ import annotations

import re
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from laxfield.llm.common import scratch
from laxfield.llm.tokens import encoder

MAGIC = b"LAXS8B01"
BLOCK = 512
#: Fixed values of the code: ids in a word by selector; the width is 60 // count bits.
COUNTS = (60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1)
ESCAPE = 15
_MASK60 = np.uint64((1 << 60) - 1)
#: Selector by the number of ids that a word takes; none fits: an escape.
_SELECTOR = np.array([COUNTS.index(c) if c in COUNTS else ESCAPE for c in range(61)])


def encode(ids: np.ndarray, escapes: list[int] | None = None, block: int = BLOCK) -> tuple[np.ndarray, np.ndarray]:
    """Words of ``ids`` (u64) and the number of words in each block."""
    ids = np.ascontiguousarray(ids, np.uint64)
    n = len(ids)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    escapes = [] if escapes is None else escapes
    blocks, row = -(-n // block), block + COUNTS[0]
    widths = np.full((blocks, block), 255, np.uint8)
    widths.reshape(-1)[:n] = np.frexp(ids.astype(np.float64))[1]  # of large values perhaps one too many, which is safe
    ahead = np.full((blocks, row), 255, np.uint8)  # nothing fits beyond a block's end
    ahead[:, :block] = widths
    ahead = ahead.reshape(-1)
    stop = np.minimum(np.arange(1, blocks + 1) * block, n) - np.arange(blocks) * block
    at, words_in = np.zeros(blocks, np.int64), np.zeros(blocks, np.int64)
    live, seen, picked = np.arange(blocks), [], []
    few, many = np.arange(8), np.arange(COUNTS[0])
    room = (60 // (few + 1)).astype(np.uint8)
    long_counts = np.array([c for c in COUNTS if c > 8][::-1])
    long_room = (60 // long_counts).astype(np.uint8)
    while len(live):  # one word of every block that isn't through
        base = live * row + at[live]
        widest = np.maximum.accumulate(ahead[base[:, None] + few], axis=1)
        take = (widest <= room).sum(1)
        full = np.flatnonzero(take == 8)
        if len(full):
            widest = np.maximum.accumulate(ahead[base[full][:, None] + many], axis=1)
            longer = (widest[:, long_counts - 1] <= long_room).sum(1)
            take[full] = np.r_[8, long_counts][longer]
        seen.append(live * block + at[live])
        picked.append(_SELECTOR[take])
        words_in[live] += 1
        at[live] += np.maximum(take, 1)
        live = live[at[live] < stop[live]]
    first = np.concatenate(seen)
    order = np.argsort(first)
    first, chosen = first[order], np.concatenate(picked)[order]
    words = np.zeros(len(first), np.uint64)
    for selector in np.unique(chosen):
        where = np.flatnonzero(chosen == selector)
        if selector == ESCAPE:
            words[where] = np.arange(len(escapes), len(escapes) + len(where), dtype=np.uint64)
            escapes.extend(ids[first[where]].tolist())
        else:
            count = COUNTS[selector]
            shift = np.arange(count, dtype=np.uint64) * np.uint64(60 // count)
            words[where] = np.bitwise_or.reduce(ids[first[where][:, None] + np.arange(count)] << shift, axis=1)
        words[where] |= np.uint64(int(selector) << 60)
    return words, words_in


def decode(words: np.ndarray, escapes: np.ndarray | list = ()) -> np.ndarray:
    selector = (words >> np.uint64(60)).astype(np.int64)
    counts = np.array([*COUNTS, 0, 1])[selector]
    at = np.cumsum(counts) - counts
    out = np.empty(int(counts.sum()), np.uint64)
    for s in np.unique(selector):
        where = np.flatnonzero(selector == s)
        if s == ESCAPE:
            out[at[where]] = np.asarray(escapes, np.uint64)[(words[where] & _MASK60).astype(np.int64)]
            continue
        count = COUNTS[s]
        wide = 60 // count
        shift = np.arange(count, dtype=np.uint64) * np.uint64(wide)
        out[at[where][:, None] + np.arange(count)] = (words[where][:, None] >> shift) & np.uint64((1 << wide) - 1)
    return out


def _place(uri: str) -> tuple[fs.FileSystem, str]:
    local = re.match(r"(?:file:)?/+(.*)", uri)
    return (fs.LocalFileSystem(), "/" + local[1]) if local else fs.FileSystem.from_uri(uri)


class Writer:
    """Appends documents' ids; holds at most ``hold`` ids."""

    def __init__(self, stream, hold: int = 1 << 19):
        self.stream, self.hold = stream, hold - hold % BLOCK
        self.parts, self.n, self.ids, self.words = [], 0, 0, 0
        self.escapes, self.blocks, self.docs, self.sizes = [], [], [], []
        stream.write(MAGIC)

    def add(self, doc: int, ids: np.ndarray) -> None:
        self.docs.append(doc)
        self.sizes.append(len(ids))
        self.parts.append(ids)
        self.n += len(ids)
        if self.n >= self.hold:
            self._flush(self.n - self.n % BLOCK)

    def _flush(self, n: int) -> None:
        ids = np.concatenate(self.parts) if self.parts else np.zeros(0, np.uint64)
        words, in_block = encode(ids[:n], self.escapes)
        self.stream.write(words.astype("<u8").tobytes())
        self.blocks.append(self.words + np.cumsum(in_block) - in_block)
        self.words += len(words)
        self.ids += n
        self.parts, self.n = [ids[n:].copy()], len(ids) - n

    def close(self) -> int:
        self._flush(self.n)
        index = [np.concatenate(self.blocks).astype("<u8"), np.array(self.escapes, "<u8"), np.array(self.docs, "<i8"), np.array(self.sizes, "<u8")]
        for part in index:
            self.stream.write(part.tobytes())
        self.stream.write(np.array([*map(len, index), self.ids], "<u8").tobytes() + MAGIC)
        return self.ids


class Reader:
    """Random access by block, and documents in file order."""

    def __init__(self, source):
        self.source = source
        size = source.size()
        tail = source.read_at(48, size - 48)
        if tail[40:] != MAGIC or source.read_at(8, 0) != MAGIC:
            raise ValueError("not a token file, or cut short")
        *lengths, self.n_ids = np.frombuffer(tail[:40], "<u8").tolist()
        raw = source.read_at(8 * sum(lengths), size - 48 - 8 * sum(lengths))
        ends = np.cumsum(lengths) * 8
        part = [raw[a:b] for a, b in zip([0, *ends], ends)]
        self.blocks, self.escapes = np.frombuffer(part[0], "<u8").astype(np.int64), np.frombuffer(part[1], "<u8")
        self.docs, self.sizes = np.frombuffer(part[2], "<i8"), np.frombuffer(part[3], "<u8").astype(np.int64)
        self.words = (size - 56) // 8 - sum(lengths)

    def read_blocks(self, first: int, last: int) -> np.ndarray:
        """Ids of blocks ``first`` to before ``last``."""
        a = self.blocks[first]
        b = self.blocks[last] if last < len(self.blocks) else self.words
        return decode(np.frombuffer(self.source.read_at(8 * int(b - a), 8 + 8 * int(a)), "<u8"), self.escapes)

    def read_ids(self, start: int, stop: int) -> np.ndarray:
        first = start // BLOCK
        return self.read_blocks(first, -(-stop // BLOCK))[start - first * BLOCK : stop - first * BLOCK] if stop > start else np.zeros(0, np.uint64)

    def documents(self, at_once: int = 1024):
        """(doc, pieces of ids) in order; a piece ends where a group of blocks does."""
        groups = iter(range(0, len(self.blocks), at_once))
        have, at = np.zeros(0, np.uint64), 0
        for doc, size in zip(self.docs.tolist(), self.sizes.tolist()):
            pieces, left = [], size
            while left:
                if at == len(have):
                    first = next(groups)
                    have, at = self.read_blocks(first, min(first + at_once, len(self.blocks))), 0
                pieces.append(have[at : at + left])
                at += len(pieces[-1])
                left -= len(pieces[-1])
            yield doc, size, pieces


_NO_ID = -(1 << 63)


def _write(folder: str, path: str, end_id: int):
    def run(batches):
        task, enc, writer = TaskContext.get(), encoder(path), None
        part = task.partitionId() if task else 0
        system, base = _place(folder)
        temp, final = f"{base}/.{part:08d}-{uuid.uuid4().hex}", f"{base}/{part:08d}.s8b"
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            docs = batch.column(0).to_pylist()
            for at in range(0, len(docs), 256):
                coded = enc.encode(batch.column(1).slice(at, 256).to_pylist())
                for doc, x in zip(docs[at : at + 256], coded):
                    if writer is None:
                        system.create_dir(base, recursive=True)
                        stream = system.open_output_stream(temp)
                        writer = Writer(stream)
                    writer.add(_NO_ID if doc is None else doc, np.frombuffer(x + end, "<u4"))
        if writer is not None:
            n = writer.close()
            stream.close()
            system.move(temp, final)
            yield pa.RecordBatch.from_arrays([pa.array([part]), pa.array([final.rsplit("/", 1)[1]]), pa.array([len(writer.docs)]), pa.array([n])], names=["part", "name", "docs", "ids"])

    return run


def _read(folder: str):
    def run(batches):
        system, base = _place(folder)
        for batch in batches:
            for name, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                with system.open_input_file(f"{base}/{name}") as source:
                    out = []
                    for doc, size, pieces in Reader(source).documents():
                        crc = 0
                        for p in pieces:
                            crc = zlib.crc32(p.astype("<u4").tobytes(), crc)
                        out.append((None if doc == _NO_ID else doc, start, size, crc))
                        start += size
                        if len(out) >= 8192:
                            yield _rows(out)
                            out = []
                    if out:
                        yield _rows(out)

    return run


def _rows(out):
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out)], names=["doc_id", "start", "n_tokens", "ids_crc32"])


def write_tokens(docs: DataFrame, folder: str, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0) -> list[tuple[str, int, int]]:
    """Writes files in ascending id order; returns (file name, documents, ids) for each, in order."""
    slim = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).cast("string").alias("_text"))
    sorted_ = slim.repartitionByRange("_id").sortWithinPartitions("_id", F.length("_text"))
    found = sorted_.mapInArrow(_write(folder, tokenizer, end_id), "part long, name string, docs long, ids long").collect()
    return [(r["name"], r["docs"], r["ids"]) for r in sorted(found, key=lambda r: r["part"])]


def read_tokens(spark: SparkSession, folder: str, files: list[tuple[str, int, int]]) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 as decoded from the files."""
    rows, start = [], 0
    for name, _, n in files:
        rows.append((name, start))
        start += n
    frame = spark.createDataFrame(rows, "name string, start long")
    return frame.repartition(max(1, len(rows))).mapInArrow(_read(folder), "doc_id long, start long, n_tokens long, ids_crc32 long")


def round_trip(docs: DataFrame, tokenizer: str, end_id: int = 0) -> DataFrame:
    spark = docs.sparkSession
    folder = scratch(spark, "tokens")
    return read_tokens(spark, folder, write_tokens(docs, folder, tokenizer, end_id=end_id))
