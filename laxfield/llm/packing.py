"""Packing of token ids into windows by the online sum-of-squares rule.

An array counts, for every fill level, the windows that are open at that level. A document's
full windows are cut off first; its rest goes to the level where placing it leaves the least sum
of squared counts (a new window is one of the choices). Each task packs the rows of
its own partition, so there is no shuffle, and its windows carry the task's partition number.

When a task ends, or when the ids waiting in open windows exceed ``hold``, the windows that are still
open are filled up, the fullest first, with cuts of what the emptiest ones hold, so most
documents stay where the rule placed them; the one left over becomes windows whose lengths are powers of two, which need no padding.

Defined results: null text counts as empty and gives the end id alone; repeated rows are
packed each; an empty table gives no pieces. The result depends on the order of rows
within a partition, so read the documents from files or sort them before.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from laxfield.llm.common import lean
from laxfield.llm.tokens import KEEP, encoder

WINDOW, END_ID = 4096, 2


class SquaresPacker:
    """Online packing; ``place`` and ``finish`` yield closed windows as lists of (doc, start, ids)."""

    def __init__(self, window: int = WINDOW, hold: int = 4_000_000):
        self.window, self.hold, self.waiting = window, hold, 0
        self.moved = 0  # pieces, or parts of them, that the rule placed and that were moved afterwards
        self.count = np.zeros(window + 1, np.int64)
        self.open: dict[int, list[list]] = {}

    def choose(self, size: int) -> int:
        """The level to place ``size`` ids at; 0 opens a window."""
        n, w = self.count, self.window
        change = 2 * (n[size + 1 :] - n[1 : w - size + 1]) + 2
        if len(change):
            change[-1] = 1 - 2 * n[w - size]
            change[n[1 : w - size + 1] == 0] = np.iinfo(np.int64).max
            best = len(change) - 1 - int(change[::-1].argmin())  # ties: the fullest window
            if change[best] <= 2 * n[size] + 1:
                return best + 1
        return 0

    def place(self, doc, ids: np.ndarray):
        w, cut = self.window, len(ids) - len(ids) % self.window
        for start in range(0, cut, w):
            yield [(doc, start, ids[start : start + w])]
        rest = ids[cut:].copy() if cut else ids  # an open window holds no full ones
        if not len(rest):
            return
        level = self.choose(len(rest))
        window = self.open[level].pop() if level else []
        if level:
            self.count[level] -= 1
            self.waiting -= level
        window.append((doc, cut, rest))
        level += len(rest)
        if level == w:
            yield window
            return
        self.open.setdefault(level, []).append(window)
        self.count[level] += 1
        self.waiting += level
        if self.waiting > self.hold:
            yield from self._string(False)

    def finish(self):
        yield from self._string(True)

    def _string(self, last: bool):
        """Fills the open windows from the fullest on with what the emptiest ones hold, so that most stay as they were placed."""
        windows = [w for level in sorted(self.open) for w in self.open[level]]  # emptiest first
        self.open, self.waiting = {}, 0
        self.count[:] = 0
        giver = 0
        while giver < len(windows):
            window = windows.pop()  # the fullest
            room = self.window - sum(len(p[2]) for p in window)
            while room and giver < len(windows):
                doc, start, ids = windows[giver].pop()
                self.moved += 1
                window.append((doc, start, ids[:room]))
                if len(ids) > room:
                    windows[giver].append((doc, start + room, ids[room:]))
                room -= min(room, len(ids))
                giver += not windows[giver]
            if not room:
                yield window
            elif not last:
                level = self.window - room
                self.open[level], self.count[level], self.waiting = [window], 1, level
            else:  # windows whose lengths are powers of two need no padding
                left = self.window - room
                while left:
                    length, part = 1 << (left.bit_length() - 1), []
                    left -= length
                    while length:
                        doc, start, ids = window.pop()
                        part.append((doc, start, ids[:length]))
                        if len(ids) > length:
                            window.append((doc, start + length, ids[length:]))
                        length -= min(length, len(ids))
                    yield part


def _pack(path: str, end_id: int, window: int, with_ids: bool, keep: int):
    def run(batches):
        task = TaskContext.get()
        sequence = (task.partitionId() if task else 0) << 33
        packer, enc = SquaresPacker(window), encoder(path, keep)

        def rows(windows):
            nonlocal sequence
            out = []
            for pieces in windows:
                at = 0
                for (doc, total), start, ids in pieces:
                    row = (doc, start, len(ids), zlib.crc32(ids.tobytes()), total, sequence, at)
                    out.append((*row, ids.tolist()) if with_ids else row)
                    at += len(ids)
                sequence += 1
            return out

        def batch_of(out):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], names=names)

        names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] + ["ids"] * with_ids
        types = [pa.int64()] * 7 + [pa.list_(pa.int64())] * with_ids
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            docs = batch.column(0).to_pylist()
            for at in range(0, len(docs), 256):
                found = enc.encode(batch.column(1).slice(at, 256).to_pylist())
                out = []
                for doc, coded in zip(docs[at : at + 256], found):
                    ids = np.frombuffer(coded + end, "<u4")
                    out += rows(packer.place((doc, len(ids)), ids))
                if out:
                    yield batch_of(out)
        out = rows(packer.finish())
        if out:
            yield batch_of(out)

    run.keeps = path, keep  # the encoder
    return run


def pack(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = END_ID, window: int = WINDOW, with_ids: bool = False, keep: int = KEEP) -> DataFrame:
    """One row a piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids). ``keep``: pieces that each worker's encoder remembers."""
    slim = docs.select(F.col(id_col).cast("long").alias("_id"), F.col(text_col).cast("string").alias("_text"))
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", ids array<long>" * with_ids
    return slim.mapInArrow(lean(_pack(tokenizer, end_id, window, with_ids, keep)), schema)


def padding(pieces: DataFrame, window: int = WINDOW) -> DataFrame:
    """Sequences, ids and padding ids (none where the length is a power of two)."""
    seq = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    pad = F.when(F.expr("bit_count(n) = 1"), 0).otherwise(window - F.col("n"))
    return seq.agg(F.count(F.lit(1)).alias("sequences"), F.sum("n").alias("ids"), F.sum(pad).alias("padding"))
