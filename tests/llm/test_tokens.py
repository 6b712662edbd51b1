import zlib

import numpy as np
import pyarrow as pa
from pyarrow import fs
from laxfield import _tokenizer_assets as P
import pytest
from tokenizers import Tokenizer

from laxfield.llm import packing, simple8b
from laxfield.llm.tokens import Encoder

ODD = ["", " ", "a  b", "x\n \nAnd", "x\n ", " \n a", "it's 'say I'LL don't 12,3 ½", "İx K ́e café 中文", "a\x1cb \x00", "<|endoftext|> hi", "a b\u0085c", "\tq  ", "é́ à", "Ab. Ab.\nAb"]
SCHEMA = "doc_id long, text string"


def library(name, texts):
    t = Tokenizer.from_file(P.path(name))
    t.encode_special_tokens = True
    return [x.ids for x in t.encode_batch([x or "" for x in texts], add_special_tokens=False)]


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_pieces_give_the_library_ids(spark, sf, name):
    texts = ODD + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").limit(80).collect()]
    for keep in (30, 10**6):
        got = [np.frombuffer(x, "<u4").tolist() for x in Encoder(P.path(name), keep).encode([*texts, None])]
        assert got == [*library(name, texts), []]


def check_packing(rows, pieces):
    ids = {d: [*i, 2] for (d, _), i in zip(rows, library("word_bpe_49k.json", [t for _, t in rows]))}
    by_doc, by_seq = {}, {}
    for p in pieces:
        assert p.length > 0 and p.doc_tokens == len(ids[p.doc_id])
        part = np.array(ids[p.doc_id][p.start : p.start + p.length], "<u4")
        assert zlib.crc32(part.tobytes()) == p.ids_crc32
        by_doc.setdefault(p.doc_id, []).append((p.start, p.length))
        by_seq.setdefault(p.sequence_id, []).append((p.offset, p.length))
    for d, i in ids.items():
        at = 0
        for start, n in sorted(by_doc[d]):
            assert start == at
            at += n
        assert at == len(i)
    padding = 0
    for parts in by_seq.values():
        at = 0
        for start, n in sorted(parts):
            assert start == at
            at += n
        assert at <= 4096
        padding += 0 if at & (at - 1) == 0 else 4096 - at
    return padding


def test_packing_covers_every_id_once_without_padding(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    pieces = packing.pack(docs, P.path("word_bpe_49k.json"))
    assert check_packing(rows, pieces.collect()) == 0
    assert packing.padding(pieces).first().padding == 0


def test_packing_odd_rows(spark):
    rows = [(i, t) for i, t in enumerate([*ODD, None, "word " * 9000])]
    df = spark.createDataFrame(rows, SCHEMA).repartition(3)
    assert check_packing(rows, packing.pack(df, P.path("word_bpe_49k.json")).collect()) == 0
    assert packing.pack(spark.createDataFrame([], SCHEMA), P.path("word_bpe_49k.json")).count() == 0


def test_most_documents_stay_where_the_rule_placed_them():
    rng = np.random.default_rng(11)
    for n, share in ((1000, 0.35), (20_000, 0.1)):
        packer = packing.SquaresPacker()
        sizes = np.minimum(rng.lognormal(6, 1.2, n).astype(int) + 1, 60_000)
        closed = [w for k, size in enumerate(sizes) for w in packer.place(k, np.full(size, k, "<u4"))]
        closed += list(packer.finish())
        assert sum(len(p[2]) for w in closed for p in w) == sizes.sum()
        full = [w for w in closed if sum(len(p[2]) for p in w) == 4096]
        assert all((m := sum(len(p[2]) for p in w)) & (m - 1) == 0 for w in closed) and len(closed) - len(full) <= 12
        assert packer.moved < share * n


def test_level_choice_is_the_least_sum_of_squares():
    rng = np.random.default_rng(3)
    packer = packing.SquaresPacker(16)
    for _ in range(300):
        size = int(rng.integers(1, 16))
        level = packer.choose(size)

        def cost(h):
            n = packer.count.copy()
            if h:
                n[h] -= 1
            if h + size < 16:
                n[h + size] += 1
            return int((n**2).sum())

        options = [0, *(h for h in range(1, 17 - size) if packer.count[h])]
        assert cost(level) == min(map(cost, options))
        list(packer.place("d", np.zeros(size, "<u4")))
    small = packing.SquaresPacker(16, hold=40)
    closed = [w for k in range(50) for w in small.place(k, np.full(1 + k % 15, k))]
    closed += list(small.finish())
    assert sum(len(p[2]) for w in closed for p in w) == sum(1 + k % 15 for k in range(50))


def test_code_round_trip():
    rng = np.random.default_rng(4)
    for ids in ([], [0], [2**64 - 1, 5, 2**60, 2**60 - 1], rng.integers(0, 50257, 5000), np.zeros(3000), rng.integers(0, 2**40, 777), np.r_[np.zeros(100), rng.integers(0, 2**63, 50)]):
        ids = np.array(ids, np.uint64)
        escapes = []
        words, blocks = simple8b.encode(ids, escapes)
        assert (simple8b.decode(words, escapes) == ids).all() and blocks.sum() == len(words)


def test_file_round_trip(tmp_path):
    rng = np.random.default_rng(5)
    docs = [(k, rng.integers(0, 2**62 if k == 3 else 50257, n).astype(np.uint64)) for k, n in enumerate([1, 0, 700, 90, 600_000, 3])]
    with fs.LocalFileSystem().open_output_stream(str(tmp_path / "f")) as out:
        w = simple8b.Writer(out, hold=4096)
        for d, ids in docs:
            w.add(d, ids)
        w.close()
    with pa.OSFile(str(tmp_path / "f")) as f:
        r = simple8b.Reader(f)
        every = np.concatenate([i for _, i in docs])
        assert (r.read_ids(300, 2000) == every[300:2000]).all()
        for (d, ids), (got, size, pieces) in zip(docs, r.documents()):
            assert got == d and size == len(ids)
            assert (np.concatenate([np.zeros(0, np.uint64), *pieces]) == ids).all()


def test_query_round_trip(spark):
    rows = [(i * 7 % 31, t) for i, t in enumerate([*ODD, None, "word " * 9000])] + [(7, "twice")] * 2
    got = simple8b.round_trip(spark.createDataFrame(rows, SCHEMA).repartition(3), P.path("byte_bpe_50k.json")).collect()
    ids = library("byte_bpe_50k.json", [t for _, t in rows])
    want = sorted((d, len(i) + 1, zlib.crc32(np.array([*i, 0], "<u4").tobytes())) for (d, _), i in zip(rows, ids))
    assert sorted((r.doc_id, r.n_tokens, r.ids_crc32) for r in got) == want
    at = 0
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at
        at += r.n_tokens
    assert [r.doc_id for r in sorted(got, key=lambda r: r.start)] == sorted(d for d, _ in rows)
    assert simple8b.round_trip(spark.createDataFrame([], SCHEMA), P.path("byte_bpe_50k.json")).count() == 0
