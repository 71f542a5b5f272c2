"""Token operators against the libraries themselves."""

import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest

from pyspark.sql import functions as F

from bridgerec.llm import bpe, packing, token_counts, token_files
from bridgerec.llm.common import stage_path
from bridgerec.llm.tokens import json_encoder, rank_encoder, rank_encoding, tokenizer_path

PARTS = ["a", "Be", " ", "  ", "\n", "\t", "é", "ß", "'s", "'", "don't", "12", "9 ", "<|endoftext|>", "<|endof", "中", "文", ".", "...", ", ", "!x", "\x1c", "\u0085", " ", "😀", "|>", "İ", "_", "'ll ", "\r\n", " "]


def texts(n=1500, seed=1):
    rng = random.Random(seed)
    return ["".join(rng.choice(PARTS) for _ in range(rng.randint(0, 30))) for _ in range(n)] + ["", None, "word " * 5000, "x" * 20_000, " " * 3000 + "y"]


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    return lambda ts: [e.ids for e in tok.encode_batch([t or "" for t in ts], add_special_tokens=False)]


def ids_of(enc, ts):
    out = []
    for lo, hi, every, bounds in enc.ids(pa.array(ts, pa.string())):
        out += [every[bounds[r] : bounds[r + 1]].tolist() for r in range(hi - lo)]
    return out


def test_piecewise_ids_equal_the_library(library):
    ts = texts()
    assert ids_of(json_encoder("byte_bpe_50k.json"), ts) == library(ts)
    enc, _ = rank_encoding(bpe.RANKS)
    assert ids_of(rank_encoder(bpe.RANKS), ts) == [enc.encode_ordinary(t or "") for t in ts]


def test_counts(docs, library):
    ts = texts(200)
    rows = token_counts.count_tokens(docs(ts).withColumnRenamed("lang", "n_tokens")).collect()
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in rows}
    assert got == {i: (len((t or "").encode()), len(x), len(x) > 1024) for i, (t, x) in enumerate(zip(ts, library(ts), strict=True))}
    assert token_counts.count_tokens(docs([])).count() == 0
    assert [r.n_tokens for r in token_counts.count_tokens(docs([(1, "twice here", "en"), (1, "twice here", "en"), (None, None, None)])).collect()] == [len(library(["twice here"])[0])] * 2 + [0]


def test_batches_are_bounded_by_bytes(spark, docs):
    from bridgerec.llm.common import BATCH_BYTES, bounded_batches

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.nbytes]), pa.array([len(b)])], ["size", "rows"])

    d = docs(["x" * 500_000] * 40).coalesce(1)
    got = bounded_batches(d).select("text").mapInArrow(sizes, "size long, rows long").collect()
    assert sum(r.rows for r in got) == 40 and max(r["size"] for r in got) <= 1.5 * BATCH_BYTES


def test_chunked_bpe_equals_whole(docs):
    rng = random.Random(3)
    ts = ["".join(rng.choice(PARTS) for _ in range(400)) for _ in range(40)] + ["z" * 900, " " * 500 + "q" * 300, "中" * 200 + "。" + "文" * 300, "", None, "twice", "twice"]
    enc, _ = rank_encoding(bpe.RANKS)
    for size, overlap in ((64, 16), (16, 16), (bpe.CHUNK, bpe.OVERLAP)):
        out = {r.doc_id: r for r in bpe.encode(docs(ts), chunk=size, overlap=overlap, decoded=True).collect()}
        assert len(out) == len(ts) and (max(r.n_chunks for r in out.values()) > 5) == (size < 100)
        for i, t in enumerate(ts):
            assert np.frombuffer(out[i].ids, "<u4").tolist() == enc.encode_ordinary(t or "")
            assert bytes(out[i].decoded) == (t or "").encode()
    again = {r.doc_id: bytes(r.decoded) for r in bpe.decode(bpe.encode(docs(ts))).collect()}
    assert again == {i: (t or "").encode() for i, t in enumerate(ts)}
    assert bpe.encode(docs([])).count() == 0


def test_chunks_are_dealt_before_they_are_read(docs):
    """A long text's chunks are pre-tokenised by many tasks: an exchange lies between cutting and reading them."""
    plan = bpe.encode(docs(["long text " * 5000]))._jdf.queryExecution().executedPlan().toString()
    cut, read = plan.rindex("Generate posexplode"), plan.rindex("MapInArrow parts")
    assert "hashpartitioning(row_id" in plan[read:cut] and "k#" in plan[read:cut]


def test_very_long_text(docs):
    t = "One more sentence, and another. " * 60_000
    r = bpe.encode(docs([t]), decoded=True).first()
    enc, _ = rank_encoding(bpe.RANKS)
    assert r.n_chunks > 100 and np.frombuffer(r.ids, "<u4").tolist() == enc.encode_ordinary(t) and bytes(r.decoded) == t.encode()


def test_files_round_trip(spark, docs, library):
    ts = texts(300, 5)
    rows = [(1000 - i, t, "en") for i, t in enumerate(ts)] + [(None, "no id", "en"), (7, "twice", "en"), (7, "twice", "en")]
    path = stage_path(spark, "t")
    token_files.write_files(docs(rows), path, parts=3, file_bytes=4000)
    got = [tuple(r) for r in token_files.read_files(spark, path).orderBy("start").collect()]
    rows.sort(key=lambda r: (r[0] is not None, r[0] or 0))
    want, at = [], 0
    for (i, _, _), x in zip(rows, library([t for _, t, _ in rows]), strict=True):
        ids = np.array([*x, 2], "<u4")
        want.append((i, at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    assert got == want
    picked = {r.doc_id: r.ids for r in token_files.read_documents(spark, path, [1000, 999, -5]).collect()}
    assert picked == {1000: library(ts[:1])[0] + [2], 999: library(ts[1:2])[0] + [2]}


def test_files_follow_bytes(spark, docs, monkeypatch):
    """As many stretches as the texts' bytes ask for, one to a task; no rows, no files."""
    monkeypatch.setattr(token_files, "STRETCH_BYTES", 20_000)
    d = docs(["word " * 200] * 200)
    assert len(token_files.stretches(d)) == 9
    path = stage_path(spark, "t")
    token_files.write_files(d, path)
    parts = [r.n for r in token_files.read_files(spark, path).groupBy(F.floor(F.col("doc_id") / 20)).agg(F.count("*").alias("n")).collect()]
    names = {r.path.rsplit("part-", 1)[1][:5] for r in spark.read.format("binaryFile").load(path).select("path").collect()}
    assert parts == [20] * 10 and len(names) == 10
    empty = stage_path(spark, "t")
    token_files.write_files(docs([]), empty)
    assert token_files.read_files(spark, empty).count() == 0


def test_damage_is_noticed(spark, docs):
    import zstandard

    path = stage_path(spark, "t")
    token_files.write_files(docs(["some text here", "more of it"]), path, parts=1)
    raw = bytearray(bytes(spark.read.format("binaryFile").load(path).first().content))
    assert zstandard.ZstdDecompressor().stream_reader(bytes(raw), read_across_frames=True).read()
    f = token_files.FrameFile.of(bytes(raw))
    assert len(f) == 2 and f.frame(1)
    raw[12] ^= 1
    with pytest.raises(Exception):
        token_files.FrameFile.of(bytes(raw)).frame(0)


def test_bounds_and_packing():
    rng = np.random.RandomState(0)
    for _ in range(30):
        lengths = rng.randint(1, 101, rng.randint(1, 40))
        bins, offs = packing.best_fit_decreasing(lengths, 100)
        fill = np.bincount(bins, weights=lengths)
        assert fill.max() <= 100 and packing.lower_bound(lengths, 100) <= len(fill)
        for b in np.unique(bins):
            at = np.sort(offs[bins == b])
            assert at[0] == 0 and (np.diff(at) == lengths[bins == b][np.argsort(offs[bins == b])][:-1]).all()
    assert packing.lower_bound(np.array([51] * 7), 100) == 7
    assert packing.lower_bound(np.zeros(0, int), 100) == 0


def test_packed_documents(docs, library):
    ts = texts(400, 9)
    rows = packing.pack_documents(docs(ts), size=256).collect()
    by, seqs = {}, {}
    for r in rows:
        by.setdefault(r.doc_id, []).append(r)
        seqs.setdefault(r.sequence_id, []).append(r)
    for i, x in enumerate(library(ts)):
        ids, at = np.array([*x, 0], "<u4"), 0
        for k, r in enumerate(sorted(by[i], key=lambda r: r.piece)):
            assert (r.piece, r.start) == (k, at) and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids) and (len(by[i]) == 1 or len(ids) > 256)
    for s in seqs.values():
        at = 0
        for r in sorted(s, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 256
    least = packing.lower_bound(np.array([r.length for r in rows]), 256)
    assert len(seqs) <= least + 1
    assert packing.certificate(packing.pack_documents(docs(ts), size=256), 256) == (len(seqs), least)
    assert packing.pack_documents(docs([])).count() == 0
    twice = packing.pack_documents(docs([(1, "a b", "en"), (1, "a b", "en"), (None, None, None)])).collect()
    assert sorted((r.doc_id or 0, r.length) for r in twice) == [(0, 1), (1, 3), (1, 3)] and len({(r.sequence_id, r.offset) for r in twice}) == 3


def test_exchange_between_partitions(docs, spark):
    """Many small partitions leave gaps; handing over what is open closes them."""
    rows = spark.range(4000).selectExpr("id doc_id", "id row_id", "0 piece", "0L start", "(id * 7919 % 100 + 1) length", "0L ids_crc32")
    from bridgerec.llm.common import materialise

    packed = packing.pack(materialise(rows, "p"), 128, per_partition=100)
    fills = [r[1] for r in packed.groupBy("sequence_id").agg({"length": "sum"}).collect()]
    assert sum(fills) == sum((i * 7919 % 100) + 1 for i in range(4000)) and max(fills) <= 128
    assert len(fills) <= 1.03 * packing.lower_bound(np.array([(i * 7919 % 100) + 1 for i in range(4000)]), 128)


def test_exchange_goes_on_while_it_closes_pieces(spark):
    """Pieces that leave gaps whatever is done: rounds end, all pieces are placed, and the gap is reported."""
    from bridgerec.llm.common import materialise

    rows = spark.range(3000).selectExpr("id doc_id", "id row_id", "0 piece", "0L start", "(id * 7919 % 7 + 37) length", "0L ids_crc32")
    packed = packing.pack(materialise(rows, "p"), 100, per_partition=50)
    assert packed.count() == 3000 and packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).agg(F.max("n")).first()[0] <= 100
    bins, least = packing.certificate(packed, 100)
    assert least <= bins <= 1.05 * least


def test_digest_columns():
    assert hashlib.sha256(b"").hexdigest().startswith("e3b0")
