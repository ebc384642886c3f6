import hashlib
import io
import random
import zlib

import numpy as np
import pytest

from probagg.llm import piece_encoding, token_binary

tokenizers = pytest.importorskip("probagg._tokenizer_assets")

PARTS = [*"ab1 \n  \t.,'é \x1c▁中<|", " the", "'s", " 12", "\r\n", "<|endoftext|>", "<s>", " Word.", "\n\n"]


def texts(n=400):
    pick = random.Random(5)
    return ["", " ", "\n", "a  b", "x " * 3000, *("".join(pick.choice(PARTS) for _ in range(pick.randint(0, 40))) for _ in range(n))]


def test_byte_level_words_give_the_library_ids():
    enc = token_binary.encoder(tokenizers.path("byte_bpe_50k.json"))
    for t in texts():
        assert np.frombuffer(enc(t), enc.kind).tolist() == enc.whole.encode(t, add_special_tokens=False).ids, repr(t)


def test_chunks_give_the_library_pieces():
    own = piece_encoding.pieces(tokenizers.path("piece_bpe_32k.model"))
    assert own.separable
    for t in texts():
        ids = np.frombuffer(b"".join(own.chunk(c) for c in own.cut(t)), "<i4").tolist()
        assert ids == own.lib.encode(t), repr(t)


@pytest.mark.parametrize("bits", [1, 3, 8, 13, 16, 17, 32])
def test_packed_file_round_trip_and_random_access(bits):
    pick = np.random.default_rng(bits)
    docs = [pick.integers(0, 2 ** min(bits, 31), n) for n in (0, 1, 5000, 0, 300_000, 7)]
    sink = io.BytesIO()
    w = token_binary.Writer(sink, bits)
    for i, d in enumerate(docs):
        w.add(i - 2, d)
    w.close()
    r = token_binary.Reader(sink)
    for i in (4, 0, 5, 2, 1, 3):
        doc_id, ids = r.document(i)
        assert doc_id == i - 2 and ids.tolist() == docs[i].tolist()
    assert r.ids(4090, 20).tolist() == np.concatenate(docs)[4090:4110].tolist()


def test_token_files(spark):
    rows = [(i * 7 % 50 - 3, t, "x") for i, t in enumerate(texts(45)[:50])] + [(100, None, "y"), (100, "tie", "z")]
    df = spark.createDataFrame(rows, "doc_id long, text string, part string").repartition(5)
    path = tokenizers.path("byte_bpe_50k.json")
    files = token_binary.write_token_files(df, path, file_bytes=2000)
    assert files.count() > 2
    got = sorted(tuple(r) for r in token_binary.read_token_files(files).collect())
    enc, start, want = token_binary.encoder(path), 0, []
    for d, t, _ in sorted(rows, key=lambda r: r[0]):
        ids = [*enc.whole.encode(t or "", add_special_tokens=False).ids, 0]
        want.append((d, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert sorted((d, n, c) for d, _, n, c in got) == sorted(want)
    by_start = sorted(got, key=lambda r: r[1])
    assert [r[0] for r in by_start] == sorted(r[0] for r in got)
    assert all(a[1] + a[2] == b[1] for a, b in zip(by_start, by_start[1:]))
    assert token_binary.read_token_files(token_binary.write_token_files(df.limit(0), path)).count() == 0


@pytest.mark.parametrize("small", [True, False])
def test_piece_table(spark, monkeypatch, small):
    if small:
        monkeypatch.setattr(piece_encoding, "SHARD_BYTES", 500)
        monkeypatch.setattr(piece_encoding, "MOST_BYTES", 500)
    path = tokenizers.path("piece_bpe_32k.model")
    lib = piece_encoding.pieces(path).lib
    rows = [(i, t, "x") for i, t in enumerate(texts(30))] + [(99, None, "x"), (None, "no id", "y"), (5, "twice", "a"), (5, "twice", "a"), (5, "twice", "b"), (77, "long" * 50_000, "z")]
    df = spark.createDataFrame(rows, "doc_id long, text string, chunk string").repartition(3)
    want = []
    for d, t, _ in rows:
        ids = lib.encode(t or "")
        digest = hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        want.append((d, len(ids), digest, hashlib.sha256((lib.decode(ids) if ids else "").encode()).hexdigest(), tuple(ids)))
    key = lambda r: (r[0] is None, r[0] or 0, r[2])
    got = [(r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256, tuple(r.piece_ids)) for r in piece_encoding.encode_pieces(df, path).collect()]
    assert sorted(got, key=key) == sorted(want, key=key)
    assert piece_encoding.encode_pieces(df.limit(0), path).count() == 0
    monkeypatch.setattr(piece_encoding.pieces(path), "separable", False)
    assert sorted(((r.doc_id, r.ids_sha256) for r in piece_encoding.encode_pieces(df, path).collect()), key=str) == sorted(((r[0], r[2]) for r in want), key=str)


def test_each_distinct_chunk_is_segmented_once(monkeypatch):
    import pandas as pd

    path = tokenizers.path("piece_bpe_32k.model")
    own, met = piece_encoding.pieces(path), []
    monkeypatch.setattr(own, "chunk", lambda c, f=own.chunk: (met.append(c), f(c))[1])
    shards = [[b"a b a  c", b"b a"], [b"a a d", b""]]
    sent = []
    for i, texts in enumerate(shards):
        frame = pd.DataFrame({"shard": [i] * len(texts), "doc_id": range(len(texts)), "text": ["+" + t.decode() for t in texts]})
        for part in piece_encoding.pack_texts(iter([frame])):
            sent.append(piece_encoding._chunks(path, 3)(part))
    for _, group in pd.concat(sent).groupby("bucket"):
        piece_encoding.segment(path)(group)
    assert sorted(met) == sorted(["a", "b", f"{piece_encoding.MARK}c", "d"])
