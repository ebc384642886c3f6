"""Token ids in fixed-width bit-packed files: minimum bits an id, block offsets, vectorised unpacking, random access.

File layout (little-endian): 8-byte magic; the blocks, each of BLOCK ids (the last may be shorter) packed least
significant bit first at `bits` bits an id and padded to a byte; the block offsets (uint64 each, one more than blocks);
the document table (int64 doc_id, uint64 first id, uint64 ids a document); a footer of six uint64 (bits, block length,
ids, documents, position of the offsets, position of the document table) and the magic again. The documents of a file
are in ascending doc_id order, and the files' doc_id ranges ascend with the file number.

Nulls: a null text is an empty one; rows with a null doc_id come first, under the id -2**63. Equal doc_ids stay side by
side in one file, in no defined order. A document is in one file, however long; its ids are written block by block. An
empty table makes no file. Extra columns are ignored.
"""

from __future__ import annotations

import array
import functools
import math
import os
import re
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import BoundedTable, filesystem, parts_for, shared_dir, text_or_empty, total_bytes

MAGIC = b"FWTOKEN1"
BLOCK = 4096
FOOTER = struct.Struct("<6Q8s")
#: Unicode white space: fixed values of the pre-tokenizer's pattern.
SPACE = "\t\n\x0b\x0c\r \x85\xa0                　"


# ---------------------------------------------------------------- packing


def bits_for(vocabulary: int) -> int:
    """Bits of the largest id."""
    return max(1, int(vocabulary - 1).bit_length())


def pack(ids: np.ndarray, bits: int) -> bytes:
    """ids at `bits` bits each, least significant bit first."""
    if bits in (8, 16, 32):
        return ids.astype(f"<u{bits // 8}").tobytes()
    planes = (ids.astype(np.uint64)[:, None] >> np.arange(bits, dtype=np.uint64)) & np.uint64(1)
    return np.packbits(planes.astype(np.uint8).ravel(), bitorder="little").tobytes()


def unpack(data: bytes, bits: int, n: int) -> np.ndarray:
    """The inverse of pack: n ids as uint32."""
    if bits in (8, 16, 32):
        return np.frombuffer(data, f"<u{bits // 8}", n).astype(np.uint32)
    planes = np.unpackbits(np.frombuffer(data, np.uint8), count=n * bits, bitorder="little").reshape(n, bits)
    return (planes.astype(np.uint32) << np.arange(bits, dtype=np.uint32)).sum(axis=1, dtype=np.uint32)


class Writer:
    """Writes one file, a block at a time; what it holds is one block and the tables."""

    def __init__(self, sink, bits: int):
        self.sink, self.bits = sink, bits
        self.pending: list[np.ndarray] = []
        self.waiting = self.total = 0
        self.docs: list[tuple[int, int, int]] = []
        self.offsets = [len(MAGIC)]
        sink.write(MAGIC)

    def add(self, doc_id: int, ids: np.ndarray) -> None:
        self.docs.append((doc_id, self.total, len(ids)))
        self.total += len(ids)
        self.pending.append(ids)
        self.waiting += len(ids)
        if self.waiting >= 64 * BLOCK:
            self._flush(self.waiting - self.waiting % BLOCK)

    def _flush(self, n: int) -> None:
        ids = np.concatenate(self.pending) if self.pending else np.empty(0, np.uint32)
        for at in range(0, n, BLOCK):
            data = pack(ids[at : min(at + BLOCK, n)], self.bits)
            self.sink.write(data)
            self.offsets.append(self.offsets[-1] + len(data))
        self.pending, self.waiting = [ids[n:]], len(ids) - n

    def close(self) -> None:
        self._flush(self.waiting)
        at = self.offsets[-1]
        self.sink.write(np.array(self.offsets, "<u8").tobytes())
        table = np.array([(d & 0xFFFFFFFFFFFFFFFF, s, n) for d, s, n in self.docs], "<u8").reshape(-1, 3)
        self.sink.write(table.tobytes())
        self.sink.write(FOOTER.pack(self.bits, BLOCK, self.total, len(self.docs), at, at + 8 * len(self.offsets), MAGIC))


class Reader:
    """Random access to one file: any document, or any range of ids."""

    def __init__(self, source):
        self.source = source
        source.seek(0, 2)
        source.seek(source.tell() - FOOTER.size)
        self.bits, self.block, self.total, self.n_docs, offsets_at, docs_at, magic = FOOTER.unpack(source.read(FOOTER.size))
        if magic != MAGIC:
            raise ValueError("not a token file")
        source.seek(offsets_at)
        self.offsets = np.frombuffer(source.read(docs_at - offsets_at), "<u8")
        self.docs = np.frombuffer(source.read(24 * self.n_docs), "<u8").reshape(-1, 3)

    def ids(self, start: int, n: int) -> np.ndarray:
        if not n:
            return np.empty(0, np.uint32)
        first, last = start // self.block, (start + n - 1) // self.block
        self.source.seek(int(self.offsets[first]))
        data = self.source.read(int(self.offsets[last + 1] - self.offsets[first]))
        base, out = int(self.offsets[first]), []
        for b in range(first, last + 1):
            piece = data[int(self.offsets[b]) - base : int(self.offsets[b + 1]) - base]
            out.append(unpack(piece, self.bits, min(self.block, self.total - b * self.block)))
        return np.concatenate(out)[start - first * self.block :][:n]

    def document(self, i: int) -> tuple[int, np.ndarray]:
        d, s, n = (int(x) for x in self.docs[i])
        return d - (1 << 64) if d >> 63 else d, self.ids(s, n)


# ---------------------------------------------------------------- encoding


def _byte_letters() -> dict[int, str]:
    """Byte-level BPE's letter of each byte: itself if printable, else the next one from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class ByteLevelEncoder:
    """The tokenizers library's ids of a text, with each word looked up once.

    Byte-level BPE pre-tokenizes at white space, and no pre-token crosses the place before a single blank or line feed
    that follows something else. So a text is a sequence of words, each with its blank, encoded apart. Texts with other
    white space, doubled blanks or special tokens go to the library whole; unseen words of Latin letters go to the
    library's BPE model piece by piece, other ones to its encode().
    """

    WORDS, PIECES = 600_000, 50_000

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.whole = Tokenizer.from_file(path)
        self.size = self.whole.get_vocab_size(with_added_tokens=True)
        self.special = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        self.model, self.letters = self.whole.model, _byte_letters()
        self.kind, self.code = ("<u2", "H") if self.size <= 1 << 16 else ("<u4", "I")
        self.odd = [c for c in SPACE if c not in " \n"]
        self.pieces_of = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+").findall
        self.latin = regex.compile(r"[ \n]?[!-~¡-ɏ]*").fullmatch
        self.plain = re.compile(r"([A-Za-zÀ-ÖØ-öø-ɏ]+)([^A-Za-z0-9\u0080-\U0010ffff]*)").fullmatch
        self.piece = BoundedTable(self._piece, self.PIECES)
        self.word = BoundedTable(self._word, self.WORDS)

    def _piece(self, p: str) -> bytes:
        tokens = self.model.tokenize(p.encode().decode("latin1").translate(self.letters))
        return array.array(self.code, [t.id for t in tokens]).tobytes()

    def _word(self, w: str) -> bytes:
        """The ids of a word and the blank before it, or of a word after a line feed with that."""
        if m := self.plain(w):  # letters, then marks: two pre-tokens, but for an apostrophe
            stem, tail = m.groups()
            if not tail:
                return self._piece(f" {w}")
            if tail[0] != "'":
                return self.word[stem] + self.piece[tail]
        return self._chunk(w if w[:1] == "\n" else f" {w}")

    def _chunk(self, chunk: str) -> bytes:
        if self.latin(chunk):
            return b"".join(map(self.piece.__getitem__, self.pieces_of(chunk)))
        return self._library(chunk)

    def _library(self, text: str) -> bytes:
        return array.array(self.code, self.whole.encode(text, add_special_tokens=False).ids).tobytes()

    def __call__(self, text: str) -> bytes:
        """Ids as little-endian integers of `kind`."""
        if not text:
            return b""
        cut = text.replace("\n", " \n")
        if "  " in cut or "\n\n" in text or text[-2:].isspace() or any(c in text for c in self.odd) or any(s in text for s in self.special):
            return self._library(text)
        first, *rest = cut.split(" ")
        return (self._chunk(first) if first else b"") + b"".join(map(self.word.__getitem__, rest))


@functools.cache
def encoder(path: str) -> ByteLevelEncoder:
    return ByteLevelEncoder(path)


# ---------------------------------------------------------------- operator


#: Bytes of packed ids that a file is made for: the square root of the input times 100, within these bounds.
LEAST_FILE, MOST_FILE = 16 << 20, 1 << 30


def _even_keys(spark, n: int) -> np.ndarray:
    """For each of n partitions an integer that Spark's hash partitioning sends there, so that n parts get one each."""
    if n == 1:
        return np.zeros(1, np.int32)
    tries = spark.range(int(n * (math.log(n) + 12))).select(F.col("id").cast("int").alias("key"))
    found = tries.groupBy(F.pmod(F.hash("key"), F.lit(n)).alias("part")).agg(F.min("key").alias("key")).collect()  # n rows
    out = np.arange(n, dtype=np.int32)  # a part without a key of its own, if ever, shares a partition
    for r in found:
        out[r.part] = r.key
    return out


def write_token_files(docs: DataFrame, tokenizer: str, folder: str | None = None, end_id: int | None = 0, file_bytes: int | None = None) -> DataFrame:
    """Encodes docs (doc_id, text) and writes the files; returns one row a file: part, path, n_docs, n_tokens, base.

    Parts are ranges of doc_id, cut by a sketch of the ids, so only the packed ids are shuffled, and each part has a task
    of its own. base: the ids in all files before.
    """
    spark = docs.sparkSession
    folder = folder or shared_dir(spark)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    n_bytes = total_bytes(rows)
    file_bytes = file_bytes or min(max(LEAST_FILE, 100 * math.isqrt(n_bytes)), MOST_FILE)
    n = parts_for(n_bytes, 2 * file_bytes)
    cuts = sorted(set(rows.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 20 * n)).first()[0] or [])) if n > 1 else []
    cuts, keys = np.array(cuts, np.int64), _even_keys(spark, len(cuts) + 1)
    kind = encoder_kind(tokenizer)

    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids_of = encoder(tokenizer)
        end = b"" if end_id is None else np.array([end_id], ids_of.kind).tobytes()
        for b in batches:
            for at in range(0, len(b), 256):
                c = b.iloc[at : at + 256]
                part = np.searchsorted(cuts, c["doc_id"].to_numpy(), side="left").astype(np.int32)
                yield pd.DataFrame({"key": keys[part], "part": part, "doc_id": c["doc_id"], "ids": [ids_of(t) + end for t in c["text"]]})

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fs, top = filesystem(folder)
        fs.create_dir(top, recursive=True)
        bits, out, state = bits_for(encoder(tokenizer).size), [], {}

        def finish() -> None:
            if state:
                state["writer"].close()
                state["sink"].close()
                fs.move(state["tmp"], state["path"])
                out.append((state["part"], state["path"], len(state["writer"].docs), state["writer"].total))
                state.clear()

        for b in batches:
            for p, d, ids in zip(b["part"], b["doc_id"], b["ids"], strict=True):
                if state.get("part") != p:
                    finish()
                    tmp = f"{top}/.{uuid.uuid4().hex}"
                    sink = fs.open_output_stream(tmp)
                    state.update(part=p, tmp=tmp, path=f"{top}/part-{p:06d}.tokens", sink=sink, writer=Writer(sink, bits))
                state["writer"].add(d, np.frombuffer(ids, kind).astype(np.uint32))
        finish()
        yield pd.DataFrame(out, columns=["part", "path", "n_docs", "n_tokens"]).astype({"part": "int32", "n_docs": "int64", "n_tokens": "int64"})

    known = rows.select(F.coalesce("doc_id", F.lit(-(1 << 63))).alias("doc_id"), "text")
    encoded = known.mapInPandas(encode, "key int, part int, doc_id long, ids binary")
    dealt = encoded.repartition(len(keys), "key").sortWithinPartitions("part", "doc_id")
    files = sorted(dealt.mapInPandas(write, "part int, path string, n_docs long, n_tokens long").collect())
    base, table = 0, []
    for p, path, n_docs, n_tokens in files:  # one row a file
        table.append((p, path, n_docs, n_tokens, base))
        base += n_tokens
    return spark.createDataFrame(table, "part int, path string, n_docs long, n_tokens long, base long")


def encoder_kind(tokenizer: str) -> str:
    return encoder(tokenizer).kind


def read_token_files(files: DataFrame, folder: str | None = None) -> DataFrame:
    """One row a document of the files that write_token_files lists: doc_id, start, n_tokens, ids_crc32, ids_bytes long."""

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyarrow import fs as arrow_fs

        fs = arrow_fs.LocalFileSystem() if folder is None else filesystem(folder)[0]
        for b in batches:
            for path, base in zip(b["path"], b["base"], strict=True):
                with fs.open_input_file(path) as f:
                    r = Reader(f)
                    for at in range(0, r.n_docs, 1024):
                        span = r.docs[at : at + 1024].astype(np.int64)
                        ids = r.ids(int(span[0, 1]), int(span[-1, 1] + span[-1, 2] - span[0, 1])).astype("<u4")
                        cuts = span[:, 1] - span[0, 1]
                        crc = [zlib.crc32(ids[s : s + n].data) for s, n in zip(cuts, span[:, 2], strict=True)]
                        yield pd.DataFrame({"doc_id": span[:, 0], "start": span[:, 1] + base, "n_tokens": span[:, 2], "ids_crc32": np.array(crc, np.int64)})

    n = max(1, files.count())
    return files.select("path", "base").repartition(n, "path").mapInPandas(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def query(spark, sf_dir: str) -> DataFrame:
    from probagg import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    folder = shared_dir(spark)
    return read_token_files(write_token_files(docs, _tokenizer_assets.path("byte_bpe_50k.json"), folder), folder)
