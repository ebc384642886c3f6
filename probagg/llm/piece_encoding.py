"""SentencePiece ids by a table of distinct marked words.

No piece of the model has a white-space marker after another character, so a marked text falls into chunks (markers,
then other characters) that are segmented apart. So
 1. texts are dealt out in shards of some megabytes, packed;
 2. a shard sends its distinct chunks, sorted and packed, to buckets by a hash of the chunk;
 3. a bucket has each of its distinct chunks segmented once by the library: these are the table's rows; it sends each
    shard the ids of that shard's chunks, in their order;
 4. a shard cuts its texts again and joins ids back by position.
What moves are texts twice, and each shard's distinct chunks and their ids, all compressed. A chunk of nearly all texts
is one entry a shard, whatever its number of occurrences. That chunks are apart is decided from the model's vocabulary,
not assumed: with a piece that crosses a marker, whole texts go to the library in one pass.

Nulls: a null or empty text has no ids; rows with a null doc_id are encoded like any other. Repeated rows come back as
often as they came. Texts of any length are taken whole, and a long text without blanks is one chunk. Columns other
than doc_id and text are ignored. An empty table gives an empty one. There are no ties: ids are the library's.
"""

from __future__ import annotations

import functools
import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import pack_texts, packed, parts_for, shard_texts, text_or_empty, total_bytes, unpacked

MARK = "▁"
#: Bytes of text that a shard is made for: the square root of the input times 100, within these bounds.
SHARD_BYTES, MOST_BYTES = 16 << 20, 128 << 20
SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


class Pieces:
    """The library with a model, and how it treats a chunk."""

    def __init__(self, model: str):
        import sentencepiece

        self.lib = sentencepiece.SentencePieceProcessor(model_file=model)
        size = self.lib.get_piece_size()
        self.separable = not any(re.search(f"[^{MARK}]{MARK}", self.lib.id_to_piece(i)) for i in range(size)) and self._plain()
        self.mark = np.array([self.lib.piece_to_id(MARK)], "<i4").tobytes()
        self.names = [str(i) for i in range(size)]
        self.kind = "<u2" if size <= 1 << 16 else "<u4"
        self.chunks = re.compile(f"{MARK}+[^{MARK}]*").findall

    def _plain(self) -> bool:
        """Whether the model keeps the text as it is, but for a marker put first."""
        return self.lib.decode(self.lib.encode(" a  b\tc ")) == " a  b\tc " and self.lib.encode("a b", out_type=str)[0][:1] == MARK

    def chunk(self, rest: str) -> bytes:
        """The ids of a chunk, given without its first marker; the library puts that first, but not before nothing."""
        return np.array(self.lib.encode(rest.replace(MARK, " ")), "<i4").tobytes() if rest else self.mark

    def cut(self, text: str) -> list[str]:
        """The chunks of a text, each without its first marker."""
        if not text:
            return []
        if "  " in text or MARK in text:
            return [c[1:] for c in self.chunks(MARK + text.replace(" ", MARK))]
        words = text.split(" ")
        if not words[0]:  # a first blank: two markers before the next word
            words[:2] = [f"{MARK}{words[1]}"]
        return words

    def row(self, ids: list[int], with_ids: bool) -> tuple:
        joined = ",".join(map(self.names.__getitem__, ids))
        out = (len(ids), hashlib.sha256(joined.encode()).hexdigest(), hashlib.sha256(self.lib.decode(ids).encode() if ids else b"").hexdigest())
        return (*out, np.array(ids, np.int32)) if with_ids else out


@functools.cache
def pieces(model: str) -> Pieces:
    return Pieces(model)


def _frame(rows: list[tuple], doc_ids, with_ids: bool) -> pd.DataFrame:
    out = pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256", *["piece_ids"] * with_ids])
    out.insert(0, "doc_id", doc_ids)
    return out


def _by_bucket(texts: list[bytes], own: Pieces, buckets: int) -> list[tuple[int, list[bytes]]]:
    """The distinct chunks of a shard's texts, sorted, by bucket."""
    import xxhash

    found: set[str] = set()
    for t in texts:
        found.update(own.cut(t.decode("utf-8", "surrogatepass")))
    out: dict[int, list[bytes]] = {}
    for c in found:
        c = c.encode("utf-8", "surrogatepass")
        out.setdefault(xxhash.xxh64_intdigest(c) % buckets, []).append(c)
    return [(b, sorted(out[b])) for b in sorted(out)]


def _slices(data: bytes, sizes: np.ndarray) -> list[bytes]:
    ends = np.cumsum(sizes).tolist()
    return [data[e - n : e] for e, n in zip(ends, sizes.tolist(), strict=True)]


def _chunks(model: str, buckets: int):
    """2: for each bucket a shard's distinct chunks."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        texts = [t[1:] for t in shard_texts(group)[1]]
        shard, by = group["shard"].iloc[0], _by_bucket(texts, pieces(model), buckets)
        out = [(b, shard, packed([np.array([len(c) for c in cs], "<u4"), np.frombuffer(b"".join(cs), np.uint8)])) for b, cs in by]
        return pd.DataFrame(out, columns=["bucket", "shard", "chunks"]).astype({"bucket": "int32", "shard": "int32"})

    return run


def segment(model: str):
    """3: a bucket's table, each distinct chunk segmented once; for each shard the ids of its chunks."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        own, table, out = pieces(model), {}, []
        for shard, data in zip(group["shard"], group["chunks"], strict=True):
            sizes, joined = unpacked(data, ["<u4", "u1"])
            mine = _slices(joined.tobytes(), sizes)
            for c in mine:
                if c not in table:
                    table[c] = own.chunk(c.decode("utf-8", "surrogatepass"))
            ids = [table[c] for c in mine]
            flat = np.frombuffer(b"".join(ids), "<i4").astype(own.kind)
            out.append((shard, group["bucket"].iloc[0], packed([np.array([len(x) // 4 for x in ids], "<u4"), flat])))
        return pd.DataFrame(out, columns=["shard", "bucket", "ids"]).astype({"bucket": "int32", "shard": "int32"})

    return run


def encode_pieces(docs: DataFrame, model: str, ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, and with `ids` also piece_ids array<int>, of docs (doc_id, text)."""
    schema = SCHEMA + ", piece_ids array<int>" * ids
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    if not pieces(model).separable:

        def whole(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            own = pieces(model)
            for b in batches:
                for at in range(0, len(b), 512):
                    c = b.iloc[at : at + 512]
                    yield _frame([own.row(own.lib.encode(t) if t else [], ids) for t in c["text"]], c["doc_id"].to_numpy(), ids)

        return rows.mapInPandas(whole, schema)
    n_bytes = total_bytes(rows)
    each = min(max(SHARD_BYTES, 100 * math.isqrt(n_bytes)), MOST_BYTES)
    shards = buckets = parts_for(n_bytes, each // 3 if ids else each)  # a shard's ids are a frame in memory, too
    # a letter before each text says whether it has a doc_id
    numbered = rows.select(
        F.coalesce("doc_id", F.lit(0)).alias("doc_id"), F.pmod(F.xxhash64("doc_id", "text"), F.lit(shards)).cast("int").alias("shard"),
        F.concat(F.when(F.col("doc_id").isNull(), "-").otherwise("+"), "text").alias("text"),
    )

    def encode(texts: pd.DataFrame, found: pd.DataFrame) -> pd.DataFrame:
        own = pieces(model)
        doc_ids, marked = shard_texts(texts)
        bodies = [t[1:] for t in marked]
        of = {b: unpacked(data, ["<u4", own.kind]) for b, data in zip(found["bucket"], found["ids"], strict=True)}
        table: dict[str, bytes] = {}
        for b, cs in _by_bucket(bodies, own, buckets):
            counts, ids_ = of[b]
            table.update(zip((c.decode("utf-8", "surrogatepass") for c in cs), _slices(ids_.astype("<i4").tobytes(), counts.astype(np.int64) * 4), strict=True))
        out = [own.row(np.frombuffer(b"".join(map(table.__getitem__, own.cut(t.decode("utf-8", "surrogatepass")))), "<i4").tolist(), ids) for t in bodies]
        return _frame(out, pd.array([d if t[:1] == b"+" else None for d, t in zip(doc_ids.tolist(), marked, strict=True)], dtype="Int64"), ids)

    dealt = numbered.mapInPandas(pack_texts, "shard int, texts binary")
    sent = dealt.groupBy("shard").applyInPandas(_chunks(model, buckets), "bucket int, shard int, chunks binary")
    found = sent.groupBy("bucket").applyInPandas(segment(model), "shard int, bucket int, ids binary")
    return dealt.groupBy("shard").cogroup(found.groupBy("shard")).applyInPandas(encode, schema)


def query(spark, sf_dir: str) -> DataFrame:
    from probagg import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return encode_pieces(docs, _tokenizer_assets.path("piece_bpe_32k.model"), ids=False)
