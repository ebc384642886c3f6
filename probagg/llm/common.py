"""What the corpus operators share: the shared folder, input sizes, bounded tables of words."""

from __future__ import annotations

import functools
from collections.abc import Iterator
from urllib.parse import urlparse

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from probagg.sources.shared import materialise, shared_dir  # noqa: F401

#: The white space of the word pattern [^\x20\x09-\x0D]+.
BLANK = "\\x20\\x09-\\x0D"


def filesystem(uri: str):
    """pyarrow's file system and path for a URI (file, hdfs, s3, gs)."""
    from pyarrow import fs

    if urlparse(uri).scheme in ("", "file"):
        return fs.LocalFileSystem(), urlparse(uri).path
    return fs.FileSystem.from_uri(uri)


def total_bytes(docs: DataFrame, text: str = "text") -> int:
    """Bytes of all texts; one aggregate over one column."""
    return docs.agg(F.sum(F.octet_length(text))).first()[0] or 0


def parts_for(n_bytes: int, each: int, least: int = 1) -> int:
    """How many parts of about `each` bytes: grows with the input."""
    return max(least, -(-n_bytes // each))


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


class BoundedTable(dict):
    """A word's value, computed once; at most `limit` entries are kept, later ones are computed each time."""

    def __init__(self, compute, limit: int):
        super().__init__()
        self.compute, self.limit = compute, limit

    def __missing__(self, key):
        value = self.compute(key)
        if len(self) < self.limit:
            self[key] = value
        return value


# ---------------------------------------------------------------- texts in shards, packed


@functools.cache
def _zstd():
    import zstandard

    return zstandard.ZstdCompressor(level=1), zstandard.ZstdDecompressor()


def packed(kinds: list[np.ndarray]) -> bytes:
    head = np.array([len(kinds), *(a.nbytes for a in kinds)], "<i8").tobytes()
    return _zstd()[0].compress(head + b"".join([a.tobytes() for a in kinds]))


def unpacked(data: bytes, kinds: list[str]) -> list[np.ndarray]:
    raw = _zstd()[1].decompress(data)
    head = np.frombuffer(raw, "<i8", 1 + len(kinds))
    out, at = [], 8 * len(head)
    for kind, n in zip(kinds, head[1:], strict=True):
        out.append(np.frombuffer(raw, kind, int(n) // np.dtype(kind).itemsize, at))
        at += int(n)
    return out


def text_runs(batches: Iterator[pd.DataFrame], most: int = 4 << 20) -> Iterator[tuple[list[int], list[int], list[bytes]]]:
    """Runs of (shards, doc_ids, texts) of about `most` bytes."""
    shards, ids, texts, held = [], [], [], 0
    for b in batches:
        for s, d, t in zip(b["shard"], b["doc_id"], b["text"], strict=True):
            t = t if isinstance(t, bytes) else t.encode("utf-8", "surrogatepass")
            shards.append(s)
            ids.append(d)
            texts.append(t)
            held += len(t)
            if held >= most:
                yield shards, ids, texts
                shards, ids, texts, held = [], [], [], 0
    if ids:
        yield shards, ids, texts


def pack_texts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Documents of a task by shard, compressed."""
    for shards, ids, texts in text_runs(batches, 32 << 20):
        by: dict[int, list[int]] = {}
        for i, s in enumerate(shards):
            by.setdefault(s, []).append(i)
        out = []
        for s, rows in by.items():
            joined = np.frombuffer(b"".join([texts[i] for i in rows]), np.uint8)
            out.append((s, packed([np.array([ids[i] for i in rows], "<i8"), np.array([len(texts[i]) for i in rows], "<i8"), joined])))
        yield pd.DataFrame(out, columns=["shard", "texts"]).astype({"shard": "int32"})


def shard_texts(group: pd.DataFrame) -> tuple[np.ndarray, list[bytes]]:
    """The ids and texts of a shard, as pack_texts packed them."""
    ids, texts = [], []
    for x in group["texts"]:
        i, sizes, data = unpacked(x, ["<i8", "<i8", "u1"])
        ids.append(i)
        raw, ends = data.tobytes(), np.cumsum(sizes)
        texts += [raw[e - n : e] for e, n in zip(ends.tolist(), sizes.tolist(), strict=True)]
    return np.concatenate(ids), texts
