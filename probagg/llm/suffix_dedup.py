"""Suffix-array dedup: maximal repeats as intervals of common prefixes, found over all documents' bytes.

Local core. `enhanced_suffix_array` sorts suffixes and takes the common prefixes of neighbours; `prefix_intervals` scans
them with a stack and yields the nodes of the interval tree; `repeats` keeps those whose occurrences differ in the byte
on their left (an occurrence at a string's start counts as different), which are the maximal repeats, each with all of
its occurrences.

Over documents. Every string of `least` bytes has a minimizer: of its GRAM-byte grams the one with the least hash, and
as its key that gram with the bytes on one side of it that still lie within the string. Neighbouring strings with one
minimizer and side make a window (k-mer counting's way of dealing out a sequence), and equal strings lie in windows
with equal keys. So
 1. keys are counted in buckets; only those in two documents or more go on (a shuffle of 32 bits a window);
 2. windows with such a key go to its bucket, each different window once a shard of documents (a shuffle of texts by
    shard, then one of windows);
 3. each bucket drops the starts whose string has no twin in another document, makes the enhanced suffix array of the
    others, and reports per window which stretches repeat one of a smaller doc_id;
 4. shards mark the bytes (a shuffle of texts by shard again) and drop them.
No string is lost: a key depends on the string alone. Counts, hashes and windows are merged per shard before they move,
so a passage in a third of all documents is one entry a shard; what follows or precedes a passage is part of the key,
so a common gram's windows are dealt out by their surroundings. Shards and buckets have 3 to 16 MB of text, growing with
the square root of the input, since each shard has something for each bucket. Texts move compressed.

Nulls: a null text is empty; a null doc_id is the smallest (and equal to the least long, for covering). Documents with equal doc_ids never cover each other. Texts
shorter than `least` bytes are kept whole. Extra columns are ignored. An empty table gives an empty one.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import materialise, pack_texts, packed, parts_for, shard_texts, text_or_empty, text_runs, total_bytes, unpacked

LEAST, GRAM = 50, 16
#: Bytes of text a bucket and a shard are made for, and the most that these grow to.
BUCKET_BYTES, SHARD_BYTES, MOST_BYTES = 3 << 20, 3 << 20, 16 << 20
LOWEST = -(1 << 63)

_RANDOM = np.random.default_rng(20240501).integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_WRAP = 1 << 64


# ---------------------------------------------------------------- the enhanced suffix array


def _words(matrix: np.ndarray) -> np.ndarray:
    """Rows of bytes as big-endian 8-byte numbers, which order as the bytes do."""
    pad = -matrix.shape[1] % 8
    if pad:
        matrix = np.concatenate([matrix, np.zeros((len(matrix), pad), np.uint8)], axis=1)
    return np.ascontiguousarray(matrix).view(">u8").astype(np.uint64)


def enhanced_suffix_array(words: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """words: one row a suffix (zero-padded, as _words gives them); sizes: its bytes. Their order, and the bytes that each shares with the one before."""
    order = np.lexsort([sizes, *(words[:, j] for j in range(words.shape[1] - 1, -1, -1))])
    shared = np.zeros(len(order), np.int64)
    if len(order) > 1:
        open_ = np.arange(1, len(order))
        for j in range(words.shape[1]):
            x = words[order[open_], j] ^ words[order[open_ - 1], j]
            same = x == 0
            top = np.zeros(len(x), np.int64)
            bits = x.copy()
            for s in (32, 16, 8):  # the highest byte that differs
                big = bits >= np.uint64(1) << np.uint64(s)
                top[big] += s // 8
                bits[big] >>= np.uint64(s)
            shared[open_] = np.where(same, 8 * (j + 1), 8 * j + 7 - top)
            open_ = open_[same]
            if not len(open_):
                break
        both = np.minimum(sizes[order[1:]], sizes[order[:-1]])
        shared[1:] = np.minimum(shared[1:], both)
    return order, shared


def prefix_intervals(shared: list[int], least: int) -> Iterator[tuple[int, int, int]]:
    """(length, first, last) of the common-prefix intervals with length >= least, children before parents."""
    stack: list[tuple[int, int]] = []
    for i in range(1, len(shared) + 1):
        now = shared[i] if i < len(shared) else 0
        now = now if now >= least else 0
        first = i - 1
        while stack and stack[-1][0] > now:
            length, first = stack.pop()
            yield length, first, i - 1
        if now and (not stack or stack[-1][0] < now):
            stack.append((now, first))


def repeats(strings: list[bytes], least: int) -> list[tuple[bytes, list[tuple[int, int]]]]:
    """The maximal repeats of `least` bytes or more of a few strings, each with all its occurrences (string, start)."""
    spots = [(i, p) for i, s in enumerate(strings) for p in range(len(s) - least + 1)]
    if len(spots) < 2:
        return []
    width = max(map(len, strings))
    matrix = np.zeros((len(spots), width), np.uint8)
    for row, (i, p) in enumerate(spots):
        matrix[row, : len(strings[i]) - p] = np.frombuffer(strings[i], np.uint8, len(strings[i]) - p, p)
    order, shared = enhanced_suffix_array(_words(matrix), np.array([len(strings[i]) - p for i, p in spots]))
    out = []
    for length, first, last in prefix_intervals(shared.tolist(), least):
        at = [spots[k] for k in order[first : last + 1]]
        left = {strings[i][p - 1] if p else None for i, p in at}
        if len(left) > 1 or None in left:
            i, p = at[0]
            out.append((strings[i][p : p + length], sorted(at)))
    return out


# ---------------------------------------------------------------- windows


class Windows:
    """The windows of a run of documents: data (all bytes), start and size of each, its document, key and own hash.

    A window is a run of neighbouring starts whose strings have one minimizer on the same side (see `_side`). Its key is a
    hash of the minimizer with the bytes next to it that every such string holds. Work goes on in blocks that stay in a
    processor's cache; a run that a block's end cuts is two windows, so the documents' order must be the same whenever
    windows are matched by their own hash (see `_ordered`).
    """

    BLOCK = 1 << 15

    def __init__(self, texts: list[bytes], least: int):
        self.least = least
        self.data = np.frombuffer(b"".join(texts), np.uint8)
        sizes = np.array([len(t) for t in texts], np.int64)
        ends = np.cumsum(sizes)
        self.doc_start = ends - sizes
        n = len(self.data)
        open_ = np.ones(n, bool)  # starts whose string ends within their document
        for a, b in zip(np.maximum(self.doc_start, ends - least + 1).tolist(), ends.tolist(), strict=True):
            open_[a:b] = False
        found = [self._block(at, open_) for at in range(0, max(0, n - least + 1), self.BLOCK)]
        none = np.empty(0, np.int64)
        self.start, self.size, key, own = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (none, none, none, none)
        self.key, self.own = key.astype(np.uint64), own.astype(np.uint64)
        self.doc = np.searchsorted(ends, self.start, side="right")

    def _block(self, at: int, open_: np.ndarray) -> tuple[np.ndarray, ...]:
        """start, size, key and own hash of the windows that start in a block; a context before the block is read with it."""
        least, mask = self.least, np.uint64(0xFFFF)
        n = min(self.BLOCK, len(self.data) - least + 1 - at)
        data = self.data[at : at + n + 2 * least]
        grams = {1: _RANDOM[data]}
        with np.errstate(over="ignore"):
            size = 1
            while 2 * size <= least:
                x = grams[size]
                grams[2 * size] = x[:-size] * np.uint64(pow(_BASE, size, _WRAP)) + x[size:]
                size *= 2
            x = grams[GRAM][: n + least - GRAM]
            x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x & ~mask) | np.arange(len(x), dtype=np.uint64)
            width, span = 1, least - GRAM + 1
            while 2 * width <= span:
                x = np.minimum(x[:-width], x[width:])
                width *= 2
            if width < span:
                x = np.minimum(x[: len(x) - (span - width)], x[span - width :])
            anchor = (x & mask).astype(np.int64)
            place = np.arange(n)
            left, context = _side(least)
            late = anchor - place > left  # the minimizer is in the second half of the string
            kind = 2 * anchor + late
            here = open_[at : at + n]
            apart = kind[1:] != kind[:-1]
            first = here.copy()
            first[1:] &= apart | ~here[:-1]
            last = here.copy()
            last[:-1] &= apart | ~here[1:]
            start, end = np.flatnonzero(first), np.flatnonzero(last)
            late = late[start]
            begin = anchor[start] - np.where(late, context - GRAM, 0)
            big = grams[size]
            step = 1 << (context.bit_length() - 1)
            wide = grams[step]
            key = _mixed(wide[begin] + _mixed(wide[begin + context - step] + late.astype(np.uint64)))
            runs = end - start + least
            own = runs.astype(np.uint64)
            for i in range(-(-(2 * least) // size)):
                own = _mixed(own + big[start + np.minimum(i * size, runs - size)])
        return start + at, runs, key, own

    def rows(self, which: np.ndarray, width: int) -> np.ndarray:
        """The bytes of the given windows, zero-padded to `width`."""
        at = self.start[which][:, None] + np.arange(width)
        inside = np.arange(width) < self.size[which][:, None]
        return np.where(inside, self.data[np.minimum(at, len(self.data) - 1)], 0).astype(np.uint8)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0x94D049BB133111EB)
    return (x ^ (x >> np.uint64(29))) * np.uint64(0xD6E8FEB86659FD93)


def _side(least: int) -> tuple[int, int]:
    """(left, context): a minimizer at most `left` bytes after its string's start has the bytes from it on as context, any
    other one those up to its end; either context is `context` bytes long and lies within the string."""
    left = (least - GRAM) // 2
    return left, min(least - left, GRAM + left + 1)


def string_hashes(data: np.ndarray, least: int, block: int = Windows.BLOCK) -> np.ndarray:
    """A hash of the `least` bytes from every place on, in blocks."""
    out = np.empty(max(0, len(data) - least + 1), np.uint64)
    with np.errstate(over="ignore"):
        for at in range(0, len(out), block):
            x, size, done = _RANDOM[data[at : at + block + least - 1]], 1, 0
            n = min(block, len(out) - at)
            total = np.zeros(n, np.uint64)
            while True:
                if least & size:
                    total = total * np.uint64(pow(_BASE, size, _WRAP)) + x[done : done + n]
                    done += size
                if 2 * size > least:
                    break
                x = x[:-size] * np.uint64(pow(_BASE, size, _WRAP)) + x[size:]
                size *= 2
            out[at : at + n] = _mixed(total)
    return out


def _cut(keys: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """(key, from, to) of the runs of sorted keys."""
    if len(keys):
        new = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        for a, b in zip(new, np.append(new[1:], len(keys)), strict=True):
            yield int(keys[a]), int(a), int(b)


# ---------------------------------------------------------------- stages


def _codes(key: np.ndarray, buckets: int) -> np.ndarray:
    """A key's bucket in the upper half, 32 bits of the rest in the lower one."""
    bucket, rest = key % np.uint64(buckets), key // np.uint64(buckets)
    return bucket << np.uint64(32) | rest & np.uint64(0xFFFFFFFF)


def _hashes(least: int, buckets: int):
    """1a: window keys by bucket, in runs by shard; each once a shard and run, with whether two documents have it."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for shards, ids, texts in text_runs(batches):
            by = sorted(range(len(ids)), key=lambda i: (shards[i], ids[i]))
            w = Windows([texts[i] for i in by], least)
            if not len(w.start):
                continue
            shards, ids = np.array(shards, np.int32)[by], np.array(ids, np.int64)[by]
            code = _codes(w.key, buckets)
            order = np.argsort(code, kind="stable")  # documents are in order of shard and doc_id already
            c, at = code[order], w.doc[order]
            s, d = shards[at], ids[at]
            first = np.flatnonzero(np.concatenate([[True], (c[1:] != c[:-1]) | (s[1:] != s[:-1])]))
            last = np.append(first[1:], len(c)) - 1
            several, c, s = d[first] != d[last], c[first], s[first]
            found = [(bucket, packed([c[i:j].astype("<u4"), s[i:j], several[i:j]])) for bucket, i, j in _cut(c >> np.uint64(32))]
            yield pd.DataFrame(found, columns=["bucket", "data"])

    return run


def _repeated(group: pd.DataFrame) -> pd.DataFrame:
    """1b: the keys that two documents have, for each shard that has them."""
    parts = [unpacked(x, ["<u4", "<i4", "?"]) for x in group["data"]]
    c, s, m = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(c, kind="stable")
    c, s, m = c[order], s[order], m[order]
    first = np.flatnonzero(np.concatenate([[True], c[1:] != c[:-1]]))
    counts = np.diff(np.append(first, len(c)))
    # two entries of one key may be one document's only if its row came twice; then a later stage finds nothing
    keep = np.repeat(np.logical_or.reduceat(m, first) | (counts > 1), counts)
    c, s = c[keep], s[keep]
    order = np.lexsort((c, s))
    c, s = c[order], s[order]
    bucket = np.array([group["bucket"].iloc[0]], "<u8")
    out = [(shard, packed([bucket, np.unique(c[i:j])])) for shard, i, j in _cut(s)]
    return pd.DataFrame(out, columns=["shard", "data"]).astype({"shard": "int32"})


def _ordered(docs: pd.DataFrame) -> tuple[np.ndarray, list[bytes]]:
    """A shard's ids and texts in an order of their own, whatever order they arrive in: blocks cut the same windows in both passes."""
    ids, texts = shard_texts(docs)
    by = sorted(range(len(ids)), key=lambda i: (ids[i], texts[i]))
    return ids[by], [texts[i] for i in by]


def _candidates(least: int, buckets: int):
    """2: a shard's different windows whose key two documents have, by bucket, with the least and largest doc_id."""

    def run(docs: pd.DataFrame, marks: pd.DataFrame) -> pd.DataFrame:
        empty = pd.DataFrame({"bucket": pd.Series([], dtype="int32"), "data": pd.Series([], dtype=object)})
        if not len(docs) or not len(marks):
            return empty
        ids, texts = _ordered(docs)
        w = Windows(texts, least)
        parts = [unpacked(x, ["<u8", "<u4"]) for x in marks["data"]]
        wanted = np.sort(np.concatenate([bucket[0] << np.uint64(32) | c.astype(np.uint64) for bucket, c in parts]))
        code = _codes(w.key, buckets)
        pick = np.flatnonzero(wanted[np.minimum(np.searchsorted(wanted, code), len(wanted) - 1)] == code)
        if not len(pick):
            return empty
        own, doc, bucket = w.own[pick], ids[w.doc[pick]], code[pick] >> np.uint64(32)
        order = np.lexsort((doc, own, bucket))
        pick, own, doc, bucket = pick[order], own[order], doc[order], bucket[order]
        at = np.flatnonzero(np.concatenate([[True], (own[1:] != own[:-1]) | (bucket[1:] != bucket[:-1])]))
        low, high = doc[at], doc[np.append(at[1:], len(own)) - 1]
        pick, own, size = pick[at], own[at], w.size[pick[at]].astype("<i4")
        rows = w.rows(pick, int(size.max()))
        data = rows[np.arange(rows.shape[1]) < size[:, None]]
        cut = np.concatenate([[0], np.cumsum(size, dtype=np.int64)])
        shard = np.array([docs["shard"].iloc[0]], "<i4")
        out = [(b, packed([own[i:j], size[i:j], low[i:j], high[i:j], np.repeat(shard, j - i), data[cut[i] : cut[j]]])) for b, i, j in _cut(bucket[at])]
        return pd.DataFrame(out, columns=["bucket", "data"]).astype({"bucket": "int32"})

    return run


def _each_start(size: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """(window, offset) of every string of `least` bytes in windows of the given sizes."""
    counts = (size - least + 1).astype(np.int64)
    window = np.repeat(np.arange(len(size)), counts)
    return window, np.arange(len(window)) - np.repeat(np.cumsum(counts) - counts, counts)


def _covers(least: int):
    """3: the interval tree of a bucket's windows; for each shard's windows (own hash, offset, length, least doc_id) that repeat."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        none = pd.DataFrame({"shard": pd.Series([], dtype="int32"), "data": pd.Series([], dtype=object)})
        parts = [unpacked(x, ["<u8", "<i4", "<i8", "<i8", "<i4", "u1"]) for x in group["data"]]
        own, size, low, high, shard, data = (np.concatenate(x) for x in zip(*parts, strict=True))
        start = np.cumsum(size, dtype=np.int64) - size
        # one entry for each different window
        order = np.lexsort((low, own))
        at = np.flatnonzero(np.concatenate([[True], own[order][1:] != own[order][:-1]]))
        one = order[at]
        least_doc, largest = low[one], np.maximum.reduceat(high[order], at)
        # Classes of starts whose strings have one hash. A start without a twin in another document repeats nothing; and
        # where all twins have the same byte on their left, the class of the starts before says the same and more. All
        # starts of such classes go before anything is sorted by its bytes.
        window, offset = _each_start(size[one], least)
        place = start[one][window] + offset
        code = string_hashes(data, least)[place]
        by = np.argsort(code)
        code = code[by]
        head = np.flatnonzero(np.concatenate([[True], code[1:] != code[:-1]]))
        lo, hi = np.minimum.reduceat(least_doc[window[by]], head), np.maximum.reduceat(largest[window[by]], head)
        left = np.where(offset > 0, data[place - 1].astype(np.int16), np.int16(-1))
        left_by = left[by]
        small = np.minimum.reduceat(left_by, head)
        keep = (lo != hi) & ((small < 0) | (small != np.maximum.reduceat(left_by, head)))
        pick = by[np.repeat(keep, np.diff(np.append(head, len(by))))]
        if not len(pick):
            return none
        window, offset, place, left = window[pick], offset[pick], place[pick], left[pick]
        rest = size[one][window] - offset
        width = -(-int(rest.max()) // 8) * 8
        padded = np.concatenate([data, np.zeros(width, np.uint8)])
        suffixes = np.lib.stride_tricks.sliding_window_view(padded, width)[place]
        suffixes[np.arange(width) >= rest[:, None]] = 0
        order_s, shared = enhanced_suffix_array(_words(suffixes), rest)
        del suffixes
        # spans of the suffix array: first, end, length, least doc_id
        w_s = window[order_s]
        docs = least_doc[w_s]
        head = np.flatnonzero(shared < least)
        tail = np.append(head[1:], len(order_s))
        found: list[tuple[int, int, int, int]] = []
        depths, lefts, firsts = shared.tolist(), left[order_s].tolist(), docs.tolist()
        many = tail - head > 1
        for a, b in zip(head[many].tolist(), tail[many].tolist(), strict=True):
            depth = depths[a:b]
            depth[0] = 0
            for length, i, j in prefix_intervals(depth, least):
                part = lefts[a + i : a + j + 1]
                if min(part) < 0 or min(part) != max(part):
                    found.append((a + i, a + j + 1, length, min(firsts[a + i : a + j + 1])))
        # a window that several documents have repeats as far as it goes, though it is one entry here
        alone = np.flatnonzero(docs != largest[w_s])
        spans = np.concatenate([np.array(found, np.int64).reshape(-1, 4), np.stack([alone, alone + 1, rest[order_s][alone], docs[alone]], axis=1)])
        if not len(spans):
            return none
        counts = spans[:, 1] - spans[:, 0]
        inner = np.repeat(spans[:, 0], counts) + np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
        which, off = w_s[inner], offset[order_s[inner]]
        length, doc = np.repeat(spans[:, 2], counts), np.repeat(spans[:, 3], counts)
        # back to the shards' entries
        copies = np.diff(np.append(at, len(own)))
        times = copies[which]
        entry = order[np.repeat(at[which], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)]
        off, length, doc = np.repeat(off, times), np.repeat(length, times), np.repeat(doc, times)
        keep = high[entry] > doc
        entry, off, length, doc = entry[keep], off[keep].astype("<i4"), length[keep].astype("<i4"), doc[keep]
        by = np.lexsort((off, own[entry], shard[entry]))
        entry, off, length, doc = entry[by], off[by], length[by], doc[by]
        own = own[entry]
        out = [(s, packed([own[i:j], off[i:j], length[i:j], doc[i:j]])) for s, i, j in _cut(shard[entry])]
        return pd.DataFrame(out, columns=["shard", "data"]).astype({"shard": "int32"})

    return run


def _remove(least: int, texts_too: bool, shards: int):
    """4: each document of a shard without its covered bytes; shards from `shards` on have the documents without a doc_id."""
    columns = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", *["kept"] * texts_too]

    def run(docs: pd.DataFrame, covers: pd.DataFrame) -> pd.DataFrame:
        if not len(docs):
            return pd.DataFrame({c: [] for c in columns})
        ids, texts = _ordered(docs)
        sizes = np.array([len(t) for t in texts], np.int64)
        marks = np.zeros(int(sizes.sum()) + 1, np.int64)
        w = Windows(texts, least)
        if len(covers) and len(w.start):
            own, off, length, doc = (np.concatenate(x) for x in zip(*(unpacked(x, ["<u8", "<i4", "<i4", "<i8"]) for x in covers["data"]), strict=True))
            order = np.argsort(own, kind="stable")
            own, off, length, doc = own[order], off[order], length[order], doc[order]
            mine = w.own
            a, b = np.searchsorted(own, mine, side="left"), np.searchsorted(own, mine, side="right")
            hit = np.flatnonzero(b > a)
            many = (b - a)[hit]
            entry = np.repeat(a[hit], many) + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
            at = np.repeat(hit, many)
            keep = ids[w.doc[at]] > doc[entry]
            at, entry = at[keep], entry[keep]
            begin = w.start[at] + off[entry]
            np.add.at(marks, begin, 1)
            np.add.at(marks, begin + length[entry], -1)
        gone = np.cumsum(marks)[:-1] > 0
        data, unnamed = w.data, docs["shard"].iloc[0] >= shards
        out, at = [], 0
        for d, n, t in zip(ids.tolist(), sizes.tolist(), texts, strict=True):
            g = gone[at : at + n]
            removed = int(g.sum())
            kept = data[at : at + n][~g].tobytes() if removed else t
            spans = int(g[0]) + int(np.count_nonzero(g[1:] & ~g[:-1])) if removed else 0
            row = (None if unnamed else d, n, removed, spans, hashlib.sha256(kept).hexdigest())
            out.append((*row, kept) if texts_too else row)
            at += n
        return pd.DataFrame(out, columns=columns).astype({"doc_id": "Int64"})

    return run


def dedup_suffixes(docs: DataFrame, text: str = "text", least: int = LEAST, texts_too: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept binary with texts_too); one row for each row of docs.

    A byte goes if it lies in a string of `least` bytes that also starts in a document with a smaller doc_id.
    """
    if least < GRAM + 2:
        raise ValueError(f"least must be {GRAM + 2} or more")
    n_bytes = total_bytes(docs, text)
    # a shard has something for each bucket, so both grow with the square root of the input, within bounds
    grown = 32 * math.isqrt(n_bytes)
    buckets, shards = (parts_for(n_bytes, min(max(x, grown), MOST_BYTES)) for x in (BUCKET_BYTES, SHARD_BYTES))
    doc_id, content = F.col("doc_id").cast("long"), text_or_empty(text).cast("binary")
    named = F.pmod(F.xxhash64(doc_id), F.lit(shards))
    rows = docs.select(
        F.coalesce(doc_id, F.lit(LOWEST)).alias("doc_id"),
        F.when(doc_id.isNotNull(), named).otherwise(shards + F.pmod(F.xxhash64(content), F.lit(shards))).cast("int").alias("shard"),
        content.alias("text"),
    )
    hashes = rows.mapInPandas(_hashes(least, buckets), "bucket int, data binary")
    marks = materialise(hashes.groupBy("bucket").applyInPandas(_repeated, "shard int, data binary"))
    dealt = rows.mapInPandas(pack_texts, "shard int, texts binary")
    windows = dealt.groupBy("shard").cogroup(marks.groupBy("shard")).applyInPandas(_candidates(least, buckets), "bucket int, data binary")
    covers = materialise(windows.groupBy("bucket").applyInPandas(_covers(least), "shard int, data binary"))
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * texts_too
    return dealt.groupBy("shard").cogroup(covers.groupBy("shard")).applyInPandas(_remove(least, texts_too, shards), schema)


def query(spark, sf_dir: str) -> DataFrame:
    return dedup_suffixes(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
