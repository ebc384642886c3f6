"""SimHash near-dedup with covering locality-sensitive hashing.

A fingerprint's bit is 1 if over half of the text's shingle hashes have it. For a radius r every bit place gets a
nonzero vector of r + 1 bits, and every nonzero vector v a mask of the places whose product with v is odd: 2^(r+1) - 1
tables. The places in which two fingerprints of distance r or less differ span at most r dimensions, so some v is
orthogonal to all of them: under that mask both agree, and every pair within the radius meets in some table.

Buckets of more than LIMIT distinct fingerprints are not compared in one task: each is divided by the same construction
on the places that its mask left out, again and again; what remains then is at most 2^12 fingerprints, by the count of
free places. So all pairs within the radius are found at any bucket size, and a bucket yields no more links than it has
fingerprints (one less for each group connected inside of it).

Nulls: a null text is an empty one, without words: fingerprint zero, linked like any other. Rows with equal doc_ids and
texts come back as often as they came. A null doc_id is kept and never a component's name unless it is alone. Extra
columns are ignored. An empty table gives an empty one. Fingerprints of all documents never reach the driver.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import materialise, packed, parts_for, text_or_empty, total_bytes, unpacked
from probagg.llm.components import components

BITS, LIMIT = 64, 4096
SEED = 42


# ---------------------------------------------------------------- fingerprints


def shingle_hashes(text: str, words: int, seed: int = SEED) -> list[int]:
    """XXH64 of every shingle of `words` words, lower-cased in ASCII; of the whole sequence if it is shorter."""
    import xxhash

    parts = text.encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return []
    joined = b" ".join(parts)
    if len(parts) <= words:
        return [xxhash.xxh64_intdigest(joined, seed)]
    ends = np.cumsum([len(p) + 1 for p in parts]) - 1
    starts = [0, *(ends[: len(parts) - words] + 1).tolist()]
    digest = xxhash.xxh64_intdigest
    return [digest(joined[a:b], seed) for a, b in zip(starts, ends[words - 1 :].tolist(), strict=True)]


def majority(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The fingerprint (uint64) of each run of counts[i] hashes; zero for an empty run."""
    out = np.zeros(len(counts), np.uint64)
    full = np.flatnonzero(counts)
    if len(full):
        bits = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        starts = np.concatenate([[0], np.cumsum(counts[full])[:-1]])
        ones = np.add.reduceat(bits, starts, axis=0, dtype=np.int32)
        out[full] = np.packbits(2 * ones > counts[full][:, None], axis=1, bitorder="little").view("<u8").ravel()
    return out


def _batched(texts, words: int, most: int = 100_000) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, hashes, counts) of runs of rows with about `most` hashes."""
    hashes, counts, first = [], [], 0
    for i, t in enumerate(texts):
        h = shingle_hashes(t, words)
        hashes += h
        counts.append(len(h))
        if len(hashes) >= most:
            yield first, np.array(hashes, np.uint64), np.array(counts)
            hashes, counts, first = [], [], i + 1
    if counts:
        yield first, np.array(hashes, np.uint64), np.array(counts)


def fingerprints(docs: DataFrame, words: int) -> DataFrame:
    """doc_id, fp (the 64 bits as a long)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for first, hashes, counts in _batched(b["text"], words):
                ids = b["doc_id"].iloc[first : first + len(counts)]
                yield pd.DataFrame({"doc_id": ids.to_numpy(), "fp": majority(hashes, counts).view(np.int64)}).astype({"doc_id": ids.dtype})

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    return rows.mapInPandas(run, "doc_id long, fp long")


# ---------------------------------------------------------------- covering masks


def covering(places: tuple[int, ...], radius: int) -> list[int]:
    """Masks over the given bit places, such that any `radius` of them are all left out by one mask."""
    top = (1 << (radius + 1)) - 1
    return [sum(1 << p for i, p in enumerate(places) if bin((i % top + 1) & v).count("1") % 2) for v in range(1, top + 1)]


@functools.cache
def mask_levels(radius: int, limit_bits: int = 12) -> list[list[tuple[int, int]]]:
    """By level, (parent's number in the level above, mask); the last one's masks leave out at most limit_bits places."""
    levels = [[(0, m) for m in covering(tuple(range(BITS)), radius)]]
    while max(BITS - bin(m).count("1") for _, m in levels[-1]) > limit_bits:
        below = []
        for number, (_, m) in enumerate(levels[-1]):
            free = tuple(p for p in range(BITS) if not m >> p & 1)
            below += [(number, m | more) for more in covering(free, radius)]
        levels.append(below)
    return levels


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _close(fps: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """(a, b) for a spanning forest of the links within `radius` among distinct fingerprints."""
    n = len(fps)
    root = np.arange(n)

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    step = max(1, 2_000_000 // n)
    for at in range(0, n, step):
        near = np.bitwise_count(fps[at : at + step, None] ^ fps[None, :]) <= radius
        for i, j in zip(*np.nonzero(near), strict=True):
            if i + at < j:
                x, y = find(i + at), find(j)
                if x != y:
                    root[max(x, y)] = min(x, y)
    return [(int(fps[find(i)].view(np.int64)), int(fps[i].view(np.int64))) for i in range(n) if find(i) != i]


def links(nodes: DataFrame, radius: int, limit: int = LIMIT) -> DataFrame:
    """nodes: distinct fp (long). Links (a, b) that connect whatever chains of distance <= radius connect."""

    def compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            found = [x for fps in b["fps"] for x in _close(np.array(fps, np.int64).view(np.uint64), radius)]
            yield pd.DataFrame(found, columns=["a", "b"]).astype("int64")

    out, rows, levels = None, None, mask_levels(radius)
    for depth, level in enumerate(levels):
        if depth == 0:
            table = F.lit([signed(m) for _, m in level])
            rows = nodes.select("fp", F.posexplode(table).alias("t", "m")).select("fp", "t", F.col("fp").bitwiseAND(F.col("m")).alias("key"))
        else:  # a large bucket's rows, each under the masks that extend its own
            below: dict[int, list[tuple[int, int]]] = {}
            for number, (parent, m) in enumerate(level):
                below.setdefault(parent, []).append((number, signed(m)))
            table = F.array(
                *[F.array(*[F.struct(F.lit(n).alias("t"), F.lit(m).alias("m")) for n, m in below[p]]) for p in range(len(levels[depth - 1]))]
            )
            rows = rows.select("fp", F.explode(F.element_at(table, F.col("t") + 1)).alias("x")).select("fp", F.col("x.t").alias("t"), F.col("fp").bitwiseAND(F.col("x.m")).alias("key"))
        sizes = rows.groupBy("t", "key").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
        sized = materialise(rows.join(sizes, ["t", "key"]))
        last = depth == len(levels) - 1
        few = sized if last else sized.filter(F.col("n") <= limit)
        found = few.groupBy("t", "key").agg(F.collect_list("fp").alias("fps")).select("fps").mapInPandas(compare, "a long, b long")
        out = found if out is None else out.unionByName(found)
        rows = sized.filter(F.col("n") > limit).select("fp", "t")
        if last or rows.isEmpty():
            break
    return out


def near_groups(docs: DataFrame, words: int = 3, radius: int = 2, limit: int = LIMIT) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id: the least doc_id that links of distance <= radius reach."""
    prints = materialise(fingerprints(docs, words))
    nodes = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("first")))
    roots = components(links(nodes.select("fp"), radius, limit))
    named = nodes.join(roots, nodes["fp"] == roots["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    least = named.groupBy("root").agg(F.min("first").alias("component_id"))
    by_print = materialise(named.join(least, "root").select("fp", "component_id"))
    return prints.join(by_print, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


# ---------------------------------------------------------------- one document of each group

#: Shingles that the order puts last, at most, and in how many texts of a part of all they are.
FREQUENT, OFTEN, PART = 50_000, 3, 16
#: Cells of a histogram of a set's hashes.
CELLS = 256
#: Members of a bucket whose pairs are listed one by one; of a larger bucket's part, the most members and hashes of their sets.
FEW, MEMBERS, HASHES = 64, 2048, 1 << 19
SIMILARITY = 0.8


def shingle_set(text: str, words: int) -> np.ndarray:
    """The text's different shingle hashes (uint64), ascending."""
    return np.unique(np.array(shingle_hashes(text, words), np.uint64))


def _frequent(rows: DataFrame, words: int) -> np.ndarray:
    """Hashes that many texts have, from every PART-th text; for the order of shingles only, so any set will do."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for t in b["text"]:
                yield pd.DataFrame({"h": shingle_set(t, words).view(np.int64)})

    part = rows.filter(F.pmod(F.xxhash64("c"), F.lit(PART)) == 0).select("text")
    often = part.mapInPandas(run, "h long").groupBy("h").agg(F.count(F.lit(1)).alias("m")).filter(F.col("m") >= OFTEN)
    return np.sort(np.array([r.h for r in often.orderBy(F.desc("m"), "h").limit(FREQUENT).collect()], np.int64).view(np.uint64))


def _keys(h: np.ndarray, similarity: float, frequent: np.ndarray) -> np.ndarray:
    """The keys of a set.

    Sets with a Jaccard similarity of `similarity` share at least that part of either one. So in any order that is the
    same for all texts, their first common shingle is among the first n - similarity * n + 1 of both: these are the
    keys. The order is by hash, with frequent shingles last.
    """
    n = len(h)
    order = h
    if n and len(frequent):
        at = np.minimum(np.searchsorted(frequent, h), len(frequent) - 1)
        late = frequent[at] == h
        order = np.concatenate([h[~late], h[late]])
    return order[: n - math.ceil(similarity * n - 1e-9) + 1] if n else order


def _signatures(words: int):
    """s, the hash of the shingle set; its size n; its fingerprint; a histogram of the hashes, cut to a byte a cell."""

    def one(h: np.ndarray) -> tuple[int, int, bytes]:
        cells = np.minimum(np.bincount((h >> np.uint64(24)).astype(np.int64) % CELLS, minlength=CELLS), 255)
        return set_name(h), len(h), cells.astype(np.uint8).tobytes()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for first, hashes, counts in _batched(b["text"], words):
                ends = np.cumsum(counts)
                made = pd.DataFrame([one(np.unique(hashes[e - n : e])) for e, n in zip(ends.tolist(), counts.tolist(), strict=True)], columns=["s", "n", "cells"])
                c = b.iloc[first : first + len(counts)]
                yield pd.DataFrame({"d": c["d"].to_numpy(), "c": c["c"].to_numpy(), "s": made["s"], "n": made["n"], "fp": majority(hashes, counts).view(np.int64), "cells": made["cells"]})

    return run


def set_name(h: np.ndarray) -> int:
    """A name (signed 64 bits) for a set of hashes."""
    import xxhash

    return signed(xxhash.xxh64_intdigest(h.tobytes(), SEED))


#: Bytes of text whose keys a task gathers.
GATHER_BYTES = 24 << 20


def _dealt_keys(words: int, similarity: float, frequent: np.ndarray, tasks: int):
    """Keys by gathering task, packed: 32 bits of each (ascending), its set's name and size; a set once a run of texts."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def deal(sets: dict[int, tuple[int, np.ndarray]]) -> pd.DataFrame:
            sizes = np.array([len(k) for _, k in sets.values()], np.int64)
            keys = np.concatenate([k for _, k in sets.values()])
            names = np.repeat(np.fromiter(sets, np.int64, len(sets)), sizes)
            n = np.repeat(np.array([x for x, _ in sets.values()], "<i4"), sizes)
            task, rest = (keys % np.uint64(tasks)).astype(np.int64), (keys // np.uint64(tasks) & np.uint64(0xFFFFFFFF)).astype("<u4")
            order = np.lexsort((rest, task))
            task, rest, names, n = task[order], rest[order], names[order], n[order]
            cut = [0, *(np.flatnonzero(task[1:] != task[:-1]) + 1).tolist(), len(task)]
            step = lambda x: np.diff(x, prepend=np.uint32(0))
            return pd.DataFrame([(int(task[i]), packed([step(rest[i:j]), names[i:j], n[i:j]])) for i, j in zip(cut, cut[1:], strict=False) if i < j], columns=["task", "data"])

        sets, held = {}, 0
        for b in batches:
            for t in b["text"]:
                h = shingle_set(t, words)
                name = set_name(h)
                if len(h) and name not in sets:
                    sets[name] = (len(h), _keys(h, similarity, frequent))
                    held += len(sets[name][1])
                    if held >= 2_000_000:
                        yield deal(sets)
                        sets, held = {}, 0
        if sets:
            yield deal(sets)

    return run


def _gathered(group: pd.DataFrame) -> pd.DataFrame:
    """key, part, parts, least (n and s), and the members (n and s) by n: of keys of two sets at least; of equal lists one a task."""
    task = int(group["task"].iloc[0])
    found = [unpacked(x, ["<u4", "<i8", "<i4"]) for x in group["data"]]
    key = np.concatenate([np.cumsum(k, dtype=np.uint32) for k, _, _ in found])
    s, n = (np.concatenate([x[i] for x in found]) for i in (1, 2))
    del found
    order = np.lexsort((s, n, key))
    key, s, n = key[order], s[order], n[order]
    new = np.concatenate([[True], (key[1:] != key[:-1]) | (s[1:] != s[:-1])])
    key, s, n = key[new], s[new], n[new]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    counts = np.diff(np.append(first, len(key)))
    out, seen = [], set()
    for a, m in zip(first[counts > 1].tolist(), counts[counts > 1].tolist(), strict=True):
        members, sizes = s[a : a + m], n[a : a + m]
        same = members.tobytes()
        if same in seen:
            continue
        seen.add(same)
        parts = math.ceil(max(m / MEMBERS, int(sizes.sum(dtype=np.int64)) / HASHES))
        name = task << 32 | int(key[a])
        least = (int(sizes[0]), int(members[0]))
        if parts == 1:
            out.append((name, 0, 1, *least, sizes, members))
            continue
        part = ((members.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)) % np.uint64(parts)
        out += [(name, int(x), parts, *least, sizes[part == x], members[part == x]) for x in np.unique(part)]
    return pd.DataFrame(out, columns=["key", "part", "parts", "least_n", "least_s", "ns", "ss"]).astype({"key": "int64", "part": "int32", "parts": "int32", "least_n": "int32", "least_s": "int64"})


def _buckets(rows: DataFrame, words: int, similarity: float) -> DataFrame:
    """key, part, parts, least, l: the different sets of texts with a key in common, two members (n, s) at least, by n.

    Keys move packed, once, and are gathered in tasks whose number grows with the texts. A bucket of many members is in
    several parts, by a hash of the member; `least` is the bucket's least member. Buckets in one part that hold the same
    sets are one. Two keys that agree in the bits that are kept make one bucket, of which no pair is lost.
    """
    tasks = parts_for(total_bytes(rows), GATHER_BYTES)
    dealt = rows.select("text").mapInPandas(_dealt_keys(words, similarity, _frequent(rows, words), tasks), "task int, data binary")
    met = dealt.groupBy("task").applyInPandas(_gathered, "key long, part int, parts int, least_n int, least_s long, ns array<int>, ss array<long>")
    pairs = F.transform(F.arrays_zip("ns", "ss"), lambda x: F.struct(x["ns"].cast("long").alias("n"), x["ss"].alias("s")))
    lists = materialise(met.select("key", "part", "parts", F.struct(F.col("least_n").cast("long").alias("n"), F.col("least_s").alias("s")).alias("least"), pairs.alias("l")))
    one, several = lists.filter("parts = 1"), lists.filter("parts > 1")
    return materialise(one.groupBy("l").agg(F.min("key").alias("key"), F.first("part").alias("part"), F.first("parts").alias("parts"), F.first("least").alias("least")).select("key", "part", "parts", "least", "l").unionByName(several))


def _print_pairs(sig: DataFrame, radius: int) -> DataFrame:
    """(a, b) by fingerprints: every set with the least one of its fingerprint, and the least ones of two that covering tables link."""
    prints = materialise(sig.groupBy("fp").agg(F.min("s").alias("lead")))
    same = sig.join(prints, "fp").filter("s <> lead").select(F.col("lead").alias("a"), F.col("s").alias("b"))
    of = lambda x: prints.select(F.col("fp").alias(x), F.col("lead").alias(f"s_{x}"))
    near = links(prints.select("fp"), radius).join(of("a"), "a").join(of("b"), "b")
    return same.unionByName(near.select(F.least("s_a", "s_b").alias("a"), F.greatest("s_a", "s_b").alias("b"))).distinct()


def _first_pairs(buckets: DataFrame, similarity: float) -> DataFrame:
    """(a, b) of each bucket: neighbours by size within a part, and the least one with every other; as many as members.
    Pairs within one component r are left out."""
    star = F.transform("l", lambda x: F.struct(F.col("least").alias("x"), x.alias("y")))
    chain = F.transform(F.slice("l", F.lit(2), F.size("l")), lambda x, i: F.struct(F.get("l", i).alias("x"), x.alias("y")))
    both = buckets.select(F.explode(F.concat(star, chain)).alias("p")).filter((F.col("p.x.r") != F.col("p.y.r")) & (F.col("p.x.n") >= similarity * F.col("p.y.n") - 1e-6))
    return both.select(F.least("p.x.s", "p.y.s").alias("a"), F.greatest("p.x.s", "p.y.s").alias("b")).distinct()


def _unlinked(buckets: DataFrame, roots: DataFrame) -> DataFrame:
    """key, part, parts, m, least, l (n, s, r): the buckets whose m members are not in one component yet; r is a member's component."""
    named = buckets.select("key", "part", "parts", F.explode("l").alias("x")).select("key", "part", "parts", "x.n", "x.s")
    named = named.join(roots, F.col("s") == F.col("node"), "left").select("key", "part", "parts", "n", "s", F.coalesce("root", "s").alias("r"))
    split = named.groupBy("key").agg(F.min("r").alias("lo"), F.max("r").alias("hi"), F.count(F.lit(1)).alias("m"), F.min(F.struct("n", "s", "r")).alias("least")).filter("lo < hi").select("key", "m", "least")
    lists = named.join(split, "key").groupBy("key", "part").agg(F.first("parts").alias("parts"), F.first("m").alias("m"), F.first("least").alias("least"), F.array_sort(F.collect_list(F.struct("n", "s", "r"))).alias("l"))
    return materialise(lists)


def _few_pairs(lists: DataFrame, similarity: float) -> DataFrame:
    """(a, b): of buckets of FEW members at most, all pairs that are not in one component."""
    rest = lambda i: F.slice("l", i + 2, F.size("l"))
    fits = lambda x, y: (x["r"] != y["r"]) & (x["n"] >= similarity * y["n"] - 1e-6)
    pairs = F.flatten(F.transform("l", lambda x, i: F.transform(F.filter(rest(i), lambda y: fits(x, y)), lambda y: F.struct(F.least(x["s"], y["s"]).alias("a"), F.greatest(x["s"], y["s"]).alias("b")))))
    return lists.select(F.explode(pairs).alias("p")).select("p.a", "p.b").distinct()


def _compare(similarity: float):
    """Of two parts of a bucket (or one with itself) with whole sets: links that connect whatever all links connect."""

    def run(g: pd.DataFrame) -> pd.DataFrame:
        left = g[g["side"] == 0]
        right = g[g["side"] == 1] if (g["side"] == 1).any() else left
        _, tokens = np.unique(np.concatenate([*left["h"], *right["h"]]), return_inverse=True)
        own_n, n = (x["h"].map(len).to_numpy() for x in (left, right))
        own, other = tokens[: own_n.sum()], tokens[own_n.sum() :]
        begin, at = np.cumsum(own_n) - own_n, np.cumsum(n) - n
        own_s, s = left["s"].to_numpy(), right["s"].to_numpy()
        own_r, r = left["r"].to_numpy(), right["r"].to_numpy().copy()
        named: dict[int, int] = {}  # components that have become part of another

        def name(x: int) -> int:
            while x in named:
                x = named[x]
            return x

        has = np.zeros(int(tokens.max()) + 1, np.uint8)
        found = []
        for i in range(len(left)):
            mine = name(int(own_r[i]))
            apart = r != mine
            if not apart.any():
                continue
            here = own[begin[i] : begin[i] + own_n[i]]
            has[here] = 1
            both = np.add.reduceat(has[other], at, dtype=np.int64)
            has[here] = 0
            for j in np.flatnonzero(apart & (both >= similarity * (own_n[i] + n - both))):
                if r[j] != mine:
                    found.append((own_s[i], s[j]))
                    named[int(r[j])] = mine
                    r[r == r[j]] = mine
        return pd.DataFrame(found, columns=["a", "b"]).astype("int64")

    return run


def _possible(similarity: float):
    """False if the histograms alone show that two sets are not alike: they differ in no less than their cells do."""

    def judge(n_a: pd.Series, a: pd.Series, n_b: pd.Series, b: pd.Series) -> pd.Series:
        x, y = (np.frombuffer(b"".join(z), np.uint8).reshape(-1, CELLS).astype(np.int32) for z in (a, b))
        apart = np.abs(x - y).sum(axis=1)
        return pd.Series(apart <= (1 - similarity) / (1 + similarity) * (n_a + n_b).to_numpy() + 1e-6)

    return F.pandas_udf(judge, "boolean")


def _sets(words: int):
    """s and h, the whole shingle set."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for at in range(0, len(b), 256):
                c = b.iloc[at : at + 256]
                yield pd.DataFrame({"s": c["s"].to_numpy(), "h": [shingle_set(t, words).view(np.int64) for t in c["text"]]})

    return run


def keep_one(docs: DataFrame, words: int = 5, similarity: float = SIMILARITY, text: str = "text", radius: int = 2) -> DataFrame:
    """docs without all but one document (the least doc_id) of each group of near copies; columns as they were.

    Two texts are linked if the Jaccard similarity of their whole shingle sets is `similarity` or more. First come SimHash
    fingerprints of the shingles and the covering tables for `radius`; an exact check follows. Fingerprints of texts that
    are just alike enough differ in more places than tables can cover, so what lies beyond `radius` has an exact way of
    its own: every such pair has a key in common (see _keys), so it meets in a bucket. Equal sets are one node. Of a
    bucket that is not one component yet, neighbours by size and the least member with the others are tried first, as many
    pairs as members. Buckets that these links leave in several components are gone through whole: small ones pair by
    pair; of larger ones, parts of bounded size meet in tasks that have the whole sets, skip what is in one component
    already, and give back one link for each two components that they join. So no link between components is lost, and
    what moves does not grow with the pairs of a bucket.
    """
    content = F.xxhash64(F.coalesce(F.col(text).cast("string"), F.lit("")))
    low = F.lit(-(1 << 63))
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), low).alias("d"), content.alias("c"), text_or_empty(text).alias("text"))
    sig = materialise(rows.mapInPandas(_signatures(words), "d long, c long, s long, n long, fp long, cells binary"))
    buckets = _buckets(rows, words, similarity)
    texts = materialise(sig.groupBy("s").agg(F.min(F.struct("d", "c", "n", "cells")).alias("x")).select("s", "x.*"))
    cells = lambda x: texts.select(F.col("s").alias(x), F.col("n").alias(f"n_{x}"), F.col("cells").alias(f"c_{x}"))

    def sets(names: DataFrame) -> DataFrame:
        """s and h, the whole sets of the given names."""
        asked = names.distinct().join(texts.select("s", "d", "c"), "s")
        return rows.join(asked, ["d", "c"]).dropDuplicates(["d", "c"]).select("s", "text").mapInPandas(_sets(words), "s long, h array<long>")

    def linked(pairs: DataFrame) -> DataFrame:
        near = pairs.join(cells("a"), "a").join(cells("b"), "b").filter(_possible(similarity)("n_a", "c_a", "n_b", "c_b"))
        near = materialise(near.select("a", "b"))
        # whole sets are made, stored and moved for these pairs only
        whole = materialise(sets(near.select(F.explode(F.array("a", "b")).alias("s"))))
        of = lambda x: whole.select(F.col("s").alias(x), F.col("h").alias(f"h_{x}"))
        both = F.size(F.array_intersect("h_a", "h_b"))
        alike = both >= similarity * (F.size("h_a") + F.size("h_b") - both)
        return near.join(of("a"), "a").join(of("b"), "b").filter(alike).select("a", "b")

    prints = materialise(linked(_print_pairs(sig.select("s", "fp").distinct(), radius)))
    first = materialise(prints.unionByName(linked(_first_pairs(_unlinked(buckets, components(prints)), similarity))))
    lists = _unlinked(buckets, components(first))
    few, many = lists.filter((F.col("m") <= FEW) & (F.col("parts") == 1)), lists.filter((F.col("m") > FEW) | (F.col("parts") > 1))
    more = materialise(linked(_few_pairs(few, similarity)))
    side = lambda x: many.select("key", F.col("part").alias(f"part_{x}"), F.col("l").alias(f"l_{x}"))
    of = lambda x, number: F.transform(f"l_{x}", lambda m: F.struct(F.lit(number).alias("side"), m["s"].alias("s"), m["r"].alias("r")))
    met = side("a").join(side("b"), "key").filter("part_a <= part_b")
    met = met.select(F.monotonically_increasing_id().alias("pair"), F.concat(of("a", 0), F.filter(of("b", 1), lambda x: F.col("part_a") < F.col("part_b"))).alias("l"))
    met = materialise(met.select("pair", F.explode("l").alias("x")).select("pair", "x.*"))
    held = met.join(materialise(sets(met.select("s"))), "s").groupBy("pair").applyInPandas(_compare(similarity), "a long, b long")
    roots = components(first.unionByName(more).unionByName(held))
    named = sig.select("d", "c", "s").join(roots, F.col("s") == F.col("node"), "left").select("d", "c", F.coalesce("root", "s").alias("root"))
    kept = named.groupBy("root").agg(F.min(F.struct("d", "c")).alias("k")).select(F.col("k.d").alias("_s_d"), F.col("k.c").alias("_s_c"))
    marked = docs.withColumn("_s_k", F.coalesce(F.col("doc_id").cast("long"), low)).withColumn("_s_h", content)
    return marked.join(kept, (F.col("_s_k") == F.col("_s_d")) & (F.col("_s_h") == F.col("_s_c")), "left_semi").dropDuplicates(["_s_k", "_s_h"]).drop("_s_k", "_s_h")


def query(spark, sf_dir: str) -> DataFrame:
    return near_groups(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
