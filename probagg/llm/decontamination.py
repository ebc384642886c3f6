"""Benchmark decontamination by pigeonhole edit matching.

Items and texts are normalised (lower case, punctuation dropped, white space folded to one blank). An item of m characters may occur with
k = m // 16 edits; it is split into k + 1 pieces, one of which must occur unchanged in any such occurrence. One
Aho-Corasick pass over a text finds all pieces; each hit gives a place where the item would start, and Myers'
bit-parallel algorithm finds the least edit distance of the item to any substring around that place.

Nulls and items without a word are never found; a null or empty text has no matches. Texts are processed whole, of any
length; every hit of every piece is followed, hits at one place once. Of equal distances at several places the least
distance is what counts, so ties make no difference. Repeated items are looked for once, repeated texts each on its own;
items with equal item_ids and different texts are each found under that id. No items: nothing is found; no documents: an
empty table. Extra columns are carried along. Items are a query set: it lies in the shared folder in blocks of some
BLOCK_BYTES of item text, of which a worker builds each automaton once; all are searched in one stage.
"""

from __future__ import annotations

import functools
import re

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import filesystem, parts_for, shared_dir, total_bytes

PER_EDIT = 16
BLOCK_BYTES = 4 << 20


PUNCTUATION = re.compile(r"[^\w\s]+")


def normalise(text: str) -> str:
    return " ".join(PUNCTUATION.sub("", text.lower()).split())


def least_distance(pattern: str, text: str, most: int) -> tuple[int, int] | None:
    """(distance, end) of the substring of text that is nearest to pattern, if within `most` edits; the first such end."""
    m = len(pattern)
    where: dict[str, int] = {}
    for i, c in enumerate(pattern):
        where[c] = where.get(c, 0) | 1 << i
    top, full = 1 << (m - 1), (1 << m) - 1
    plus, minus, score, best = full, 0, m, None
    for end, c in enumerate(text, 1):
        eq = where.get(c, 0)
        x = eq | minus
        diagonal = (((x & plus) + plus) ^ plus) | x
        up, down = minus | ~(diagonal | plus) & full, plus & diagonal
        if up & top:
            score += 1
        elif down & top:
            score -= 1
        up, down = up << 1 & full, down << 1 & full
        plus, minus = down | ~(diagonal | up) & full, up & diagonal
        # the row above the pattern is zero everywhere: an occurrence may start at any place
        if score <= most and (best is None or score < best[0]):
            best = (score, end)
            if not score:
                break
    return best


class Matcher:
    def __init__(self, items: tuple[tuple[int, str], ...]):
        import ahocorasick

        self.items = {}
        pieces: dict[str, list[tuple[int, int]]] = {}
        for number, (item_id, text) in enumerate(items):
            norm = normalise(text)
            if not norm:
                continue
            edits = len(norm) // PER_EDIT
            self.items[number] = (item_id, norm, edits)
            cuts = [len(norm) * i // (edits + 1) for i in range(edits + 2)]
            for a, b in zip(cuts, cuts[1:]):
                pieces.setdefault(norm[a:b], []).append((number, a))
        self.automaton = None
        if pieces:
            self.automaton = ahocorasick.Automaton()
            for piece, uses in pieces.items():
                self.automaton.add_word(piece, (len(piece), uses))
            self.automaton.make_automaton()

    def __call__(self, text: str | None) -> list[tuple[int, int]]:
        """(item_id, distance) of the items that occur, by item_id."""
        if not text or self.automaton is None:
            return []
        norm = normalise(text)
        places: dict[int, set[int]] = {}
        for end, (length, uses) in self.automaton.iter(norm):
            for number, offset in uses:
                places.setdefault(number, set()).add(end + 1 - length - offset)
        found: dict[int, int] = {}
        for number, starts in places.items():
            item_id, pattern, edits = self.items[number]
            best, reach = None, None
            for at in sorted(starts):
                if reach is not None and at <= reach:
                    hi = max(hi, at)
                else:
                    if reach is not None:
                        best = self._better(best, self._near(pattern, edits, norm, lo, hi))
                    lo = hi = at
                reach = hi + edits  # places so near to each other are tried together
            best = self._better(best, self._near(pattern, edits, norm, lo, hi))
            if best is not None:
                found[item_id] = min(best, found.get(item_id, best))
        return sorted(found.items())

    @staticmethod
    def _better(a: int | None, b: int | None) -> int | None:
        return b if a is None else a if b is None else min(a, b)

    @staticmethod
    def _near(pattern: str, edits: int, norm: str, lo: int, hi: int) -> int | None:
        region = norm[max(0, lo - edits) : hi + len(pattern) + edits]
        if pattern in region:
            return 0
        near = least_distance(pattern, region, edits)
        return near and near[0]


@functools.cache
def _matchers(folder: str) -> dict[int, Matcher]:
    """A worker's automata of one query set, by block; each is built once."""
    _matchers.cache_clear()  # those of another query set go
    return {}


def matcher(folder: str, block: int) -> Matcher:
    import pyarrow.dataset as ds

    held = _matchers(folder)
    if block not in held:
        fs, path = filesystem(folder)
        rows = ds.dataset(f"{path}/block={block}", filesystem=fs, format="parquet").to_table(["item_id", "text"]).to_pylist()
        held[block] = Matcher(tuple(sorted((r["item_id"], r["text"]) for r in rows)))
    return held[block]


def item_blocks(items: DataFrame) -> tuple[str, list[int]]:
    """The query set in the shared folder, in blocks of bounded size, for the workers to read; the folder and the blocks' numbers."""
    rows = items.select("item_id", F.col("text").cast("string").alias("text")).filter("item_id IS NOT NULL AND text IS NOT NULL").distinct()
    n = parts_for(total_bytes(rows), BLOCK_BYTES)
    folder = shared_dir(items.sparkSession)
    dealt = rows.withColumn("block", F.pmod(F.xxhash64("item_id"), F.lit(n)).cast("int"))
    dealt.repartition(n, "block").write.partitionBy("block").parquet(folder)
    return folder, sorted(r.block for r in dealt.select("block").distinct().collect())


def found_items(text: Column, items: DataFrame) -> Column:
    """array<struct<item_id long, distance int>>: the items that occur in a text; empty, never null."""
    kind = "array<struct<item_id:long,distance:int>>"
    folder, blocks = item_blocks(items)

    def column(block: int):
        @F.pandas_udf(kind)
        def find(texts: pd.Series) -> pd.Series:
            search = matcher(folder, block)
            return pd.Series([[{"item_id": i, "distance": d} for i, d in search(t)] for t in texts])

        return find(text)

    return F.array_sort(F.concat(*[column(b) for b in blocks])) if blocks else F.array().cast(kind)


def decontaminate(docs: DataFrame, items: DataFrame, text: str = "text") -> DataFrame:
    """The rows of docs in whose text no item occurs; columns as they were."""
    return docs.filter(F.size(found_items(F.col(text).cast("string"), items)) == 0)


def report(docs: DataFrame, items: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, contaminated, n_items, item_ids, distances; one row for each row of docs."""
    rows = docs.select("doc_id", found_items(F.col(text).cast("string"), items).alias("f"))
    return rows.select(
        "doc_id", (F.size("f") > 0).alias("contaminated"), F.size("f").cast("long").alias("n_items"),
        F.col("f.item_id").alias("item_ids"), F.col("f.distance").alias("distances"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return report(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
