"""Sketches and world samplers of many sizes and seeds, from one pass over the rows.

What a pass costs most is the move of rows to Python and the flips of coins, and neither depends on a size. Here rows are
moved once, coins are flipped once a seed, and an item's hashes serve the sketch and the sampler in all sizes: for F0 a
smaller size is the first copies of the largest, for F2 only the bucket number is another remainder. An item's rows lie
side by side in a task and are added up before anything is hashed. Estimates are those of separate passes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.functions import cumulants as K
from probagg.functions import hashing as H
from probagg.model import UncertainStream
from probagg.operators import cum_sketch, occ_sketch
from probagg.operators.worlds import FM_FACTOR, WORD, _sum_by, levels_of

#: Rows that a task gathers, rows whose coins are flipped at once, rows added up in one byte, items hashed at once.
GATHER, CHUNK, BYTE, AT_ONCE = 1 << 17, 1 << 13, 255, 1 << 14
LEVELS = occ_sketch.LEVELS["portable"]


def side_by_side(us: UncertainStream, parts: int) -> DataFrame:
    """Rows in `parts` ranges of (item, row_id): an item's rows together, and a frequent item's in several tasks."""
    return us.df.select("item", "p", "row_id").repartitionByRange(parts, "item", "row_id").sortWithinPartitions("item")


def _gathered(batches: Iterator[pd.DataFrame]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(items of runs, where runs begin, p, row_id): a run is at most BYTE rows of an item."""
    waiting, n = [], 0

    def take():
        item, p, row = (np.concatenate([b[c].to_numpy() for b in waiting]) for c in ("item", "p", "row_id"))
        new = np.concatenate([[True], item[1:] != item[:-1]])
        first = np.flatnonzero(new)
        at = np.flatnonzero((np.arange(len(item)) - first[np.cumsum(new) - 1]) % BYTE == 0)
        return item[at], at, p, row

    for b in batches:
        if len(b):
            waiting.append(b)
            n += len(b)
        if n >= GATHER:
            yield take()
            waiting, n = [], 0
    if n:
        yield take()


def _by_run(how: np.ufunc, at: np.ndarray, p: np.ndarray, row: np.ndarray, s: int, seed: int) -> np.ndarray:
    """Runs x 64 bytes: the runs' coins in each of s worlds, eight to a word, added or or-ed."""
    out = np.zeros((len(at), 8), np.uint64)
    for k in range(0, len(p), CHUNK):
        wide = np.zeros((min(CHUNK, len(p) - k), 64), np.uint8)
        wide[:, :s] = H.coin_rows(row[k : k + CHUNK], p[k : k + CHUNK], s, seed).T
        first, last = np.searchsorted(at, k, "right") - 1, np.searchsorted(at, k + len(wide))
        part = how.reduceat(wide.view(np.uint64), np.maximum(at[first:last] - k, 0), axis=0)
        out[first:last] = how(out[first:last], part)  # a run may have begun in the chunk before
    return out.view(np.uint8)


def _few_worlds(s: int) -> None:
    if not 2 <= s <= WORD:
        raise ValueError(f"{s} worlds; a word holds 2 to {WORD}")


def summary(f: np.ndarray) -> dict[str, float]:
    """As worlds.summarise."""
    n, mean = len(f), float(f.mean())
    return {"mean": mean, "var_printed": float((f * f).sum() / (n - 1) - mean * mean), "var_bessel": float(f.var(ddof=1))}


# ---------------------------------------------------------------- distinct count


def _f0_cells(copies: int, bitmaps: int, s: int, seeds: tuple[int, ...]):
    most, full = max(copies, bitmaps), (1 << s) - 1

    def run(batches):
        ls_of, sure_of = np.zeros((len(seeds), most, LEVELS + 1)), np.zeros((len(seeds), most, LEVELS + 1), bool)
        mask_of = np.zeros((len(seeds), most, LEVELS + 1), np.int64)
        for items, at, p, row in _gathered(batches):
            certain = p >= 1
            ls = np.add.reduceat(np.where(certain, 0.0, np.log1p(-np.where(certain, 0.0, p))), at)
            sure = np.logical_or.reduceat(certain, at)
            for i, seed in enumerate(seeds):
                bits = np.packbits(_by_run(np.bitwise_or, at, p, row, s, seed), axis=1, bitorder="little").view(np.int64)[:, 0]
                for k in range(0, len(items), AT_ONCE):
                    here = slice(k, k + AT_ONCE)
                    part, certain_, own, hashed = ls[here], np.flatnonzero(sure[here]), bits[here], H.Hasher(items[here], seed)
                    for c in range(most):
                        level = levels_of(hashed(c, "level"), LEVELS)
                        if c < copies:
                            ls_of[i, c] += np.bincount(level, part, LEVELS + 1)
                            sure_of[i, c][level[certain_]] = True
                        if c < bitmaps:  # a level that all worlds have met stays as it is
                            new = np.flatnonzero((mask_of[i, c] != full)[level])
                            np.bitwise_or.at(mask_of[i, c], level[new], own[new])
        i, c, level = np.nonzero((ls_of != 0) | sure_of | (mask_of != 0))
        cells = {"ls": ls_of[i, c, level], "sure": sure_of[i, c, level], "mask": mask_of[i, c, level]}
        yield pd.DataFrame({"seed": np.array(seeds, np.int32)[i], "copy": c.astype(np.int32), "level": level.astype(np.int32)} | cells)

    return run


class F0Runs:
    """Finished cells of the occurrence sketch (`copies`) and the sampler's bitmaps (`bitmaps` a world), for each seed."""

    def __init__(self, us: UncertainStream, copies: int, bitmaps: int, s: int, seeds: tuple[int, ...], parts: int):
        us.need_independent("an occurrence sketch")
        _few_worlds(s)
        made = side_by_side(us, parts).mapInPandas(_f0_cells(copies, bitmaps, s, seeds), "seed int, copy int, level int, ls double, sure boolean, mask long")
        merged = made.groupBy("seed", "copy", "level").agg(F.sum("ls").alias("ls"), F.max("sure").alias("sure"), F.bit_or("mask").alias("mask"))
        most = max(copies, bitmaps)
        self.s, self.sketches, self.masks = s, {}, {x: np.zeros((most, LEVELS + 1), np.int64) for x in seeds}
        cells = merged.collect()
        for x in seeds:
            own = [r for r in cells if r.seed == x]
            for r in own:
                self.masks[x][r.copy, r.level] = r.mask
            sketch = occ_sketch.OccurrenceSketch(merged, copies, LEVELS, x)
            self.sketches[x] = occ_sketch.LocalOccurrence(sketch, [r for r in own if r.copy < copies])

    def sampler(self, seed: int, bitmaps: int) -> dict[str, float]:
        """As worlds.world_sampler(.., "f0", s, "fm", copies=bitmaps)."""
        seen = (self.masks[seed][:bitmaps, 1:, None] >> np.arange(self.s)) & 1
        zero = np.cumprod(seen, axis=1).sum(axis=1).sum(axis=0)  # levels before the lowest free one
        return summary(np.where(seen.any(axis=(0, 1)), 2.0 ** (zero / bitmaps) / FM_FACTOR, 0.0))


# ---------------------------------------------------------------- self-join size

ROWS = 5
SCALARS = "scalars"


def _f2_shapes(sizes: list[dict[str, int]], s: int) -> dict[tuple[str, int], tuple[int, ...]]:
    """{(kind, number of the size): shape of an array of one seed and one row}."""
    out: dict[tuple[str, int], tuple[int, ...]] = {}
    for i, fit in enumerate(sizes):
        out |= {("A", i): (1, fit["f2_mean_buckets"]), ("ABCD", i): (4, fit["cumulant_buckets"]), ("tow", i): (fit["tow_buckets"], s)}
    return out


def _f2_cells(sizes: list[dict[str, int]], s: int, seeds: tuple[int, ...]):
    shapes = _f2_shapes(sizes, s)

    def run(batches):
        held = {(seed, r, *key): np.zeros(shape) for seed in seeds for r in range(ROWS) for key, shape in shapes.items()}
        scalars = np.zeros(4)
        for items, at, p, row in _gathered(batches):
            k = [np.add.reduceat(K.poly(K.bernoulli(i), p), at) for i in range(1, 5)]
            scalars += [x.sum() for x in k]
            for seed in seeds:
                alive = _by_run(np.add, at, p, row, s, seed)[:, :s].astype(np.int64)
                hashed = H.Hasher(items, seed)
                for r in range(ROWS):
                    x, y = (1 - 2 * (hashed(r, role) & 1) for role in ("sign", "sign2"))
                    signed, bucket = alive * x[:, None], hashed(r, "bucket") >> 1
                    arrays = (k[0] * x, k[0] * x * y, k[1] * y, k[2] * x)  # A to D
                    for (kind, i), (_, n) in shapes.items():
                        out = held[seed, r, kind, i]
                        if kind == "tow":
                            place, sums = _sum_by(bucket % len(out), signed)
                            out[place] += sums
                        else:
                            place = bucket % n
                            for j in range(len(kind)):
                                out[j] += np.bincount(place, arrays[j], n)
        keys = [*held, (0, 0, SCALARS, 0)]
        cells = pd.DataFrame(keys, columns=["seed", "row", "kind", "size"]).astype({"seed": "int32", "row": "int32", "size": "int32"})
        yield cells.assign(v=[*(x.ravel() for x in held.values()), scalars])

    return run


def _add(g: pd.DataFrame) -> pd.DataFrame:
    """Arrays of equal length, added."""
    return g.iloc[:1].assign(v=[np.sum(np.stack(g["v"].to_numpy()), axis=0)])


class F2Runs:
    """Finished arrays of the cumulant sketches (A alone, and A to D) and the sampler's counters, for each seed and size."""

    def __init__(self, us: UncertainStream, sizes: list[dict[str, int]], s: int, seeds: tuple[int, ...], parts: int):
        us.need_independent("a cumulant sketch")
        _few_worlds(s)
        schema = "seed int, row int, kind string, size int, v array<double>"
        made = side_by_side(us, parts).mapInPandas(_f2_cells(sizes, s, seeds), schema)
        merged = made.groupBy("seed", "row", "kind", "size").applyInPandas(_add, schema)
        shapes, got = _f2_shapes(sizes, s), {(r.seed, r.row, r.kind, r.size): np.array(r.v) for r in merged.collect()}
        self.scalars = dict(zip(cum_sketch.SCALARS, got.get((0, 0, SCALARS, 0), np.zeros(4)).tolist(), strict=True))
        one = lambda key, shape: got[key].reshape(shape) if key in got else np.zeros(shape)
        self.held = {(seed, *key): np.stack([one((seed, r, *key), shape) for r in range(ROWS)]) for seed in seeds for key, shape in shapes.items()}

    def mean(self, seed: int, size: int) -> float:
        """As LocalCumulants.f2_mean of a sketch with array A."""
        return cum_sketch.LocalCumulants.of({"A": self.held[seed, "A", size][:, 0]}, self.scalars).f2_mean()

    def variance(self, seed: int, size: int) -> float:
        cells = self.held[seed, "ABCD", size]
        return cum_sketch.LocalCumulants.of({n: cells[:, j] for j, n in enumerate("ABCD")}, self.scalars).f2_variance()

    def sampler(self, seed: int, size: int) -> dict[str, float]:
        """As worlds.world_sampler(.., "f2", s, "tow", buckets=..)."""
        return summary(np.median((self.held[seed, "tow", size] ** 2).sum(axis=1), axis=0))
