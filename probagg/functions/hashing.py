"""Hash functions: portable ones, the same integers in Spark, DuckDB and Python, and a family of 64 bits.

h(x) = (((a x + b) x + c) x + d) mod P with P = 2^31 - 1 is four-wise independent; every product stays below 2^62. Each
use has coefficients of its own, mixed from (seed, copy, role). `family="xx64"` mixes in 64 bits and gives 62 of them, for
domains beyond some 10^8 items or rows; that one has no counterpart in DuckDB, and in DataFrame functions it is another
hash than in numpy, so sketches of both kinds don't merge.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

P = (1 << 31) - 1
ROLES = ("level", "sign", "sign2", "bucket", "coin", "zipf", "prob", "key", "row", "stage", "coin2")


def _mix(x: int) -> int:
    """A 64-bit finaliser."""
    x = (x + 0x9E3779B97F4A7C15) % (1 << 64)
    x = (x ^ x >> 30) * 0xBF58476D1CE4E5B9 % (1 << 64)
    x = (x ^ x >> 27) * 0x94D049BB133111EB % (1 << 64)
    return x ^ x >> 31


def coefficients(seed: int, copy: int, role: str) -> tuple[int, int, int, int]:
    base = _mix(_mix(seed) ^ _mix(copy * 1009 + ROLES.index(role) + 1))
    out = [_mix(base + i) % P for i in range(4)]
    return (out[0] or 1, *out[1:])


def hash_int(x: int, co: tuple[int, int, int, int]) -> int:
    a, b, c, d = co
    x %= P
    return (((a * x + b) % P * x + c) % P * x + d) % P


class Powers:
    """A column of integers, ready for any number of portable hashes: its first three powers modulo P are worked out once."""

    def __init__(self, x: np.ndarray):
        self.one = (x % P).astype(np.uint64)
        self.two = self.one * self.one % np.uint64(P)
        self.three = self.two * self.one % np.uint64(P)

    def hash(self, co) -> np.ndarray:
        """hash_int of every element: the three products and their sum stay below 2^64, two folds and one subtraction reduce it."""
        a, b, c, d = map(np.uint64, co)
        with np.errstate(over="ignore"):
            out = self.three * a
            out += self.two * b
            out += self.one * c
            out += d
            for _ in range(2):
                high = out >> np.uint64(31)
                out &= np.uint64(P)
                out += high
            return np.minimum(out, out - np.uint64(P)).view(np.int64)


class Hasher:
    """Hashes of one column in many copies and roles, in either family: integers in [0, size)."""

    def __init__(self, x: np.ndarray, seed: int, family: str = "portable"):
        self.seed, self.family, self.size = seed, family, SIZES[family]
        self.x = Powers(x) if family == "portable" else x.astype(np.int64).view(np.uint64)

    def __call__(self, copy: int, role: str) -> np.ndarray:
        if self.family == "portable":
            return self.x.hash(coefficients(self.seed, copy, role))
        with np.errstate(over="ignore"):
            out = self.x + np.uint64(start(self.seed, copy, role))
            for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
                out ^= out >> np.uint64(shift)
                out *= np.uint64(by)
            out ^= out >> np.uint64(31)
            return (out >> np.uint64(2)).view(np.int64)


def hash_np(x: np.ndarray, co) -> np.ndarray:
    return Powers(x).hash(co)


SIZES = {"portable": P, "xx64": 1 << 62}


def start(seed: int, copy: int, role: str) -> int:
    return _mix(_mix(seed) ^ _mix(copy * 1009 + ROLES.index(role) + 1))


def family_col(x: Column, seed: int, copy, role: str, family: str) -> Column:
    """A hash in DataFrame functions; for xx64, copy may be a column."""
    if family == "portable":
        return hash_col(x, coefficients(seed, copy, role))
    key = F.lit(start(seed, 0, role) >> 1)
    return F.xxhash64(key, copy if isinstance(copy, Column) else F.lit(copy), x.cast("long")).bitwiseAND(F.lit((1 << 62) - 1))


# ---------------------------------------------------------------- coins: 62 bits, so that a chance of 10^-10 is kept


def alive(first, second, p):
    """Whether a row of chance p exists: (first, second) is a number of two digits to the base P, and below p. Columns."""
    edge = F.floor(p * float(P))
    return (first < edge) | ((first == edge) & (second < (p * float(P) - edge) * float(P)))


def alive_sql(first: str, second: str, p: str = "p") -> str:
    x = f"({p} * {P}.0::DOUBLE)"
    return f"(({first}) < floor{x} OR (({first}) = floor{x} AND ({second}) < ({x} - floor{x}) * {P}.0::DOUBLE))"


def coins_sql(seed: int, s: int) -> str:
    """world and the coefficients a..d, e..h of its two digits."""
    rows = ", ".join(str((j, *coefficients(seed, j, "coin"), *coefficients(seed, j, "coin2"))) for j in range(s))
    return f"(SELECT * FROM (VALUES {rows}) AS t(copy, a, b, c, d, e, f, g, h))"


def coins(spark: SparkSession, seed: int, s: int) -> DataFrame:
    """The same as a table of s rows."""
    names = ", ".join(f"{x} long" for x in "abcdefgh")
    return spark.createDataFrame([(j, *coefficients(seed, j, "coin"), *coefficients(seed, j, "coin2")) for j in range(s)], f"world int, {names}")


def alive_int(row_id: int, p: float, world: int, seed: int) -> bool:
    first, edge = hash_int(row_id, coefficients(seed, world, "coin")), math.floor(p * P)
    return first < edge or first == edge and hash_int(row_id, coefficients(seed, world, "coin2")) < (p * P - edge) * P


def coin_rows(row_id: np.ndarray, p: np.ndarray, s: int, seed: int, family: str = "portable") -> np.ndarray:
    """Worlds x rows: whether the row exists in the world."""
    out = np.empty((s, len(row_id)), bool)
    hashed = Hasher(row_id, seed, family)
    edge = p * float(hashed.size)
    if family != "portable":
        for j in range(s):
            out[j] = hashed(j, "coin") < edge
        return out
    whole = np.floor(edge).astype(np.int64)
    for j in range(s):
        h = hashed(j, "coin")
        np.less(h, whole, out=out[j])
        tie = np.flatnonzero(h == whole)
        if len(tie):
            out[j, tie] = hashed(j, "coin2")[tie] < (edge[tie] - whole[tie]) * P
    return out


def coin_matrix(row_id: np.ndarray, p: np.ndarray, s: int, seed: int, family: str = "portable") -> np.ndarray:
    """The same as rows x worlds."""
    return np.ascontiguousarray(coin_rows(row_id, p, s, seed, family).T)


def hash_col(x: Column, co) -> Column:
    """co: four ints, or four columns."""
    a, b, c, d = (F.lit(v).cast("long") if isinstance(v, int) else v for v in co)
    x = x.cast("long") % P
    return (((a * x + b) % P * x + c) % P * x + d) % P


def hash_sql(x: str, co) -> str:
    """co: four ints, or four names."""
    a, b, c, d = co
    x = f"(({x}) % {P})"
    return f"((((({a}::BIGINT * {x} + {b}) % {P}) * {x} + {c}) % {P}) * {x} + {d}) % {P}"


def params(spark: SparkSession, seed: int, copies: int, role: str) -> DataFrame:
    """One row a copy: copy, a, b, c, d. A table of the sketch's size, never of the data's."""
    return spark.createDataFrame([(i, *coefficients(seed, i, role)) for i in range(copies)], "copy int, a long, b long, c long, d long")


def params_sql(seed: int, copies: int, role: str) -> str:
    rows = ", ".join(str((i, *coefficients(seed, i, role))) for i in range(copies))
    return f"(SELECT * FROM (VALUES {rows}) AS t(copy, a, b, c, d))"


def level(h: Column, levels: int) -> Column:
    """1 + trailing zeros of h, at most `levels`: level i has probability 2^-i."""
    return F.least(F.lit(levels), F.bit_count(h.bitwiseAND(-h) - 1) + 1).cast("int")


def level_sql(h: str, levels: int) -> str:
    return f"least({levels}, bit_count((({h}) & -({h})) - 1) + 1)::INT"


def sign(h: Column) -> Column:
    return (1 - 2 * (h % 2)).cast("int")


def sign_sql(h: str) -> str:
    return f"(1 - 2 * (({h}) % 2))"


def unit(h: Column) -> Column:
    """In (0, 1]."""
    return (h + 1) / F.lit(float(P))


def item_of_string(s: Column) -> Column:
    """A non-negative number of a string, the same in DuckDB."""
    return F.conv(F.substring(F.md5(s), 1, 8), 16, 10).cast("long")


def item_of_string_sql(s: str) -> str:
    return f"(('0x' || substr(md5({s}), 1, 8))::BIGINT)"


def chain(columns: list[Column], seed: int = 7) -> Column:
    """One non-negative number of several integer columns: two chained hashes side by side, so 62 bits."""
    halves = []
    for copy in (0, 1):
        co, x = coefficients(seed, copy, "row"), F.lit(copy).cast("long")
        for c in columns:
            x = hash_col(x * 31 % P + c.cast("long") % P, co)
        halves.append(x)
    return halves[0] * (1 << 31) + halves[1]


def chain_sql(columns: list[str], seed: int = 7) -> str:
    halves = []
    for copy in (0, 1):
        co, x = coefficients(seed, copy, "row"), f"{copy}::BIGINT"
        for c in columns:
            x = hash_sql(f"(({x}) * 31 % {P} + ({c})::BIGINT % {P})", co)
            x = f"({x})"
        halves.append(x)
    return f"({halves[0]} * {1 << 31} + {halves[1]})"
