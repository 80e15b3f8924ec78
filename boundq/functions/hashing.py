"""Keyed hashes: every random choice is a function of a row's identity and a salt.

A task that is retried therefore recreates the same rows and weights. ``md5`` can be replayed by other engines;
``xxhash64`` is faster. The SQL twins are for DuckDB.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

TWO32 = 1 << 32
MODES = ("md5", "xxhash64")


def key_text(*cols: str | Column) -> Column:
    """A row's identity as text."""
    return F.concat_ws("|", *[(F.col(c) if isinstance(c, str) else c).cast("string") for c in cols])


def uniform32(rid: Column, salt: str, mode: str = "xxhash64") -> Column:
    """A hash in 0 .. 2**32 - 1 of the identity and the salt."""
    salted = F.concat(F.lit(f"{salt}|"), rid)
    if mode == "md5":
        return F.conv(F.substring(F.md5(salted), 1, 8), 16, 10).cast("long")
    if mode != "xxhash64":
        raise ValueError(f"mode: one of {MODES}")
    return F.shiftrightunsigned(F.xxhash64(salted), 32)


def replicate_hash(b: Column, rid: Column, salt: str, mode: str = "xxhash64") -> Column:
    """A hash in 0 .. 2**32 - 1 for each row and replicate.

    In the fast mode the text of the identity is hashed once for a row, and mixed with the replicate's number after that.
    """
    if mode == "md5":
        return uniform32(F.concat_ws("|", b.cast("string"), rid), salt, mode)
    return mixed_hash(row_hash(rid, salt), b)


def row_hash(rid: Column, salt: str) -> Column:
    return F.xxhash64(F.lit(salt), rid)


def mixed_hash(h: Column, b: Column) -> Column:
    """0 .. 2**32 - 1 from a row's hash and the replicate's number."""
    return F.shiftrightunsigned(F.xxhash64(h, b), 32)


def uniform32_sql(rid: str, salt: str) -> str:
    return f"('0x' || substr(md5('{salt}|' || {rid}), 1, 8))::BIGINT"


def poisson_thresholds(rate: float = 1.0) -> list[int]:
    """Multiples of 2**-32 of the Poisson distribution function, as far as they can be told from 1."""
    term, total, out, k = math.exp(-rate), 0.0, [], 0
    while True:
        total += term
        cut = math.floor(total * TWO32)
        if cut >= TWO32 or out and cut == out[-1]:
            return out
        out.append(cut)
        k += 1
        term *= rate / k


def poisson_weight(u: Column, rate: float = 1.0) -> Column:
    """A Poisson weight from a 32-bit hash: how many thresholds it reaches."""
    cuts = poisson_thresholds(rate)
    weight = F.lit(len(cuts))
    for k in range(len(cuts) - 1, -1, -1):
        weight = F.when(u < cuts[k], F.lit(k)).otherwise(weight)
    return weight


def poisson_weight_sql(u: str, rate: float = 1.0) -> str:
    cuts = poisson_thresholds(rate)
    return "CASE " + " ".join(f"WHEN {u} < {c} THEN {k}" for k, c in enumerate(cuts)) + f" ELSE {len(cuts)} END"


def normal(rid: Column, salt: str, mode: str = "xxhash64") -> Column:
    """A standard normal value from two hashes."""
    u, v = ((uniform32(rid, f"{salt}.{k}", mode) + 0.5) / TWO32 for k in "ab")
    return F.sqrt(-2 * F.log(u)) * F.cos(2 * math.pi * v)


def normal_quantile(p: float) -> float:
    """Quantile of the standard normal distribution, by bisection of its distribution function."""
    low, high = -12.0, 12.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if 0.5 * math.erfc(-mid / math.sqrt(2)) < p else (low, mid)
    return (low + high) / 2


def z_of(alpha: float) -> float:
    """Half-width in standard deviations of a two-sided interval of coverage alpha."""
    return normal_quantile((1 + alpha) / 2)
