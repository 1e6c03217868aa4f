"""Portable k-wise independent hashing: the same integers from Spark columns and from DuckDB SQL.

Cubic polynomials over the prime 2^31 - 1 are four-wise independent, which the sign vectors of the second-moment
probe need. Ids must be below the prime; `wide_id` folds larger ones (no SQL twin).
"""

from __future__ import annotations

import random

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1


def coefficients(seed: int, purpose: str, rep: int = 0, n: int = 4) -> list[int]:
    rng = random.Random(f"{seed}/{purpose}/{rep}")
    return [rng.randrange(1, PRIME) for _ in range(n)]


def hash4_sql(x: str, c: list[int]) -> str:
    """SQL text of the cubic polynomial at x; valid in Spark and DuckDB."""
    return f"(((({c[3]} * ({x}) + {c[2]}) % {PRIME}) * ({x}) + {c[1]}) % {PRIME} * ({x}) + {c[0]}) % {PRIME}"


def hash2_sql(u: str, v: str, c: list[int]) -> str:
    """SQL text of a pairwise independent hash of a pair."""
    return f"({c[0]} * ({u}) % {PRIME} + {c[1]} * ({v}) % {PRIME} + {c[2]}) % {PRIME}"


def hash4(x: np.ndarray, c: list[int]) -> np.ndarray:
    """The cubic polynomial of hash4_sql on an array."""
    if len(x) and max(abs(int(x.min())), abs(int(x.max()))) >= 1 << 32:
        raise ValueError("ids are too large for the hash; fold them with wide_id")
    h = np.fmod(c[3] * x + c[2], PRIME)
    for a in (c[1], c[0]):
        h = np.fmod(h * x + a, PRIME)
    return h


def vertex_hashes(x: np.ndarray, seed: int, purpose: str, rep: int = 0) -> np.ndarray:
    return hash4(x, coefficients(seed, purpose, rep))


def pair_hashes(u: np.ndarray, v: np.ndarray, seed: int, purpose: str, rep: int = 0) -> np.ndarray:
    c = coefficients(seed, purpose + "/pair", rep)
    return hash4(np.fmod(np.fmod(c[0] * u, PRIME) + np.fmod(c[1] * v, PRIME) + c[2], PRIME), coefficients(seed, purpose, rep))


def vertex_hash_sql(x: str, seed: int, purpose: str, rep: int = 0) -> str:
    return hash4_sql(x, coefficients(seed, purpose, rep))


def pair_hash_sql(u: str, v: str, seed: int, purpose: str, rep: int = 0) -> str:
    """Hash of an ordered pair, mixed once more by a cubic polynomial."""
    return hash4_sql(hash2_sql(u, v, coefficients(seed, purpose + "/pair", rep)), coefficients(seed, purpose, rep))


def cut(rate: float) -> int:
    """Hashes below this are a sample at the rate; integers, so that no engine rounds differently."""
    return PRIME if rate >= 1 else int(rate * PRIME)


def vertex_hash(x: str, seed: int, purpose: str, rep: int = 0) -> Column:
    return F.expr(vertex_hash_sql(x, seed, purpose, rep))


def pair_hash(u: str, v: str, seed: int, purpose: str, rep: int = 0) -> Column:
    return F.expr(pair_hash_sql(u, v, seed, purpose, rep))


def sign_sql(x: str, seed: int, purpose: str, rep: int = 0) -> str:
    return f"(2 * ({vertex_hash_sql(x, seed, purpose, rep)} % 2) - 1)"


def wide_id(column: str) -> Column:
    """Folds any bigint id under the prime, for graphs with more vertices than the polynomials allow to tell apart."""
    return F.pmod(F.xxhash64(column), F.lit(PRIME))
