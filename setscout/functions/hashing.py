"""Portable hash families: equal in Spark, in numpy and in SQL."""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

P = 2147483647  # 2**31 - 1
SEED = 42


def base31(c: Column) -> Column:
    """First 32 bits of the md5 of a string, modulo P."""
    return F.conv(F.substring(F.md5(c.cast("binary")), 1, 8), 16, 10).cast("long") % P


def base31_py(s: str) -> int:
    return int(hashlib.md5(s.encode()).hexdigest()[:8], 16) % P


def base31_sql(x: str) -> str:
    return f"(('0x' || substr(md5({x}), 1, 8))::BIGINT % {P})"


def affine(j: int, seed: int | str = SEED) -> tuple[int, int]:
    """(A, B) of hash function j: h(e) = (A * e + B) mod P; the product stays below 2**62."""
    return 1 + base31_py(f"A:{seed}:{j}") % (P - 1), base31_py(f"B:{seed}:{j}")


def affines(k: int, seed: int = SEED) -> tuple[np.ndarray, np.ndarray]:
    a, b = zip(*(affine(j, seed) for j in range(k)), strict=True)
    return np.array(a, np.int64), np.array(b, np.int64)


def residues(x: np.ndarray) -> np.ndarray:
    """x mod P for 0 <= x < 2**62 by folding: 2**31 is 1 mod P."""
    y = (x & P) + (x >> 31)
    y = (y & P) + (y >> 31)
    return np.where(y == P, 0, y)


def residues32(a: int, x: np.ndarray, b: int) -> np.ndarray:
    """(a * x + b) mod P in 32 bits, for a, x, b of affine(): what is left of the first fold has 32 bits."""
    y = a * x
    y += b
    high = y >> 31
    y &= P
    y += high
    z = y.astype(np.uint32)
    top = z >> np.uint32(31)
    z &= np.uint32(P)
    z += top
    z[z == P] = 0
    return z


def affines_sql(k: int, seed: int = SEED) -> str:
    """A values list (j, a, b)."""
    return ", ".join(f"({j}, {affine(j, seed)[0]}::BIGINT, {affine(j, seed)[1]}::BIGINT)" for j in range(k))


def fast(c: Column, j: Column) -> Column:
    """64-bit production hash, for keys that no other engine has to make."""
    return F.xxhash64(j, c)


def uniform01(c: Column, tag: str, j: int) -> Column:
    """A draw from (0, 1) for each element code."""
    a, b = affine(j, tag)
    return ((F.lit(a) * c + F.lit(b)) % P + 0.5) / P


def uniform01_codes(elems: np.ndarray, tag: str, j: int) -> np.ndarray:
    a, b = affine(j, tag)
    return (residues32(a, elems, b) + 0.5) / P


def explicit_permutation(n: int, seed: int = SEED) -> list[int]:
    """A permutation of 0..n-1: ranks of hashed positions."""
    order = sorted(range(n), key=lambda i: base31_py(f"perm:{seed}:{i}"))
    out = [0] * n
    for rank, i in enumerate(order):
        out[i] = rank
    return out


def uniform01_py(tag: str, j: int, e: object) -> float:
    return (base31_py(f"{tag}:{j}:{e}") + 0.5) / P


def pad_codes(block: str, n: int) -> np.ndarray:
    return np.array([base31_py(f"pad:{block}:{i}") for i in range(n)], np.int64)


def element_normals(elems: np.ndarray, j: int, tag: str) -> np.ndarray:
    """One standard normal draw an element for hash function j, by Box-Muller from two affine hashes."""
    u, v = (uniform01_codes(elems, f"{tag}:{x}", j) for x in "uv")
    return np.sqrt(-2 * np.log(u)) * np.cos(2 * np.pi * v)


def normals_sql(name: str, k: int, tag: str) -> str:
    """A table name(j, a, b, c, d) of the hashes of element_normals()."""
    rows = ", ".join(f"({j}, {affine(j, f'{tag}:u')[0]}::BIGINT, {affine(j, f'{tag}:u')[1]}::BIGINT, {affine(j, f'{tag}:v')[0]}::BIGINT, {affine(j, f'{tag}:v')[1]}::BIGINT)" for j in range(k))
    return f"{name}(j, a, b, c, d) AS (VALUES {rows})"


def normal_sql(e: str) -> str:
    return f"sqrt(-2 * ln(((a * {e} + b) % {P} + 0.5) / {P})) * cos(2 * pi() * ((c * {e} + d) % {P} + 0.5) / {P})"
