"""Closed forms: collision probabilities, search exponents, band probabilities."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def rho_padded(s: float, c: float) -> float:
    return math.log(s / (2 - s)) / math.log(c * s / (2 - c * s))


def rho_angular(s: float, c: float) -> float:
    return math.log(1 - math.acos(s) / math.pi) / math.log(1 - math.acos(c * s) / math.pi)


def rho_table(rows: DataFrame) -> DataFrame:
    """rows, which have s and c, with both exponents."""
    s, c = F.col("s"), F.col("c")
    padded = F.ln(s / (2 - s)) / F.ln(c * s / (2 - c * s))
    angular = F.ln(1 - F.acos(s) / F.lit(math.pi)) / F.ln(1 - F.acos(c * s) / F.lit(math.pi))
    return rows.select("*", padded.alias("rho_padded"), angular.alias("rho_angular"))


def collision(kind: str, m: int = 1, d: int = 1) -> Column:
    """Collision probability of a pair (a, fq, fx)."""
    a, fq, fx = F.col("a"), F.col("fq"), F.col("fx")
    return {
        "minhash": a / (fx + fq - a), "padded": a / (m + fq - a), "double_padded": a / (2 * m - a), "coordinate": a / F.lit(d),
        "binary_angular": 1 - F.acos(a / F.lit(m)) / F.lit(math.pi), "sign": 1 - F.acos(F.least(a / F.sqrt(fq * fx), F.lit(1.0))) / F.lit(math.pi),
    }[kind]


def l2_collision(distance: float, r: float) -> float:
    """p-stable hashing: the probability that two points at a distance share a cell of width r."""
    if distance == 0:
        return 1.0
    x = r / distance
    return 1 - 2 * 0.5 * math.erfc(x / math.sqrt(2)) - 2 / (math.sqrt(2 * math.pi) * x) * (1 - math.exp(-x * x / 2))


def l2_collision_column(distance: Column, r: float) -> Column:
    """l2_collision() of a column of distances. The normal integral by the usual five-term rational form, to 1.5e-7."""
    x = F.lit(r) / F.greatest(distance, F.lit(1e-12))
    z = x / math.sqrt(2)
    t = 1 / (1 + 0.3275911 * z)
    tail = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429)))) * F.exp(-z * z)
    return 1 - tail - 2 / (math.sqrt(2 * math.pi) * x) * (1 - F.exp(-x * x / 2))


def euclid_distance(m: int, u: float, powers: int) -> Column:
    """Distance of the Euclidean maps of a pair (a, fq, fx): sqrt(1 + powers / 4 - 2 u a / sqrt(m fq) + (u^2 fx / m) ^ (2 ^ powers))."""
    a, fq, fx = F.col("a"), F.col("fq"), F.col("fx")
    return F.sqrt(1 + powers / 4 - 2 * u * a / F.sqrt(m * fq) + F.pow(u * u * fx / m, F.lit(2.0**powers)))


def angular_collision(m: int, u: float, powers: int) -> Column:
    """Sign hashing of the angular maps: their cosine is u a / sqrt(m fq) over the data side's norm sqrt(powers / 4 + (u^2 fx / m) ^ (2 ^ powers))."""
    a, fq, fx = F.col("a"), F.col("fq"), F.col("fx")
    return 1 - F.acos(u * a / F.sqrt(m * fq) / F.sqrt(powers / 4 + F.pow(u * u * fx / m, F.lit(2.0**powers)))) / math.pi


def sensitivity(fx: Column, fq: Column, a: Column) -> Column:
    """Slope of the resemblance in a, against 1 / D for coordinate sampling."""
    return (fx + fq) / F.pow(fx + fq - a, 2)


def band_probability(p: Column, K: int, L: int) -> Column:
    return 1 - F.pow(1 - F.pow(p, F.lit(float(K))), F.lit(float(L)))


def choose_bands(n: int, p1: float, p2: float) -> tuple[int, int]:
    """K and L for n sets that should collide with probability p1 when close and p2 when far."""
    rho = math.log(p1) / math.log(p2)
    return math.ceil(math.log(n) / math.log(1 / p2)), math.ceil(n**rho)


def choose_bands_columns(n: Column, p1: Column, p2: Column) -> tuple[Column, Column]:
    """choose_bands() of columns, to 9 digits before rounding up, so that engines agree at whole numbers."""
    up = lambda v: F.ceil(F.round(v, 9)).cast("int")
    return up(F.ln(n) / F.ln(1 / p2)), up(F.pow(n, F.ln(p1) / F.ln(p2)))
