"""Asymmetric and symmetric baselines: Euclidean and angular maps, sign hashing, p-stable hashing, coordinate sampling."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hashing as H

U_EUCLID, M_EUCLID, R_EUCLID = 0.83, 3, 2.5
U_ANGULAR, M_ANGULAR = 0.75, 2


def norm2(v) -> Column:
    return F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x)


def max_norm(x: DataFrame) -> float:
    return float(x.agg(F.max(F.sqrt(norm2("v")))).head()[0])


def _scaled(v, factor: Column) -> Column:
    return F.transform(v, lambda e: e * factor)


def euclid_data(x: DataFrame, largest: float, u: float = U_EUCLID, m: int = M_EUCLID) -> DataFrame:
    """v scaled so that the largest norm is u, then |v|^2, |v|^4, |v|^8 appended."""
    s = x.withColumn("v", _scaled("v", F.lit(u / largest)))
    n = norm2("v")
    return s.withColumn("v", F.concat("v", F.array(*(F.pow(n, F.lit(2.0**i)) for i in range(m)))))


def euclid_query(q: DataFrame, m: int = M_EUCLID) -> DataFrame:
    return q.withColumn("v", F.concat(_scaled("v", 1 / F.sqrt(norm2("v"))), F.array(*([F.lit(0.5)] * m))))


GAP_CELLS = 1 << 21  # numbers of a block of differences: 16 MB


def identity_gap(p: np.ndarray, q: np.ndarray, m: int = M_EUCLID) -> float:
    """The largest ||p - q|^2 - (1 + m/4 - 2 x.y + |x|^(2^(m+1)))| over mapped rows p and queries q, whose differences are held a block at a time."""
    y, most = q[:, :-m], 0.0
    rows = max(1, GAP_CELLS // max(q[:1].size, 1) // max(len(q), 1))
    for i in range(0, len(p), rows):
        x = p[i : i + rows, :-m]
        for k in range(0, len(q), GAP_CELLS // max(q.shape[1], 1)):
            own = slice(k, k + GAP_CELLS // max(q.shape[1], 1))
            gap = ((p[i : i + rows, None, :] - q[None, own, :]) ** 2).sum(axis=2)
            most = max(most, np.abs(gap - (1 + m / 4 - 2 * x @ y[own].T + ((x**2).sum(axis=1) ** 2**m)[:, None])).max(initial=0.0))
    return float(most)


def angular_data(x: DataFrame, largest: float, u: float = U_ANGULAR, m: int = M_ANGULAR) -> DataFrame:
    """v scaled to largest norm u, then 1/2 - |v|^2, 1/2 - |v|^4 appended."""
    s = x.withColumn("v", _scaled("v", F.lit(u / largest)))
    n = norm2("v")
    return s.withColumn("v", F.concat("v", F.array(*(F.lit(0.5) - F.pow(n, F.lit(2.0**i)) for i in range(m)))))


def angular_query(q: DataFrame, m: int = M_ANGULAR) -> DataFrame:
    return q.withColumn("v", F.concat(_scaled("v", 1 / F.sqrt(norm2("v"))), F.array(*([F.lit(0.0)] * m))))


def _place_codes(d: int) -> np.ndarray:
    return np.array([H.base31_py(f"dim:{i}") for i in range(d)], np.int64)


def directions(k: int, d: int, tag: str) -> np.ndarray:
    """(k, d) normal directions from hashes of the places' codes."""
    codes = _place_codes(d)
    return np.array([H.element_normals(codes, j, tag) for j in range(k)])


def _shifts(k: int, r: float) -> np.ndarray:
    return np.array([H.uniform01_py("shift", j, 0) * r for j in range(k)])


def dense_hash(x: DataFrame, k: int, kind: str, d: int, r: float = R_EUCLID, tag: str = "g") -> DataFrame:
    """id, sig: k sign bits ("sign") or k p-stable codes floor((g.v + b) / r) ("l2") of dense vectors."""
    g, b = directions(k, d, tag), _shifts(k, r)

    def run(batches):
        for batch in batches:
            v = batch.column("v").flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            s = v @ g.T
            h = (s >= 0).astype(np.int64) if kind == "sign" else np.floor((s + b) / r).astype(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.ListArray.from_arrays(pa.array(np.arange(len(h) + 1, dtype=np.int32) * k), pa.array(h.ravel()))], names=["id", "sig"])

    return x.select("id", "v").mapInArrow(run, "id long, sig array<long>")


def dense_hash_sql(name: str, k: int, kind: str, d: int, x: str, r: float = R_EUCLID) -> str:
    """dense_hash() in SQL: name(id, j, h) from x(id, v); g_g holds the draws' hashes (normals_sql with tag g)."""
    places = ", ".join(f"({i + 1}, {c}::BIGINT)" for i, c in enumerate(_place_codes(d).tolist()))
    shifts = "[" + ", ".join(map(repr, _shifts(k, r).tolist())) + "]"
    code = f"floor((s + {shifts}[j + 1]) / {r})::BIGINT" if kind == "l2" else "(s >= 0)::BIGINT"
    return f"{name} AS (SELECT id, j, {code} AS h FROM (SELECT id, j, sum(v[i] * {H.normal_sql('e')}) AS s FROM {x}, (VALUES {places}) p(i, e), g_g GROUP BY id, j))"


HASHED_VALUES, HASHED_CELLS = 1 << 22, 1 << 24  # of sets that are hashed at once, so that an element they share is drawn for once, and of their signatures


def gathered(batches, rows: int, values: int):
    """Lists of batches of sets, of so many rows or elements or a little more."""
    group, n, size = [], 0, 0
    for b in batches:
        group.append(b)
        n, size = n + b.num_rows, size + len(b.column("elems").flatten())
        if n >= rows or size >= values:
            yield group
            group, n, size = [], 0, 0
    if group:
        yield group


def set_hash(sf: DataFrame, k: int, kind: str, side: str, m: int, r: float = R_EUCLID) -> DataFrame:
    """id, f, sig: the asymmetric and symmetric baselines on sets, as 0/1 vectors that are never written out. A set's projections are sums of
    its elements' normal draws; scaling and appended coordinates follow from f alone.

    kind "euclid": data scaled to largest norm U, |x|^2, |x|^4, |x|^8 appended, p-stable codes; "angular": 1/2 - |x|^2, 1/2 - |x|^4
    appended, sign bits; "binary_angular": sqrt(m - f) appended, at a place of its own for each side, sign bits of an angle
    whose cosine is a / m; "sign": sign bits of the set alone. Null for an empty set."""
    from .signatures import distinct, flat_sets

    extra = {"euclid": M_EUCLID, "angular": M_ANGULAR, "binary_angular": 2, "sign": 0}[kind]
    pads = H.pad_codes(kind, extra)
    shift = _shifts(k, r)

    def appended(f: np.ndarray) -> np.ndarray:
        """(sets, extra) appended coordinates."""
        if kind == "binary_angular":
            rest = np.sqrt(np.maximum(m - f, 0))
            return np.column_stack((rest, 0 * rest) if side == "data" else (0 * rest, rest))
        if side == "query":
            return np.full((len(f), extra), 0.5 if kind == "euclid" else 0.0)
        n = (U_EUCLID if kind == "euclid" else U_ANGULAR) ** 2 * f / m
        powers = np.column_stack([n ** (2**i) for i in range(extra)])
        return powers if kind == "euclid" else 0.5 - powers

    def run(batches):
        for group in gathered(batches, max(1, HASHED_CELLS // max(k, 1)), HASHED_VALUES):
            values, offsets = flat_sets(pa.chunked_array([b.column("elems") for b in group]))
            f = np.diff(offsets)
            full = f > 0
            size = f[full].astype(float)
            tail = appended(size) if extra else np.zeros((len(size), 0))
            factor = np.ones(len(size))
            if kind in ("euclid", "angular"):
                factor = 1 / np.sqrt(size) if side == "query" else np.full(len(size), (U_EUCLID if kind == "euclid" else U_ANGULAR) / np.sqrt(m))
            sig = np.zeros((k, len(f)), np.int32)
            some, at = distinct(values)
            for j in range(k if full.any() else 0):
                g = H.element_normals(some, j, kind)
                s = np.add.reduceat(g if at is None else g[at], offsets[:-1][full]) * factor + tail @ H.element_normals(pads, j, kind)
                sig[j, full] = np.floor((s + shift[j]) / r) if kind == "euclid" else s >= 0
            first = 0
            for b in group:
                own = slice(first, first + b.num_rows)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * k), pa.array(sig[:, own].T.astype(np.int64, order="C").ravel()), mask=pa.array(~full[own]))
                yield pa.RecordBatch.from_arrays([b.column("id"), b.column("f"), lists], names=["id", "f", "sig"])
                first = own.stop

    return sf.select("id", "elems", "f").mapInArrow(run, "id long, f int, sig array<long>")


def set_hash_sql(name: str, k: int, kind: str, side: str, x: str, f: str, m: str = "m", r: float = R_EUCLID) -> str:
    """set_hash() in SQL: name(id, j, h) from x(id, e), f(id, f) and m(m); g_<kind> holds the draws' hashes (normals_sql)."""
    extra = {"euclid": M_EUCLID, "angular": M_ANGULAR, "binary_angular": 2, "sign": 0}[kind]
    pads = [int(p) for p in H.pad_codes(kind, extra)]
    g = [f"({H.normal_sql(str(p))})" for p in pads]
    u = U_EUCLID if kind == "euclid" else U_ANGULAR
    n = f"({u * u!r} * f / m)"
    if kind == "binary_angular":
        tail = f"sqrt(greatest(m - f, 0)) * {g[0 if side == 'data' else 1]}"
    elif kind == "sign":
        tail = "0"
    elif side == "query":
        tail = " + ".join(f"0.5 * {p}" for p in g) if kind == "euclid" else "0"
    else:
        tail = " + ".join(f"pow({n}, {2**i}) * {p}" if kind == "euclid" else f"(0.5 - pow({n}, {2**i})) * {p}" for i, p in enumerate(g))
    factor = "1" if kind in ("binary_angular", "sign") else "1 / sqrt(f)" if side == "query" else f"{u!r} / sqrt(m)"
    shifts = "[" + ", ".join(map(repr, _shifts(k, r).tolist())) + "]"
    code = f"floor((v + {shifts}[j + 1]) / {r})::BIGINT" if kind == "euclid" else "(v >= 0)::BIGINT"
    sums = f"SELECT id, j, any_value(a) AS a, any_value(b) AS b, any_value(c) AS c, any_value(d) AS d, sum({H.normal_sql('e')}) AS s FROM {x}, g_{kind} GROUP BY id, j"
    return f"{name} AS (SELECT id, j, {code} AS h FROM (SELECT t.id, j, s * {factor} + {tail} AS v FROM ({sums}) t JOIN {f} USING (id) CROSS JOIN {m}))"


def sampled_coordinates(sf: DataFrame, k: int, seed: int = H.SEED) -> list[int]:
    """k of the universe's elements, those with the smallest hashes: only they leave the cluster."""
    a, b = H.affine(0, f"coord:{seed}")
    at = (F.lit(a) * F.col("e") + F.lit(b)) % H.P
    return [r.e for r in sf.select(F.explode("elems").alias("e")).distinct().orderBy(at, "e").limit(k).collect()]


def coordinate_sampling(sf: DataFrame, coordinates: list[int], side: str) -> DataFrame:
    """id, f, sig: 0 where the set has the sampled coordinate, else a code that only its own side uses."""
    other = 2 if side == "data" else 1
    own = F.array_intersect("elems", F.lit(coordinates))
    return sf.select("id", "f", own.alias("own")).select("id", "f", F.transform(F.lit(coordinates), lambda c: F.when(F.array_contains("own", c), F.lit(0)).otherwise(F.lit(other)).cast("long")).alias("sig"))


def coordinate_matches(q: DataFrame, x: DataFrame, coordinates: list[int]) -> DataFrame:
    """qid, id, matches: equal positions of coordinate_sampling() codes, which are the sampled coordinates that both sets have: only these are joined."""
    own = lambda sf, name: sf.select(F.col("id").alias(name), F.explode(F.array_distinct(F.array_intersect("elems", F.lit(coordinates)))).alias("e"))
    return own(q, "qid").join(own(x, "id"), "e").groupBy("qid", "id").agg(F.count("*").alias("matches"))
