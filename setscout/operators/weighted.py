"""The weighted view of padding and consistent weighted sampling."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hashing as H
from .signatures import flat_sets

DATA_PAD, QUERY_PAD = H.P, H.P + 1  # element codes are smaller


def encode(sf: DataFrame, m: int, side: str) -> DataFrame:
    """id, entries (e, w): weight 1 for each element and one coordinate of weight m - f, its own for data and for queries."""
    rest = F.array(F.struct(F.lit(DATA_PAD if side == "data" else QUERY_PAD).cast("long").alias("e"), (F.lit(m) - F.col("f")).cast("double").alias("w")))
    own = F.transform("elems", lambda e: F.struct(e.alias("e"), F.lit(1.0).alias("w")))
    return sf.select("id", F.when(F.col("f") < m, F.concat(own, rest)).otherwise(own).alias("entries"))


def draws(elems: np.ndarray, j: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each element draws r, c ~ Gamma(2, 1) and beta ~ U(0, 1) of sample j."""
    u = [H.uniform01_codes(elems, f"cws:{i}", j) for i in range(5)]
    return -np.log(u[0] * u[1]), -np.log(u[2] * u[3]), u[4]


def sample(weighted: DataFrame, k: int) -> DataFrame:
    """id, elem, t: k consistent samples of each weighted set in f + 1 draws a sample; two sets agree in a sample as often as their
    weighted resemblance. Null for a set without weight."""

    def run(batches):
        for b in batches:
            column = b.column("entries")
            offsets = np.asarray(column.offsets).astype(np.int64)
            e, w = (column.values.field(c).to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]] for c in ("e", "w"))
            set_ = np.repeat(np.arange(b.num_rows), np.diff(offsets))[w > 0]
            e, w = e[w > 0], np.log(w[w > 0])
            start = np.flatnonzero(np.r_[True, set_[1:] != set_[:-1]])[: len(set_)]
            full = np.zeros(b.num_rows, bool)
            full[set_[start]] = True
            sizes = np.diff(np.append(start, len(set_)))
            elem, t = np.zeros((b.num_rows, k), np.int64), np.zeros((b.num_rows, k), np.int64)
            for j in range(k if len(start) else 0):
                r, c, beta = draws(e, j)
                level = np.floor(w / r + beta)
                score = np.log(c) - r * (level - beta) - r
                least = np.flatnonzero(score == np.repeat(np.minimum.reduceat(score, start), sizes))
                least = least[np.unique(set_[least], return_index=True)[1]]
                elem[full, j], t[full, j] = e[least], level[least]
            lists = [pa.ListArray.from_arrays(pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * k), pa.array(x.ravel()), mask=pa.array(~full)) for x in (elem, t)]
            yield pa.RecordBatch.from_arrays([b.column("id"), *lists], names=["id", "elem", "t"])

    return weighted.select("id", "entries").mapInArrow(run, "id long, elem array<long>, t array<long>")


def draws_sql(name: str, k: int) -> str:
    """A table name(j, a0, b0, ..., a4, b4) of the hashes of draws()."""
    rows = ", ".join(f"({j}, " + ", ".join(f"{x}::BIGINT" for i in range(5) for x in H.affine(j, f"cws:{i}")) + ")" for j in range(k))
    return f"{name}(j, " + ", ".join(f"a{i}, b{i}" for i in range(5)) + f") AS (VALUES {rows})"


def sample_sql(entries: str, hashes: str) -> str:
    """sample() in SQL: id, j, elem, t from entries(id, e, w)."""
    u = [f"(((a{i} * e + b{i}) % {H.P} + 0.5) / {H.P})" for i in range(5)]
    drawn = f"SELECT id, j, e, w, -ln({u[0]} * {u[1]}) AS r, -ln({u[2]} * {u[3]}) AS c, {u[4]} AS beta FROM {entries}, {hashes} WHERE w > 0"
    leveled = f"SELECT *, floor(ln(w) / r + beta) AS t FROM ({drawn})"
    return f"SELECT id, j, arg_min(e, ln(c) - r * (t - beta) - r) AS elem, arg_min(t, ln(c) - r * (t - beta) - r)::BIGINT AS t FROM ({leveled}) GROUP BY id, j"


def agreement(e1: Column, t1: Column, e2: Column, t2: Column) -> Column:
    same = F.zip_with(F.arrays_zip(e1.alias("e"), t1.alias("t")), F.arrays_zip(e2.alias("e"), t2.alias("t")), lambda a, b: a == b)
    return F.size(F.filter(same, lambda x: x)) / F.size(e1)


def overlap_estimate(r: Column, m: int) -> Column:
    return 2 * F.lit(m) * r / (1 + r)
