"""One-pass sketches: one hash, k bins, the smallest offset in each, empty bins filled from a neighbour."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hashing as H
from .signatures import flat_sets


EMPTY = np.iinfo(np.int64).max


def width(k: int) -> int:
    return -(-H.P // k)


def _bins(sets: int, row: np.ndarray, values: np.ndarray, k: int, seed: int) -> np.ndarray:
    """(sets, k) offsets; int64 max where a bin is empty."""
    a, b = H.affine(0, seed)
    h, w = (a * values + b) % H.P, width(k)
    out = np.full(sets * k, EMPTY)
    np.minimum.at(out, row * k + h // w, h % w)
    return out.reshape(sets, k)


def _binner(k: int, seed: int, block: str | None, m: int) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
    """(values, offsets) of sets -> (sets, k) offsets of their bins, with pads."""
    drops = []
    if block and m:
        a, b = H.affine(0, seed)
        h = (a * H.pad_codes(block, m) + b) % H.P
        w = width(k)
        for j in range(k):
            own = np.flatnonzero(h // w == j)
            low = np.minimum.accumulate(h[own] % w) if len(own) else own
            keep = np.flatnonzero(np.r_[True, low[1:] < low[:-1]]) if len(own) else own
            drops.append((own[keep] + 1, low[keep]))

    def bins_of(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        n = len(offsets) - 1
        bins = _bins(n, np.repeat(np.arange(n), np.diff(offsets)), values, k, seed)
        pads = m - np.diff(offsets)
        for j, (at, low) in enumerate(drops):
            spot = np.searchsorted(at, pads, side="right") - 1
            own = spot >= 0
            bins[own, j] = np.minimum(bins[own, j], low[spot[own]])
        return bins

    return bins_of


def sketch(sf: DataFrame, k: int, seed: int = H.SEED, block: str | None = None, m: int = 0) -> DataFrame:
    """id, f, bins: offsets of k bins, null where empty. With a block the set's pads up to m are elements too: a bin's pad minimum is a
    prefix minimum over the shared list, so only its drops are kept."""
    bins_of = _binner(k, seed, block, m)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flat = bins_of(*flat_sets(batch.column("elems"))).ravel()
            inner = pa.array(flat, mask=flat == EMPTY)
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("f"), pa.ListArray.from_arrays(pa.array(np.arange(batch.num_rows + 1, dtype=np.int32) * k), inner)], names=["id", "f", "bins"])

    return sf.select("id", "elems", "f").mapInArrow(run, "id long, f int, bins array<long>")


def sketch_agg(sf: DataFrame, k: int, seed: int = H.SEED) -> DataFrame:
    """id, bin, off of the bins that are not empty, by grouping."""
    a, b = H.affine(0, seed)
    h = (F.lit(a) * F.col("e") + F.lit(b)) % H.P
    return sf.select("id", F.explode("elems").alias("e")).select("id", F.floor(h / width(k)).cast("long").alias("bin"), (h % width(k)).alias("off")).groupBy("id", "bin").agg(F.min("off").alias("off"))


def fill(bins: DataFrame, k: int, step: int | None = None, direction: str = "right", seed: int = H.SEED) -> DataFrame:
    """id, f, sig: each empty bin takes the value of the nearest bin that was not empty, to the right and around, plus distance * step
    (step >= bin width, so value and distance stay apart). direction "random": a bit for each bin, the same for all sets, picks the side. All empty: null."""
    filled = _filler(k, step, direction, seed)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v = b.column("bins").flatten()
            have = ~np.asarray(v.is_null()).reshape(-1, k)
            yield _signatures(b, have.any(axis=1), filled(have, v.fill_null(0).to_numpy(zero_copy_only=False).reshape(-1, k)))

    return bins.select("id", "f", "bins").mapInArrow(run, "id long, f int, sig array<long>")


def _filler(k: int, step: int | None, direction: str, seed: int) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
    """(rows, k) which bins have a value, and the values -> values of all bins; a side that no bin borrows from is not made."""
    step = width(k) if step is None else step
    left = np.array([direction == "random" and H.base31_py(f"dir:{seed}:{i}") % 2 == 1 for i in range(k)])

    def borrow(have: np.ndarray, value: np.ndarray) -> np.ndarray:
        at = np.where(np.concatenate((have, have), axis=1), np.arange(2 * k), 4 * k)
        near = np.minimum.accumulate(at[:, ::-1], axis=1)[:, ::-1][:, :k]
        near = np.where(near >= 4 * k, 0, near)
        return np.take_along_axis(value, near % k, axis=1) + (near - np.arange(k)) * step

    def filled(have: np.ndarray, value: np.ndarray) -> np.ndarray:
        if not left.any():
            return borrow(have, value)
        return np.where(left, borrow(have[:, ::-1], value[:, ::-1])[:, ::-1], borrow(have, value))

    return filled


def _signatures(b: pa.RecordBatch, full: np.ndarray, sig: np.ndarray) -> pa.RecordBatch:
    """id and f of the rows with their signatures; null where not `full`."""
    n, k = sig.shape
    lists = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * k), pa.array(np.ascontiguousarray(sig).ravel()), mask=pa.array(~full))
    return pa.RecordBatch.from_arrays([b.column("id"), b.column("f"), lists], names=["id", "f", "sig"])


def fill_window(bins: DataFrame, k: int, step: int | None = None) -> DataFrame:
    """id, bin, value: the fill to the right by a window over the doubled list of bins (the twin of fill())."""
    step = width(k) if step is None else step
    rows = bins.select("id", F.posexplode("bins").alias("bin", "off"))
    twice = rows.unionByName(rows.withColumn("bin", F.col("bin") + k)).withColumn("at", F.when(F.col("off").isNotNull(), F.struct("bin", "off")))
    w = Window.partitionBy("id").orderBy("bin").rowsBetween(0, Window.unboundedFollowing)
    near = F.first("at", ignorenulls=True).over(w)
    return twice.withColumn("near", near).where(F.col("bin") < k).select("id", "bin", (F.col("near.off") + (F.col("near.bin") - F.col("bin")) * step).alias("value"))


FILL_CELLS = 1 << 17  # bins that are filled at once


def signature(sf: DataFrame, k: int, seed: int = H.SEED, block: str | None = None, m: int = 0, direction: str = "right") -> DataFrame:
    """fill() of sketch(), in one stage: bins do not leave the task that makes them."""
    bins_of, filled = _binner(k, seed, block, m), _filler(k, None, direction, seed)
    rows = max(1, FILL_CELLS // k)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, rows):
                b = batch.slice(i, rows)
                bins = bins_of(*flat_sets(b.column("elems")))
                have = bins != EMPTY
                yield _signatures(b, have.any(axis=1), filled(have, bins))

    return sf.select("id", "elems", "f").mapInArrow(run, "id long, f int, sig array<long>")


def skip_empty(a: Column, b: Column) -> Column:
    """Matches over bins that are not empty on both sides."""
    same = F.size(F.filter(F.zip_with(a, b, lambda x, y: x.eqNullSafe(y) & x.isNotNull()), lambda v: v))
    both = F.size(F.filter(F.zip_with(a, b, lambda x, y: x.isNull() & y.isNull()), lambda v: v))
    return same / (F.size(a) - both)


def merge(a: Column, b: Column) -> Column:
    """Sketch of the union of two sets, for bins before filling."""
    return F.zip_with(a, b, lambda x, y: F.least(F.coalesce(x, y), F.coalesce(y, x)))
