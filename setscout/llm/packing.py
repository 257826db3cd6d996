"""Best-fit packing of token sequences by repeated patterns of few lengths.

The lengths' histogram is all the planner sees. It enumerates the patterns of one, two or three
lengths that fill a sequence exactly, fits how often to repeat each by non-negative least squares
(an active-set method that brings patterns in by the gradient, many at a time), rounds the repeats
down to whole numbers that the histogram can serve, and packs what is left by best fit over the
histogram, longest first. Planning costs the same for any number of documents; its result is a list of
sequence kinds with repeats, which gives each piece its place by its rank among the pieces of its length.

Ranks need no single task: pieces are dealt to buckets by hash, ranked within (length, bucket), and offset by
running sums of the buckets' sizes.

Defined cases: null and empty texts are one piece (the end symbol alone); repeated rows get places of their own;
an empty table gives no rows; other columns are not touched.
"""

from __future__ import annotations

import bisect
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import bpe
from . import textblock as tb
from .bulk_bpe import BulkEncoder
from .session import bounded_batches, cut

SIZE = 2048
END_ID = 0
PATTERN_ROUNDS = 10
ENTERING = 160


def patterns(size: int, present: np.ndarray) -> np.ndarray:
    """(n, 3) lengths a >= b >= c >= 0 with a + b + c = size, all positive ones present in the histogram."""
    a = np.arange(1, size + 1)
    b = np.arange(0, size + 1)
    A, B = np.meshgrid(a, b, indexing="ij")
    C = size - A - B
    ok = (B <= A) & (C >= 0) & (C <= B)
    out = np.stack([A[ok], B[ok], C[ok]], axis=1)
    have = present.copy()
    have[0] = True
    return out[have[out].all(axis=1)]


def fit_repeats(pattern: np.ndarray, histogram: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Patterns in use and their non-negative repeats, by least squares on the histogram."""
    size = len(histogram) - 1
    used = np.zeros(0, np.int64)
    x = np.zeros(0)
    residual = histogram.astype(float)
    residual[0] = 0.0

    def matrix(which: np.ndarray) -> np.ndarray:
        m = np.zeros((size + 1, len(which)))
        for k in range(3):
            np.add.at(m, (pattern[which, k], np.arange(len(which))), 1.0)
        m[0] = 0.0
        return m

    for _ in range(PATTERN_ROUNDS):
        gain = residual[pattern].sum(axis=1) / np.sqrt((pattern > 0).sum(axis=1))
        gain[used] = -np.inf
        order = np.argsort(-gain)[: ENTERING * 40]
        taken = np.zeros(size + 1, dtype=bool)
        new = []
        for p in order:
            if gain[p] <= 1e-6 * max(1.0, histogram.max()) or len(new) >= ENTERING:
                break
            own = pattern[p][pattern[p] > 0]
            if not taken[own].any():
                taken[own] = True
                new.append(p)
        if not new:
            break
        used, x = np.append(used, new).astype(np.int64), np.append(x, np.zeros(len(new)))
        while True:
            m = matrix(used)
            gram = m.T @ m + 1e-9 * np.eye(len(used))
            z = np.linalg.solve(gram, m.T @ histogram)
            if (z > 0).all():
                x = z
                break
            low = z <= 0
            step = np.min(np.where(low, x / np.maximum(x - z, 1e-12), 1.0))
            x = x + step * (z - x)
            keep = ~(low & (x <= 1e-9))
            if keep.all():
                x = np.maximum(x, 0)
                keep = ~low
            used, x = used[keep], x[keep]
            if not len(used):
                break
        residual = histogram - (matrix(used) @ x if len(used) else 0)
        residual[0] = 0.0
    return used, x


def best_fit(left: np.ndarray, size: int) -> list[tuple[tuple[int, ...], int]]:
    """Sequence kinds (lengths, repeats) that pack a histogram of lengths, longest first into the
    fullest sequence with room. Equal sequences are handled together."""
    open_: dict[int, list[list]] = {}  # room -> [lengths, repeats]
    rooms: list[int] = []

    def put(room: int, kind: tuple[int, ...], n: int) -> None:
        if room not in open_:
            open_[room] = []
            bisect.insort(rooms, room)
        open_[room].append([kind, n])

    for length in range(size, 0, -1):
        n = int(left[length])
        while n:
            k = bisect.bisect_left(rooms, length)
            if k == len(rooms):
                per = size // length
                full, rest = divmod(n, per)
                if full:
                    put(size - per * length, (length,) * per, full)
                if rest:
                    put(size - rest * length, (length,) * rest, 1)
                break
            room = rooms[k]
            kind, have = open_[room].pop()
            if not open_[room]:
                del open_[room]
                rooms.pop(k)
            take = min(n, have)
            n -= take
            if have > take:
                put(room, kind, have - take)
            put(room - length, (*kind, length), take)
    return [(tuple(kind), n) for group in open_.values() for kind, n in group]


def plan(histogram: np.ndarray, size: int = SIZE) -> list[tuple[tuple[int, ...], int]]:
    """Sequence kinds (lengths, repeats) that hold each length exactly as often as the histogram."""
    left = histogram.astype(np.int64).copy()
    left[0] = 0
    kinds: list[tuple[tuple[int, ...], int]] = []
    found = patterns(size, left > 0)
    if len(found):
        used, x = fit_repeats(found, left)
        for k in np.argsort(-x):
            own = [int(v) for v in found[used[k]] if v]
            n = min(int(np.floor(x[k] + 1e-6)), *(int(left[v]) // own.count(v) for v in own))
            if n > 0:
                kinds.append((tuple(own), n))
                for v in own:
                    left[v] -= n
    return kinds + best_fit(left, size)


def places(kinds: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, end rank, first sequence, offset): where the pieces of a length go, by rank."""
    rank: dict[int, int] = {}
    out, sequence = [], 0
    for lengths, n in kinds:
        offset = 0
        for v in lengths:
            at = rank.get(v, 0)
            out.append((v, at, at + n, sequence, offset))
            rank[v] = at + n
            offset += v
        sequence += n
    return out


def pieces(docs: DataFrame, path: str | None = None, size: int = SIZE) -> DataFrame:
    """doc_id, row (its twin's number), piece, start, length, ids_crc32: each document's tokens and the end symbol, cut at `size`."""
    path = bpe.vocabulary(path)

    @tb.releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = bpe._encoder(BulkEncoder, path)
        for batch in batches:
            ids = batch.column("doc_id")
            data, offsets = tb.raw(batch.column("text"))
            for i, j in tb.blocks(offsets):
                block = data[offsets[i] : offsets[j]]
                tokens, count = encoder.tokens(block, tb.words(block, offsets[i : j + 1] - offsets[i]))
                whole = np.full(len(tokens) + len(count), END_ID, "<u4")  # each document's ids, then the end symbol
                whole[np.arange(len(tokens)) + np.repeat(np.arange(len(count)), count)] = tokens
                count = count + 1
                begin = np.cumsum(count) - count
                n = -(-count // size)
                doc = np.repeat(np.arange(len(count)), n)
                piece = np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)
                length = np.minimum(count[doc] - piece * size, size)
                at = 4 * (begin[doc] + piece * size)
                blob = memoryview(whole.tobytes())
                crc = [zlib.crc32(blob[a:b]) for a, b in zip(at.tolist(), (at + 4 * length).tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [ids[i:j].take(pa.array(doc)), pa.array(piece.astype(np.int32)), pa.array(piece * size), pa.array(length), pa.array(crc, pa.int64())],
                    names=["doc_id", "piece", "start", "length", "ids_crc32"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def pack(docs: DataFrame, path: str | None = None, size: int = SIZE, least_buckets: int = 512, rows_a_bucket: int = 100_000) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for every piece of every row of docs."""
    bounded_batches(docs.sparkSession)
    spark = docs.sparkSession
    cuts = cut(pieces(docs, path, size))
    counts = cuts.groupBy("length").agg(F.count("*").alias("n"))  # at most `size` rows
    histogram = np.zeros(size + 1, np.int64)
    for length, n in counts.collect():
        histogram[length] = n
    where = places(plan(histogram, size))
    n_buckets = max(least_buckets, int(histogram.sum()) // rows_a_bucket)
    dealt = cuts.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(n_buckets)))
    sizes = dealt.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    order = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = sizes.select("length", "bucket", F.coalesce(F.sum("n").over(order), F.lit(0)).alias("base"))
    inside = Window.partitionBy("length", "bucket").orderBy(*(F.col(c).asc_nulls_first() for c in ("doc_id", "piece", "ids_crc32")))
    ranked = dealt.withColumn("rank", F.row_number().over(inside) - 1).join(base, ["length", "bucket"]).withColumn("rank", F.col("rank") + F.col("base"))
    # the plan has a few rows for each of `size` lengths, however many documents there are
    plan_rows = spark.createDataFrame(where, "length long, low long, high long, first long, offset long") if where else spark.createDataFrame([], "length long, low long, high long, first long, offset long")
    p = plan_rows.withColumnRenamed("length", "plan_length")
    return ranked.join(F.broadcast(p), (F.col("length") == F.col("plan_length")) & (F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high"))).select(
        "doc_id", "piece", "start", "length", "ids_crc32", (F.col("first") + F.col("rank") - F.col("low")).alias("sequence_id"), "offset"
    )


def pack_stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the packing plan of the documents."""
    return pack(docs)
