"""Minwise signatures: plain, padded on one or both sides, and their matches.

A set's pads are always the first M - f of one shared list, so the minimum over a padded set is the smaller of the set's own and
a prefix minimum of the list, which drops at about ln M places. Signatures equal those of explicitly padded sets bit for bit, at
the cost of the sets alone; they are made in one narrow Arrow stage without a shuffle."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hashing as H


def stats(sf: DataFrame, declared: int | None = None) -> int:
    """M: the largest set's size, or a declared bound."""
    return declared if declared is not None else int(sf.agg(F.max("f")).head()[0] or 0)


def pad_records(block: str, m: int, k: int, seed: int = H.SEED) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each hash function where the prefix minimum of the pads drops (number of pads) and to what."""
    codes = H.pad_codes(block, m)
    out = []
    for a, b in zip(*H.affines(k, seed), strict=True):
        low = np.minimum.accumulate((a * codes + b) % H.P) if m else codes
        at = np.flatnonzero(np.r_[True, low[1:] < low[:-1]]) if m else np.zeros(0, np.int64)
        out.append((at + 1, low[at]))
    return out


def flat_sets(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(values, offsets) of an array column; null is empty."""
    a = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    a = pa.compute.fill_null(a, pa.scalar([], a.type)) if a.null_count else a
    off = np.asarray(a.offsets).astype(np.int64)
    return a.values.to_numpy(zero_copy_only=False)[off[0] : off[-1]], off - off[0]


HASHED_AT_ONCE = 1 << 13  # their products stay in the cache


def distinct(values: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
    """(the different values, where each place's value is among them); None where few repeat and `values` are left as they are."""
    some, at = np.unique(values, return_inverse=True)
    return (some, at) if len(some) < 0.8 * len(values) else (values, None)


def minima(values: np.ndarray, offsets: np.ndarray, k: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """(which sets are not empty, (sets, k) minima of those). A value is hashed once a pass, wherever it stands; the most frequent come first, so that what most
    places read of a pass stays in the cache."""
    full = np.diff(offsets) > 0
    out = np.empty((k, int(full.sum())), np.uint32)
    if full.any():
        coded = pa.array(values).dictionary_encode()
        some, at = coded.dictionary.to_numpy(), coded.indices.to_numpy()
        order = np.argsort(-np.bincount(at, minlength=len(some)), kind="stable")
        rank = np.empty(len(some), np.uint32)
        rank[order] = np.arange(len(some), dtype=np.uint32)
        some, at = some[order].astype(np.int64), pa.array(rank[at])
        if len(some) > 0.8 * len(values):
            some, at = values.astype(np.int64), None
        starts, h = offsets[:-1][full], np.empty(len(some), np.uint32)
        for j, (a, b) in enumerate(zip(*H.affines(k, seed), strict=True)):
            for i in range(0, len(some), HASHED_AT_ONCE):
                h[i : i + HASHED_AT_ONCE] = H.residues32(a, some[i : i + HASHED_AT_ONCE], b)
            own = h if at is None else pa.compute.take(pa.array(h), at, boundscheck=False).to_numpy()
            np.minimum.reduceat(own, starts, out=out[j])
    return full, out.T


def signature(sf: DataFrame, k: int, seed: int = H.SEED, block: str | None = None, m: int = 0) -> DataFrame:
    """id, f, sig: the k minima of each set; with a block its pads up to m are part of the set. Null for an empty set without pads."""
    pads = pad_records(block, m, k, seed) if block else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            values, offsets = flat_sets(b.column("elems"))
            full, low = minima(values, offsets, k, seed)
            sig = np.full((b.num_rows, k), np.iinfo(np.int64).max)
            sig[full] = low
            if pads is not None:
                n = m - np.diff(offsets)
                if (n < 0).any():
                    raise ValueError("a set is larger than M")
                for j, (at, h) in enumerate(pads):
                    spot = np.searchsorted(at, n, side="right") - 1
                    own = spot >= 0
                    sig[own, j] = np.minimum(sig[own, j], h[spot[own]])
                full = full | (n > 0)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * k), pa.array(sig.ravel()), mask=pa.array(~full))
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("f"), lists], names=["id", "f", "sig"])

    return sf.select("id", "elems", "f").mapInArrow(run, "id long, f int, sig array<long>")


def _hash(a: int, b: int):
    return lambda e: (F.lit(a) * e + F.lit(b)) % H.P


def signature_expressions(sf: DataFrame, k: int, seed: int = H.SEED) -> DataFrame:
    """signature() without pads, by built-in functions alone."""
    a, b = H.affines(k, seed)
    one = [F.array_min(F.transform("elems", _hash(int(x), int(y)))) for x, y in zip(a, b, strict=True)]
    return sf.select("id", "f", F.when(F.col("f") > 0, F.array(*one)).alias("sig"))


def signature_agg(sf: DataFrame, k: int, seed: int = H.SEED) -> DataFrame:
    """id, j, h by exploding and grouping; minima are combined before the shuffle."""
    hs = F.array(*(F.struct(F.lit(j).alias("j"), F.lit(int(a)).cast("long").alias("a"), F.lit(int(b)).cast("long").alias("b")) for j, (a, b) in enumerate(zip(*H.affines(k, seed), strict=True))))
    rows = sf.select("id", F.explode("elems").alias("e")).select("id", "e", F.explode(hs).alias("s"))
    return rows.groupBy("id", F.col("s.j").alias("j")).agg(F.min((F.col("s.a") * F.col("e") + F.col("s.b")) % H.P).alias("h"))


def materialise(sf: DataFrame, m: int, block: str) -> DataFrame:
    """Sets with their pads written out: the explicit twin of padding."""
    pad = F.transform(F.sequence(F.lit(0), F.greatest(F.lit(m) - F.col("f") - 1, F.lit(0))), lambda i: H.base31(F.concat(F.lit(f"pad:{block}:"), i.cast("string"))))
    return sf.select("id", F.when(F.col("f") < m, F.concat("elems", pad)).otherwise(F.col("elems")).alias("elems")).withColumn("f", F.size("elems"))


def long_signature(sig: DataFrame) -> DataFrame:
    return sig.where("sig is not null").select("id", F.posexplode("sig").alias("j", "h"))


def match_fraction(a: Column, b: Column) -> Column:
    same = F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + x)
    return same / F.size(a)


def overlap_from_resemblance(r: Column, fx: Column, fq: Column) -> Column:
    return r * (fx + fq) / (1 + r)


def matches(qs: DataFrame, xs: DataFrame) -> DataFrame:
    """qid, id, matches: equal positions of signatures, found by joining equal (position, value)."""
    q = long_signature(qs).withColumnRenamed("id", "qid")
    return q.join(long_signature(xs), ["j", "h"]).groupBy("qid", "id").agg(F.count("*").alias("matches"))


MOST_QUERIES = 100_000


def query_batch(q: DataFrame, *columns: str) -> list:
    """The rows of a query batch, of a checked size: they go to all tasks."""
    rows = q.select(*columns).limit(MOST_QUERIES + 1).collect()
    if len(rows) > MOST_QUERIES:
        raise ValueError("too many queries for one batch")
    return rows


def keep_best(ids: np.ndarray, scores: np.ndarray, more_ids: np.ndarray, more: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
    """The t best (score, then smaller id) of each row of two (queries, n) blocks of ids and scores."""
    ids, scores = np.concatenate((ids, more_ids), axis=1), np.concatenate((scores, more), axis=1)
    best = np.lexsort((ids, -scores), axis=1)[:, :t]
    return np.take_along_axis(ids, best, axis=1), np.take_along_axis(scores, best, axis=1)


FEW_CODES = 8  # of the queries at a position: it is compared by a matrix product, others by lists of the queries with a code
PRODUCT_GAIN = 500  # pairs that a matrix product counts while one is listed
PRODUCT_CELLS = 1 << 24  # numbers of its matrix of queries
NO_CODE = np.iinfo(np.int64).min
BLOCK_CELLS = 1 << 22  # pairs of a query and a set that are held at once
BLOCK_HITS = 1 << 22  # equal positions that are listed at once


class Position:
    """The codes of a query batch at one position, and which queries have each."""

    def __init__(self, codes: np.ndarray):
        self.codes, inverse, counts = np.unique(codes, return_inverse=True, return_counts=True)
        self.inverse, self.counts, self.starts = (a.astype(np.int32) for a in (inverse, counts, np.cumsum(counts) - counts))
        self.order = np.argsort(inverse, kind="stable").astype(np.int32)

    def find(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(rows of x whose code a query has, the code's place)."""
        at = np.minimum(np.searchsorted(self.codes, x), max(len(self.codes) - 1, 0))
        row = np.flatnonzero(self.codes[at] == x) if len(self.codes) else np.zeros(0, np.int64)
        return row, at[row]

    def pairs(self, x: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(query, row of x) of equal codes, about BLOCK_HITS at a time."""
        row, at = self.find(x)
        n = self.counts[at].astype(np.int64)
        part = np.cumsum(n) // BLOCK_HITS
        for own in np.split(np.arange(len(row)), np.flatnonzero(np.diff(part)) + 1) if len(row) else []:
            m = n[own]
            yield self.order[np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m) + np.repeat(self.starts[at[own]], m)], np.repeat(row[own], m)


class EqualPositions:
    """The numbers of equal positions of a query batch's signatures and a block of others, up to each k of `ks`."""

    def __init__(self, q: np.ndarray, ks: list[int]):
        self.n, self.ks, self.parts, self.common = len(q), sorted(ks), [], None
        at = 0
        for k in self.ks:
            every = [(j, Position(q[:, j])) for j in range(at, k)]
            few = [(j, p) for j, p in every if len(p.codes) <= FEW_CODES]
            # one code is no column, two are the signs of one, others have a column each
            first = np.cumsum([0, *(c - 1 if (c := len(p.codes)) <= 2 else c for _, p in few)])
            hot = np.zeros((len(q), int(first[-1])), np.float32)
            for f, (_, p) in zip(first[:-1], few, strict=True):
                if len(p.codes) == 2:
                    hot[:, f] = 2 * p.inverse - 1
                elif len(p.codes) > 2:
                    hot[np.arange(len(q)), f + p.inverse] = 1
            self.parts.append((few, first, hot, [(j, p) for j, p in every if len(p.codes) > FEW_CODES]))
            for _, p in every:
                p.inverse = None  # only `hot` is made of it
            at = k

    def _choose(self, x: np.ndarray) -> None:
        """Which codes of many a matrix product counts from now on, by a first block: those that many queries and many sets have."""
        self.common = []
        for _, _, _, many in self.parts:
            found = []
            for j, p in many:
                gain = np.bincount(p.find(x[:, j])[1], minlength=len(p.codes)) * p.counts.astype(float) * PRODUCT_GAIN
                own = np.flatnonzero(gain > self.n * len(x))
                found += zip(-gain[own], [j] * len(own), own, [p] * len(own), strict=True)
            found = sorted(found, key=lambda f: f[:3])[: PRODUCT_CELLS // max(self.n, 1) // len(self.parts)]
            common = np.zeros((self.n, len(found)), np.float32)
            for f, (_, _, at, p) in enumerate(found):
                common[p.order[p.starts[at] : p.starts[at] + p.counts[at]], f] = 1
            self.common.append((np.array([j for _, j, _, _ in found], np.int64), np.array([p.codes[at] for _, _, at, p in found], np.int64), common))

    def count(self, x: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(k, (queries, rows of x) numbers); the array is used again for the next k."""
        total, rare = np.zeros((self.n, len(x)), np.float32), x
        if self.common is None:
            self._choose(x)
        for k, (few, first, hot, many), (often, codes, common) in zip(self.ks, self.parts, self.common, strict=True):
            if len(often):
                same = x.T[often] == codes[:, None]
                total += common @ same.astype(np.float32)
                rare = x.copy() if rare is x else rare
                for j, own in zip(often, same, strict=True):
                    rare[own, j] = NO_CODE
            if few:
                own, every = np.zeros((hot.shape[1], len(x)), np.float32), np.zeros(len(x), np.float32)
                for f, (j, p) in zip(first[:-1], few, strict=True):
                    row, at = p.find(x[:, j])
                    if len(p.codes) == 1:
                        every[row] += 1
                    elif len(p.codes) == 2:
                        own[f, row] = at - 0.5  # half a point more for an equal code, half a point less for the other
                        every[row] += 0.5
                    else:
                        own[f + at, row] = 1
                total += hot @ own
                total += every
            for j, p in many:
                for query, row in p.pairs(rare[:, j]):
                    total[query, row] += 1  # a query has one code at a position, so no cell comes twice
            yield k, total


LEAST_SORTED = 1 << 16  # rows that wait for a sort


class Best:
    """The t best (score, then smaller id) of each of n queries, over blocks. What may be among them waits until there is enough for a sort."""

    def __init__(self, n: int, t: int):
        self.n, self.t, self.waiting, self.first = n, t, [], True
        self.kept = tuple(np.zeros(0, np.int64) for _ in range(3))
        self.least, self.last = np.ones(n, np.float32), np.full(n, np.iinfo(np.int64).max)  # what a new one must reach, and with a smaller id than

    def add(self, ids: np.ndarray, scores: np.ndarray) -> None:
        """(queries, sets) scores of the sets `ids`; 0 is none."""
        n, m = scores.shape
        if self.first and m > self.t:  # nothing is known of what is needed: the best of each query, without a sort of all
            order = np.argsort(ids, kind="stable")
            key = np.arange(m) - scores[:, order].astype(np.int64) * m
            row = order[np.argpartition(key, self.t - 1, axis=1)[:, : self.t]].ravel()
            query = np.repeat(np.arange(n), self.t)
            own = scores[query, row] >= 1
        else:
            query, row = np.divmod(np.flatnonzero(scores >= self.least[:, None]), max(m, 1))
            own = (scores[query, row] > self.least[query]) | (ids[row] < self.last[query])
        query, row = query[own], row[own]
        self.waiting.append((query, ids[row], scores[query, row].astype(np.int64)))
        if self.first or sum(len(w[0]) for w in self.waiting) >= max(self.n * self.t, LEAST_SORTED):
            self._sort()
        self.first = False

    def _sort(self) -> None:
        query, id_, score = (np.concatenate(c) for c in zip(self.kept, *self.waiting, strict=True))
        order = np.lexsort((id_, -score, query))
        query = query[order]
        place = np.arange(len(query)) - np.searchsorted(query, query)
        kept = order[place < self.t]
        full = place == self.t - 1
        self.least[query[full]], self.last[query[full]] = score[order][full], id_[order][full]
        self.kept, self.waiting = (query[place < self.t], id_[kept], score[kept]), []

    def rows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(queries, ids, scores), best first."""
        if self.waiting:
            self._sort()
        return self.kept

    query, id, score = (property(lambda self, i=i: self.rows()[i]) for i in range(3))


def bounded(q: DataFrame) -> DataFrame:
    """A query batch whose size is checked: query_batch() for what stays in Spark."""
    if q.limit(MOST_QUERIES + 1).count() > MOST_QUERIES:
        raise ValueError("too many queries for one batch")
    return q


def query_signatures(q: DataFrame, schemes: list) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """By scheme the ids and signatures of a query batch, made in one job."""
    rows = reduce(DataFrame.unionByName, [s.query(q).where("sig is not null").select(F.lit(s.name).alias("scheme"), "id", "sig") for s in schemes]).toArrow()
    out = {}
    for s in schemes:
        own = rows.filter(pa.compute.equal(rows.column("scheme"), s.name))
        out[s.name] = own.column("id").to_numpy(), flat_sets(own.column("sig"))[0].reshape(own.num_rows, -1) if own.num_rows else np.zeros((0, 0), np.int64)
    return out


def scan_matches(qs: DataFrame | tuple[np.ndarray, np.ndarray], xs: DataFrame, ks: list[int], t: int = 10) -> DataFrame:
    """k, qid, id, matches, rank: for each k of `ks` the t sets with the most equal positions among the first k, by comparing the query batch (or its ids and
    signatures) with all signatures; a task emits t rows a query at most. Positions of few codes, which most pairs would share, are counted by a matrix product,
    others by lists of the queries with a code."""
    if isinstance(qs, tuple):
        qid, q = qs[0], qs[1][:, : max(ks)]
    else:
        asked = [r for r in query_batch(qs, "id", "sig") if r.sig is not None]
        qid, q = np.array([r.id for r in asked], np.int64), np.array([r.sig[: max(ks)] for r in asked], np.int64).reshape(len(asked), -1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = {k: Best(len(qid), t) for k in ks}
        equal = EqualPositions(q, ks) if len(qid) else None
        rows = max(1, min(4096, BLOCK_CELLS // max(len(qid), 1)))
        for batch in batches:
            for i in range(0, batch.num_rows if len(qid) else 0, rows):
                b = batch.slice(i, rows)
                b = b.filter(b.column("sig").is_valid())
                if not b.num_rows:
                    continue
                values, _ = flat_sets(b.column("sig"))
                for k, count in equal.count(values.reshape(b.num_rows, -1)):
                    best[k].add(b.column("id").to_numpy(), count)
        for k, own in best.items():
            query, id_, score = own.rows()
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(query), k, np.int32)), pa.array(qid[query]), pa.array(id_), pa.array(score)], names=["k", "qid", "id", "matches"])

    w = Window.partitionBy("k", "qid").orderBy(F.desc("matches"), "id")
    found = xs.select("id", "sig").mapInArrow(run, "k int, qid long, id long, matches long")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= t)


def top(df: DataFrame, score: str, t: int = 10) -> DataFrame:
    """The t best rows of each query, ties by id; `rank` from 1."""
    w = Window.partitionBy("qid").orderBy(F.desc(score), "id")
    return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= t)


def merge(a: Column, b: Column) -> Column:
    """Signature of the union of two sets: positionwise minimum. Never for filled bins."""
    return F.zip_with(a, b, lambda x, y: F.least(x, y))
