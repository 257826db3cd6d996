"""Near-duplicate embeddings by PCA-ordered tiled comparison.

Principal components of all vectors (their second moments are summed by Spark) order the dimensions. Vectors are
dealt to groups of about `group_rows`: boxes in the leading dimensions, from a tree that halves a bounded sample (the SAMPLE vectors with the
smallest hashes), and hash parts of boxes that cannot be halved, such as copies of one vector. Each pair of groups is one task's work, so every pair of
vectors meets once; but unit vectors whose cosine reaches the threshold are at most sqrt(2 - 2 threshold) apart, in any dimensions, so groups
whose boxes are farther apart do not meet at all. The sample decides only how evenly work is dealt, not what is found. Inside a task tiles are compared: the products of the leading dimensions are
accumulated first, the rest is bounded by the product of the suffix norms, and a pair whose bound stays below the threshold is
given up; what survives the steps is decided by the whole cosine in double precision on the vectors as they
came. A task returns counts and the edges of a spanning star for each of its local components, never its pairs.

Defined cases: null vectors, zero vectors and those with null or non-finite components link with nothing; vectors of
different lengths do not link; rows that share vec_id and vector are one vector and get equal results; rows with the same vec_id and
different vectors are compared as vectors but not counted as links of each other; an empty table gives no rows; other columns are
not touched.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import components, smallest_roots
from .session import bounded_batches, cut

STEPS = (16, 32)
SAMPLE, LEADING = 20_000, 8  # vectors that place the boxes, dimensions that they are cut in
TILE = 1024
GROUP_ROWS = 8192


def usable(column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(length, rows, matrix): the usable vectors of a batch by their length."""
    a = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    a = a.cast(pa.list_(pa.float64()))
    starts = np.asarray(a.offsets)
    values = a.values.to_numpy(zero_copy_only=False).astype(float)  # null components are NaN
    size = np.where(np.asarray(a.is_valid()), np.diff(starts), 0)
    for d in np.unique(size[size > 0]):
        rows = np.flatnonzero(size == d)
        x = values[starts[rows][:, None] + np.arange(d)]
        norm = np.sqrt((x * x).sum(axis=1))
        ok = np.isfinite(norm) & (norm > 0)
        yield int(d), rows[ok], x[ok]


def principal_axes(vectors: DataFrame, column: str = "embedding") -> dict[int, np.ndarray]:
    """For each vector length its axes, strongest first, from the second moments of all unit vectors."""

    def moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for b in batches:
            for d, _, x in usable(b.column(0)):
                u = x / np.sqrt((x * x).sum(axis=1))[:, None]
                held[d] = held.get(d, 0) + u.T @ u
        for d, m in held.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(d * d, d, np.int32)), pa.array(np.arange(d * d, dtype=np.int32)), pa.array(m.ravel())], names=["d", "cell", "m"])

    cells = vectors.select(column).mapInArrow(moments, "d int, cell int, m double").groupBy("d", "cell").agg(F.sum("m").alias("m"))
    got = cells.toArrow()  # d * d numbers for each length
    out = {}
    d, cell, m = (got[c].to_numpy() for c in ("d", "cell", "m"))
    for k in np.unique(d):
        mine = d == k
        full = np.zeros(k * k)
        full[cell[mine]] = m[mine]
        _, axes = np.linalg.eigh(full.reshape(k, k))
        out[int(k)] = axes[:, ::-1]
    return out


def _close(a: np.ndarray, b: np.ndarray, ra: np.ndarray, rb: np.ndarray, ta: list, tb_: list, na: np.ndarray, nb: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of a tile with cosine >= threshold. ra, rb: rotated unit vectors; ta, tb_: their suffix norms at STEPS."""
    low = threshold - 1e-9
    at, part = 0, None
    i = j = None
    for k, p in enumerate(STEPS):
        p = min(p, ra.shape[1])
        if i is None:
            more = ra[:, at:p] @ rb[:, at:p].T
            part = more if part is None else part + more
            i, j = np.nonzero(part >= low - ta[k][:, None] * tb_[k][None, :])
            part = part[i, j] if len(i) < 0.2 * ra.shape[0] * rb.shape[0] else part
            if part.ndim == 2 and k + 1 < len(STEPS):
                i = None
        else:
            part = part + np.einsum("ij,ij->i", ra[i, at:p], rb[j, at:p])
            keep = part >= low - ta[k][i] * tb_[k][j]
            i, j, part = i[keep], j[keep], part[keep]
        at = p
        if i is not None and not len(i):
            return i, j
    out_i, out_j = [], []
    for s in range(0, len(i), 1 << 17):
        x, y = i[s : s + (1 << 17)], j[s : s + (1 << 17)]
        sure = np.einsum("ij,ij->i", a[x], b[y]) / (na[x] * nb[y]) >= threshold
        out_i.append(x[sure])
        out_j.append(y[sure])
    return np.concatenate(out_i), np.concatenate(out_j)


class Boxes:
    """Groups of rotated unit vectors: boxes of the leading dimensions, each in `parts` hash parts."""

    def __init__(self, sample: np.ndarray, rows: float, group_rows: int):
        """sample: leading coordinates of some vectors; rows: how many vectors each of them stands for."""
        p = sample.shape[1]
        self.nodes: list[tuple[int, float, int, int]] = []  # dimension, cut, places of the two halves; a leaf is -1, its first group, parts
        self.size, self.bounds = 0, (np.zeros((0, p)), np.zeros((0, p)))
        open_ = [(np.arange(len(sample)), self._place())]
        while open_:
            at, place = open_.pop()
            size = len(at) * rows
            spread = np.ptp(sample[at], axis=0) if len(at) else np.zeros(p)
            k = int(spread.argmax()) if p else 0
            cut_ = float(np.median(sample[at, k])) if size > group_rows and spread.max(initial=0) > 0 else 0.0
            right = sample[at, k] >= cut_ if p else np.zeros(len(at), bool)
            if size <= group_rows or not spread.max(initial=0) > 0 or right.all() or not right.any():
                parts = max(1, int(np.ceil(size / group_rows)))
                self.nodes[place] = (-1, 0.0, self.size, parts)
                self.size += parts
                continue
            left, over = self._place(), self._place()
            self.nodes[place] = (k, cut_, left, over)
            open_ += [(at[~right], left), (at[right], over)]

    def _place(self) -> int:
        self.nodes.append((-1, 0.0, 0, 1))
        return len(self.nodes) - 1

    def groups(self, x: np.ndarray, key: np.ndarray) -> np.ndarray:
        """The group of each vector, from its leading coordinates and a hash."""
        out = np.zeros(len(x), np.int64)
        open_ = [(0, np.arange(len(x)))]
        while open_:
            place, at = open_.pop()
            k, cut_, a, b = self.nodes[place]
            if k < 0:
                out[at] = a + key[at].astype(np.uint64) % np.uint64(b)
            elif len(at):
                right = x[at, k] >= cut_
                open_ += [(a, at[~right]), (b, at[right])]
        return out

    def bound(self, group: np.ndarray, k: np.ndarray, low: np.ndarray, high: np.ndarray) -> None:
        """Take the least and greatest coordinate k of all vectors of each group."""
        p = self.bounds[0].shape[1]
        self.bounds = np.full((self.size, p), np.inf), np.full((self.size, p), -np.inf)
        self.bounds[0][group, k], self.bounds[1][group, k] = low, high

    def partners(self, group: int, threshold: float) -> np.ndarray:
        """Groups, itself included, that may hold a vector whose cosine with one of this group reaches the threshold."""
        low, high = self.bounds
        gap = np.maximum(0, np.maximum(low - high[group], low[group] - high))
        return np.flatnonzero((gap * gap).sum(axis=1) <= 2 - 2 * threshold + 1e-9)


def extents(batches: Iterator[pa.RecordBatch], axes: dict[int, np.ndarray], boxes: dict[int, Boxes]) -> Iterator[pa.RecordBatch]:
    """d, g, k, low, high: the least and greatest of each leading coordinate in each group, of the vectors of a task."""
    held: dict[tuple[int, int], np.ndarray] = {}
    for b in batches:
        for d, at, x in usable(b.column("embedding")):
            lead = (x / np.sqrt((x * x).sum(axis=1))[:, None] @ axes[d])[:, :LEADING]
            g = boxes[d].groups(lead, b.column("gkey").to_numpy()[at])
            for mine in np.unique(g):
                own = lead[g == mine]
                now = np.array([own.min(axis=0), own.max(axis=0)])
                old = held.get((d, int(mine)))
                held[d, int(mine)] = now if old is None else np.array([np.minimum(old[0], now[0]), np.maximum(old[1], now[1])])
    for (d, g), e in held.items():
        p = e.shape[1]
        yield pa.RecordBatch.from_arrays([pa.array(np.full(p, d, np.int32)), pa.array(np.full(p, g)), pa.array(np.arange(p, dtype=np.int32)), pa.array(e[0]), pa.array(e[1])], names=["d", "g", "k", "low", "high"])


def _boxes(vectors: DataFrame, axes: dict[int, np.ndarray], n: int, group_rows: int) -> dict[int, Boxes]:
    """Boxes for each vector length. The vectors that place them are those with the smallest hashes, of which few leave the cluster."""
    hashed = vectors.select("embedding", F.xxhash64("vec_id", "embedding", F.lit(3)).alias("h"))
    got = hashed.orderBy("h").limit(SAMPLE).select("embedding").toArrow()["embedding"]
    out, seen = {}, len(got)
    for d, _, x in usable(got) if seen else ():
        out[d] = Boxes((x / np.sqrt((x * x).sum(axis=1))[:, None] @ axes[d])[:, :LEADING], n / seen, group_rows)
    out |= {d: Boxes(np.zeros((0, min(d, LEADING))), 0, group_rows) for d in axes if d not in out}
    shared = vectors.sparkSession.sparkContext.broadcast((axes, out))
    each = vectors.select("embedding", F.xxhash64("vec_id", "embedding").alias("gkey")).mapInArrow(lambda batches: extents(batches, *shared.value), "d int, g long, k int, low double, high double")
    e = each.groupBy("d", "g", "k").agg(F.min("low").alias("low"), F.max("high").alias("high")).toArrow()  # LEADING rows a group
    columns = {c: e[c].to_numpy() for c in e.column_names}
    for d, b in out.items():
        own = columns["d"] == d
        b.bound(*(columns[c][own] for c in ("g", "k", "low", "high")))
    return out


def near_duplicates(vectors: DataFrame, threshold: float = 0.9, group_rows: int = GROUP_ROWS) -> DataFrame:
    """vec_id, n_links, component_id, kept, one row for each row of vectors."""
    bounded_batches(vectors.sparkSession)
    key = F.xxhash64("embedding")
    rows = vectors.select("vec_id", "embedding")
    one = rows.groupBy("vec_id", key.alias("vkey")).agg(F.any_value("embedding").alias("embedding"))
    sc = vectors.sparkSession.sparkContext
    turn = principal_axes(vectors)
    axes, boxes = sc.broadcast(turn), sc.broadcast(_boxes(vectors, turn, vectors.count(), group_rows))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, vkey, gkey = (b.column(c).to_numpy(zero_copy_only=False) for c in ("vec_id", "vkey", "gkey"))
            missing = np.asarray(b.column("vec_id").is_null())
            for d, at, x in usable(b.column("embedding")):
                at, x = at[~missing[at]], x[~missing[at]]
                if not len(at):
                    continue
                own = boxes.value[d]
                lead = (x / np.sqrt((x * x).sum(axis=1))[:, None] @ axes.value[d])[:, :LEADING]
                g = own.groups(lead, gkey[at])
                for mine in np.unique(g):
                    k = np.flatnonzero(g == mine)
                    blob = [ids[at[k]].astype("<i8").tobytes(), vkey[at[k]].astype("<i8").tobytes(), x[k].tobytes()]
                    other = own.partners(int(mine), threshold)
                    m = len(other)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(m, d, np.int32)), pa.array(np.minimum(other, mine).astype(np.int32)), pa.array(np.maximum(other, mine).astype(np.int32)), pa.array(np.full(m, mine, np.int32)), *(pa.array([v] * m, pa.binary()) for v in blob)],
                        names=["d", "a", "b", "g", "ids", "vkeys", "x"],
                    )

    def compare(key: tuple, table: pa.Table) -> pa.Table:
        d, a, b = (k.as_py() for k in key)
        sides = []
        for g in dict.fromkeys((a, b)):
            mine = table.filter(pa.compute.equal(table["g"], g))
            if not mine.num_rows:  # a partner without vectors
                return pa.table({c: pa.array([], pa.int64()) for c in ("vec_id", "vkey", "n", "root")})
            ids = np.frombuffer(b"".join(mine["ids"].to_pylist()), "<i8")
            vk = np.frombuffer(b"".join(mine["vkeys"].to_pylist()), "<i8")
            x = np.frombuffer(b"".join(mine["x"].to_pylist()), "<f8").reshape(-1, d)
            order = np.lexsort((vk, ids))
            ids, vk, x = ids[order], vk[order], x[order]
            norm = np.sqrt((x * x).sum(axis=1))
            r = (x / norm[:, None]) @ axes.value[d]
            tails = [np.sqrt(np.maximum((r[:, min(p, d) :] ** 2).sum(axis=1), 0)) for p in STEPS]
            sides.append((ids, vk, x, norm, r, tails))
        left, right = sides[0], sides[-1]
        same = a == b
        ids = left[0] if same else np.concatenate((left[0], right[0]))
        vk = left[1] if same else np.concatenate((left[1], right[1]))
        shift = 0 if same else len(left[0])
        links, root = np.zeros(len(ids), np.int64), np.arange(len(ids))
        for s in range(0, len(left[0]), TILE):
            for t in range(s if same else 0, len(right[0]), TILE):
                u, v = slice(s, s + TILE), slice(t, t + TILE)
                i, j = _close(left[2][u], right[2][v], left[4][u], right[4][v], [x[u] for x in left[5]], [x[v] for x in right[5]], left[3][u], right[3][v], threshold)
                i, j = i + s, j + t + shift
                if same and s == t:
                    i, j = i[i < j], j[i < j]
                count = ids[i] != ids[j]
                links += np.bincount(i[count], minlength=len(ids)) + np.bincount(j[count], minlength=len(ids))
                root = smallest_roots(len(ids), i, j, root)
        least = np.full(len(ids), np.iinfo(np.int64).max)
        np.minimum.at(least, root, ids)
        hit = np.flatnonzero((links > 0) | (least[root] < ids))
        return pa.table({"vec_id": ids[hit], "vkey": vk[hit], "n": links[hit], "root": least[root][hit]})

    dealt = one.withColumn("gkey", F.xxhash64("vec_id", "embedding")).mapInArrow(deal, "d int, a int, b int, g int, ids binary, vkeys binary, x binary")
    found = cut(dealt.groupBy("d", "a", "b").applyInArrow(compare, "vec_id long, vkey long, n long, root long"))
    counts = found.groupBy("vec_id", "vkey").agg(F.sum("n").alias("n"))
    group = components(found.select(F.col("vec_id").alias("a"), F.col("root").alias("b"))).withColumnsRenamed({"node": "vec_id"})
    out = rows.select("vec_id", key.alias("vkey")).join(counts, ["vec_id", "vkey"], "left").join(group, "vec_id", "left")
    component = F.coalesce("component", "vec_id")
    return out.select("vec_id", F.coalesce("n", F.lit(0)).alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(True)).alias("kept"))
