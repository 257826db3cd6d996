"""Near-duplicate documents by compressed MinHash registers.

A document's set is that of its five-word shingles (lower-cased A-Z; fewer words: the whole sequence as one). Each of
REGISTERS buckets has a hash function of its own; it stores of its smallest hash the number of leading zeros (6 bits)
and the MANTISSA bits after the first one, so a register has 16 bits. Documents with equal sets are
one class, and only one of them goes on. Bands of registers name buckets; documents that share a bucket are
candidates. A candidate pair's Jaccard similarity is estimated from equal registers after taking off those
that are equal by chance, pairs that are clearly too low go, and the rest is confirmed on the whole sets.

Buckets can hold a third of all documents, so no bucket's pairs are listed at first: every
document is compared with one member of its buckets, links make components, and in each bucket only one
pair between two components is tried a round, another in each bucket. What is still apart after ROUNDS is compared in full by
prefix filtering: of two sets that reach the threshold, the rarest shingles meet. A pair inside one component needs no link of
its own, so the components are those of all pairs that share a bucket.

Two documents at the threshold share no bucket with probability (1 - 0.75 ** 4) ** 32 < 6e-6, and fall below the
estimate's margin with probability below 1e-9.

Defined cases: null and empty texts, and those without a word, link with nothing; repeated rows are judged alike; rows that share a
doc_id are one document, linked by any of its texts; rows with a null doc_id stay and link with nothing; an empty table gives no
rows; other columns are not touched.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textblock as tb
from .graph import components
from .session import bounded_batches, cut

SHINGLE = 5
REGISTERS, BAND, MANTISSA = 128, 4, 10
MARGIN = 0.25
ROUNDS = 2
BROADCAST_IDS = 2_000_000
_rng = np.random.default_rng(77)
_FLIP = _rng.integers(0, 1 << 63, REGISTERS, dtype=np.uint64)
_TIMES = _rng.integers(0, 1 << 63, REGISTERS, dtype=np.uint64) | tb.U(1)


def shingles(block: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bounds, hashes): document i's distinct shingles are hashes[bounds[i]:bounds[i + 1]], sorted."""
    docs = len(offsets) - 1
    w = tb.words(tb.LOWER[block], offsets)
    at, h = tb.windows(w, SHINGLE)
    doc = w.doc[at]
    short = np.flatnonzero((w.n > 0) & (w.n < SHINGLE))
    if len(short):
        begin = np.concatenate(([0], np.cumsum(w.n)))[:-1]
        whole = np.zeros(len(short), np.uint64)
        for k in range(SHINGLE - 1):
            more = w.n[short] > k
            index = np.minimum(begin[short] + k, len(w.hash) - 1)
            whole = np.where(more, whole * tb.BASE + w.hash[index] + tb.U(k + 1), whole)
        doc, h = np.concatenate((doc, short)), np.concatenate((h, tb.mix(whole ^ w.n[short].astype(np.uint64))))
    parts_doc, parts_h = [], []
    for lo in range(0, docs, 1 << 16):  # 16 bits of a sorting key are the document's
        mine = slice(None) if docs <= 1 << 16 else np.flatnonzero((doc >= lo) & (doc < lo + (1 << 16)))
        key = np.unique(tb.keyed(doc[mine] - lo, h[mine]))
        parts_doc.append((key >> tb.U(48)).astype(np.int64) + lo)
        parts_h.append(key & tb.U((1 << 48) - 1))
    doc, h = np.concatenate(parts_doc), np.concatenate(parts_h)
    return np.concatenate(([0], np.cumsum(np.bincount(doc, minlength=docs)))), h


def registers(bounds: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """(documents with shingles, REGISTERS) uint16: leading zeros of the smallest hash, then its mantissa."""
    start = bounds[:-1][np.diff(bounds) > 0]
    x = tb.mix(hashes + tb.U(1))
    out = np.zeros((len(start), REGISTERS), np.uint16)
    for j in range(REGISTERS):
        least = np.minimum.reduceat((x ^ _FLIP[j]) * _TIMES[j], start)
        high = (least >> tb.U(11)).astype(np.float64)  # 53 bits are exact
        zeros = np.where(high > 0, 53 - np.frexp(high)[1], 53).astype(np.uint64)
        after = (least << np.minimum(zeros + tb.U(1), tb.U(63))) >> tb.U(64 - MANTISSA)
        out[:, j] = (zeros << tb.U(MANTISSA) | after).astype(np.uint16)
    return out


def chance(n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Share of registers that two disjoint sets of n and m elements have equal by chance."""
    edge = np.ldexp(1.0, -np.arange(0, 54))
    p = lambda k: np.diff(-np.exp(np.outer(k, np.log1p(-np.minimum(edge, 1 - 1e-12)))), axis=1) * -1
    return (p(n) * p(m)).sum(axis=1) * 2.0**-MANTISSA


def estimate(a: np.ndarray, b: np.ndarray, n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Jaccard similarity from equal registers, less those equal by chance."""
    equal = (a == b).mean(axis=1)
    e = chance(n.astype(float), m.astype(float))
    return np.maximum(0, (equal - e) / (1 - e))


def signatures(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, set_key, registers for each row of docs; the last two are null for an empty set."""

    @tb.releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offsets = tb.raw(b.column("text"))
            for i, j in tb.blocks(offsets):
                bounds, h = shingles(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                n = np.diff(bounds)
                full = n > 0
                regs, key = [None] * (j - i), [None] * (j - i)
                if full.any():
                    start = bounds[:-1][full]
                    one, two = (np.add.reduceat(tb.mix(h + tb.U(c)), start) for c in (11, 1 << 50))
                    packed = registers(bounds, h).tobytes()
                    for k, d in enumerate(np.flatnonzero(full)):
                        regs[d] = packed[2 * REGISTERS * k : 2 * REGISTERS * (k + 1)]
                        key[d] = one[k].tobytes() + two[k].tobytes()
                yield pa.RecordBatch.from_arrays([b.column("doc_id")[i:j], pa.array(n.astype(np.int64)), pa.array(key, pa.binary()), pa.array(regs, pa.binary())], names=["doc_id", "n_shingles", "set_key", "registers"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_shingles long, set_key binary, registers binary")


def _sets(docs: DataFrame) -> DataFrame:
    """id, v, elems: a document's whole sets, six bytes a shingle; v numbers the sets of rows that share a doc_id."""

    @tb.releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offsets = tb.raw(b.column("text"))
            for i, j in tb.blocks(offsets):
                bounds, h = shingles(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                packed = h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()
                yield pa.RecordBatch.from_arrays([b.column("doc_id")[i:j], pa.array([packed[6 * x : 6 * y] for x, y in zip(bounds[:-1], bounds[1:], strict=True)], pa.binary())], names=["id", "elems"])

    each = docs.select("doc_id", "text").mapInArrow(run, "id long, elems binary")
    return each.groupBy("id").agg(F.array_sort(F.collect_set("elems")).alias("sets")).select("id", F.posexplode("sets").alias("v", "elems"))


def _unpack(b: bytes) -> np.ndarray:
    out = np.zeros((len(b) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(b, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel()


def _confirm(docs: DataFrame, known: DataFrame, pairs: DataFrame, percent: int) -> DataFrame:
    """Those of pairs (a, b) whose sets reach the threshold: by estimate first, then on the whole sets."""

    @tb.releasing
    def likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y = (np.frombuffer(b"".join(b.column(c).to_pylist()), np.uint16).reshape(-1, REGISTERS) for c in ("ra", "rb"))
            n, m = (b.column(c).to_numpy() for c in ("na", "nb"))
            ok = (estimate(x, y, n, m) >= percent / 100 - MARGIN) & (100 * np.minimum(n, m) >= percent * np.maximum(n, m))
            yield pa.RecordBatch.from_arrays([b.column(c).filter(pa.array(ok)) for c in ("a", "b")], names=["a", "b"])

    side = lambda c: known.select(F.col("id").alias(c), F.col("registers").alias(f"r{c}"), F.col("n_shingles").alias(f"n{c}"))
    able = cut(pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "ra", "rb", "na", "nb").mapInArrow(likely, "a long, b long"))
    ids = able.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    few = 2 * able.count() <= BROADCAST_IDS
    texts = docs.select("doc_id", "text").join(F.broadcast(ids) if few else ids, "doc_id", "left_semi")
    sets = _sets(texts)

    @tb.releasing
    def sure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ok = []
            for x, y in zip(b.column("ea"), b.column("eb"), strict=True):
                x, y = _unpack(x.as_py()), _unpack(y.as_py())
                both = len(np.intersect1d(x, y, assume_unique=True))
                ok.append(100 * both >= percent * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([b.column(c).filter(pa.array(ok, pa.bool_())) for c in ("a", "b")], names=["a", "b"])

    whole = lambda c: sets.select(F.col("id").alias(c), F.col("elems").alias(f"e{c}"))
    return cut(able.join(whole("a"), "a").join(whole("b"), "b").select("a", "b", "ea", "eb").mapInArrow(sure, "a long, b long").distinct())


def _rare_pairs(docs: DataFrame, apart: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of documents of `apart` (id, c) in different components c that share one of their rarest shingles.

    Sets that reach the threshold have so much in common that, in any one order of all shingles, they share one of the first
    n - ceil(percent * n / 100) + 1 of the larger and, as the larger needs more, n - ceil(2 * percent * n / (100 + percent)) + 1 of
    the smaller. The order is by frequency, so a passage that many documents share comes last and makes no pairs."""
    texts = docs.select("doc_id", "text").join(apart.select(F.col("id").alias("doc_id")), "doc_id", "left_semi")
    sets = _sets(texts)
    n = (F.octet_length("elems") / 6).cast("int")
    each = F.transform(F.sequence(F.lit(0), n - 1), lambda k: F.hex(F.substring("elems", k * 6 + 1, F.lit(6))))
    rows = cut(sets.where(n > 0).select("id", "v", n.alias("n"), F.explode(each).alias("e")))
    often = rows.groupBy("e").agg(F.count("*").alias("often")).where("often > 1")
    ranked = rows.join(often, "e", "left").groupBy("id", "v", "n").agg(F.array_sort(F.collect_list(F.struct(F.coalesce("often", F.lit(1)).alias("often"), "e"))).alias("all"))
    front = ranked.select("id", "n", F.posexplode("all").alias("i", "x")).where("x.often > 1").join(apart, "id").select("id", "n", "c", "i", F.col("x.e").alias("e"))
    front = cut(front.where(F.col("i") <= F.col("n") - F.ceil(percent * F.col("n") / 100)))
    small = front.where(F.col("i") <= F.col("n") - F.ceil(2 * percent * F.col("n") / (100 + percent)))
    large = front.select("e", F.col("id").alias("b"), F.col("n").alias("m"), F.col("c").alias("d"), F.col("i").alias("j"))
    rest = F.least(F.col("n") - F.col("i"), F.col("m") - F.col("j"))  # shared at most, if this is the first they share
    able = (F.col("c") != F.col("d")) & (F.col("n") <= F.col("m")) & ((100 + percent) * rest >= percent * (F.col("n") + F.col("m")))
    met = small.withColumnRenamed("id", "a").join(large.withColumnRenamed("e", "f"), (F.col("e") == F.col("f")) & able)
    later = F.col("c") > F.col("d")
    return met.select(F.when(later, F.col("a")).otherwise(F.col("b")).alias("a"), F.when(later, F.col("b")).otherwise(F.col("a")).alias("b")).distinct()


def near_duplicates(docs: DataFrame, percent: int = 75) -> DataFrame:
    """doc_id, n_shingles, component_id, kept, one row for each row of docs."""
    bounded_batches(docs.sparkSession)
    marked = cut(signatures(docs))
    known = marked.where("n_shingles > 0 and doc_id is not null").groupBy("set_key", "n_shingles").agg(F.min("doc_id").alias("id"), F.any_value("registers").alias("registers"))
    known = cut(known)
    band = F.transform(F.sequence(F.lit(0), F.lit(REGISTERS // BAND - 1)), lambda k: F.xxhash64(k, F.substring("registers", k * (2 * BAND) + 1, F.lit(2 * BAND))))
    rows = known.select("id", F.explode(band).alias("bucket"))
    shared = rows.groupBy("bucket").agg(F.min("id").alias("least"), F.max("id").alias("most")).where("least <> most").select("bucket", "least")
    members = cut(rows.join(shared, "bucket").select("bucket", "id", "least"))
    pairs = members.groupBy("id").agg(F.min("least").alias("b")).where("id <> b").select(F.col("id").alias("a"), "b")
    links = _confirm(docs, known, pairs, percent)
    tried = pairs
    for k in range(ROUNDS + 1):
        group = components(links).withColumnRenamed("node", "id")
        at = members.join(group, "id", "left").select("bucket", "id", F.coalesce("component", "id").alias("c"))
        apart = at.groupBy("bucket").agg(F.min("c").alias("low"), F.max("c").alias("high")).where("low <> high").select("bucket", "low")
        at = cut(at.join(apart, "bucket"))
        if at.isEmpty():
            break
        if k < ROUNDS:  # one pair of each other component in a bucket with the bucket's first
            one = at.groupBy("bucket", "c", "low").agg(F.min_by("id", F.xxhash64("id", "bucket", F.lit(k))).alias("id"))
            first = one.where("c = low").select("bucket", F.col("id").alias("b"))
            pairs = one.where("c <> low").select("bucket", F.col("id").alias("a")).join(first, "bucket").select("a", "b")
        else:  # all pairs of what is still apart that can reach the threshold
            pairs = _rare_pairs(docs, at.select("id", "c").distinct(), percent)
        pairs = cut(pairs.distinct().join(tried, ["a", "b"], "left_anti"))
        if pairs.isEmpty():
            continue
        tried = tried.unionByName(pairs)
        links = links.unionByName(_confirm(docs, known, pairs, percent))
    group = components(links).withColumnRenamed("node", "id")
    class_ = known.join(group, "id", "left").select("set_key", "n_shingles", F.coalesce("component", "id").alias("component"))
    # one row a set on the right, so the copies of a set can be split; rows without a set or an id stay where they are
    able = marked.where("set_key is not null and doc_id is not null").select("doc_id", "n_shingles", "set_key")
    alone = marked.where("set_key is null or doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component"))
    out = able.join(class_, ["set_key", "n_shingles"]).select("doc_id", "n_shingles", "component").unionByName(alone)
    component = F.col("component")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(component == F.col("doc_id"), F.lit(True)).alias("kept"))


def keep_one(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: one document of each group of near-duplicates, with its own columns.

    Rows that share a doc_id are one document, and one of them stays (that with the smallest hash of its columns); rows with a null doc_id,
    and those without a word, are no one's duplicates and stay."""
    names = docs.columns
    good = cut(near_duplicates(docs).where("kept and doc_id is not null").groupBy(F.col("doc_id").alias("_good")).agg(F.count("*").alias("rows")))
    repeated = good.where("rows > 1").select("_good")
    n = repeated.count()
    mine = lambda of: docs.join(of, docs["doc_id"] == of["_good"], "left_semi").select(*(docs[f"`{c}`"] for c in names))
    out = mine(good.where("rows = 1").select("_good")).unionAll(docs.where(docs["doc_id"].isNull()))
    if not n:
        return out
    # repeated rows are combined before the shuffle, so that an id of many rows is no task's burden
    several = mine(F.broadcast(repeated) if n <= BROADCAST_IDS else repeated)
    whole = F.struct(*(several[f"`{c}`"].alias(f"c{k}") for k, c in enumerate(names)))
    once = several.groupBy("doc_id").agg(F.min_by(whole, F.xxhash64(*(several[f"`{c}`"] for c in names))).alias("row"))
    return out.unionAll(once.select(*(F.col("row")[f"c{k}"].alias(c) for k, c in enumerate(names))))
