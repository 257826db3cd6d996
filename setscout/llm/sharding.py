"""Reproducible shuffles: a Feistel permutation of global row numbers gives shard and slot.

Row numbers come from the rows' own content, never from where they happen to lie: rows are dealt to
buckets by hash, buckets get offsets from a running sum of their sizes, and rows are numbered inside
their bucket. The permutation works on pairs of digits (left, right) with left < a, right < b and
a * b barely above n; each half-round adds a keyed hash of one digit to the other. Values at or
above n walk along their cycle until they fall below n. Everything is a DataFrame expression.

The law is `rows`: the row at permuted place p lies in shard p mod shards at slot p div shards, so
shard sizes differ by one at most and slots have no gaps.

Defined cases: a null text counts as empty (8 bytes, checksum 0); a null doc_id is a value like any
other; repeated rows are counted before they are dealt out and get slots of their own; an empty table
gives no rows; other columns of the input are not touched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ROUNDS = 4
ROWS_A_BUCKET = 50_000
LEAST_BUCKETS = 1024
MAX_WALK = 64


def _permute(x: Column, a: int, b: int, seed: int) -> Column:
    keys = F.array(*(F.struct(F.lit(seed * 1000 + 2 * r).cast("long").alias("k"), F.lit(seed * 1000 + 2 * r + 1).cast("long").alias("m")) for r in range(ROUNDS)))

    def round_(s: Column, k: Column) -> Column:
        left = F.pmod(s["left"] + F.pmod(F.xxhash64(s["right"], k["k"]), F.lit(a)), F.lit(a))
        right = F.pmod(s["right"] + F.pmod(F.xxhash64(left, k["m"]), F.lit(b)), F.lit(b))
        return F.struct(left.cast("long").alias("left"), right.cast("long").alias("right"))

    right = F.pmod(x, F.lit(b))
    start = F.struct(F.floor((x - right) / b).cast("long").alias("left"), right.cast("long").alias("right"))
    return F.aggregate(keys, start, round_, lambda s: s["left"] * F.lit(b) + s["right"])


def feistel(row: Column, n: int, seed: int = 0) -> Column:
    """The place below n of row number `row` (0..n-1) under a keyed permutation.

    a * b - n < a, so a value outside is met with probability below 1 / b and a walk of MAX_WALK steps
    suffices; should one ever be longer, the expression fails rather than give a wrong place."""
    a = max(1, int(n**0.5))
    while a * a < n:
        a += 1
    b = max(1, -(-n // a))
    steps = min(a * b - n + 1, MAX_WALK)
    walked = F.aggregate(
        F.sequence(F.lit(1), F.lit(steps)), _permute(row, a, b, seed),
        lambda p, _: F.when(p < F.lit(n), p).otherwise(_permute(p, a, b, seed)),
    )
    return F.when(walked < F.lit(n), walked).otherwise(F.raise_error(F.lit("a cycle is longer than the walk")).cast("long"))


def row_numbers(rows: DataFrame, keys: list[str], n_buckets: int) -> DataFrame:
    """rows with `row`: 0..n-1 without gaps, by content alone. Equal rows are grouped before the shuffle."""
    counted = rows.groupBy(*keys).agg(F.count("*").alias("copies")).withColumn("bucket", F.pmod(F.xxhash64(*keys), F.lit(n_buckets)))
    sizes = counted.groupBy("bucket").agg(F.sum("copies").alias("size"))
    # one row a bucket: a running sum over n / ROWS_A_BUCKET numbers
    base = sizes.withColumn("base", F.sum("size").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))).select("bucket", F.coalesce("base", F.lit(0)).alias("base"))
    inside = Window.partitionBy("bucket").orderBy(*(F.col(k).asc_nulls_first() for k in keys)).rowsBetween(Window.unboundedPreceding, -1)
    numbered = counted.withColumn("before", F.coalesce(F.sum("copies").over(inside), F.lit(0))).join(base, "bucket")
    first = F.col("base") + F.col("before")
    return numbered.select(*keys, F.explode(F.sequence(first, first + F.col("copies") - 1)).alias("row"))


def shard(docs: DataFrame, shards: int = 24, seed: int = 0) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard: every row's place in the shuffled shards."""
    text = F.coalesce("text", F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"))
    n = docs.count()
    numbered = row_numbers(rows, ["doc_id", "size", "text_crc32"], max(LEAST_BUCKETS, -(-n // ROWS_A_BUCKET)))
    place = feistel(F.col("row"), max(n, 1), seed)
    return (
        numbered.withColumn("place", place)
        .select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), F.pmod("place", F.lit(shards)).cast("int").alias("shard"),
                F.floor((F.col("place") - F.pmod("place", F.lit(shards))) / shards).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
    )
