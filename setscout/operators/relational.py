"""Relational helpers around the methods: as-of, interval, range, salted joins, top-k, set operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, name: str, inclusive: bool = False) -> DataFrame:
    """left with the value of the latest right row of the same key before (or at) its time: one union and one ordered window, no pairs."""
    l = left.withColumn("_side", F.lit(0 if not inclusive else 1)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    r = right.select(key, ts, F.col(value).alias("_v")).withColumn("_side", F.lit(1 if not inclusive else 0))
    w = Window.partitionBy(key).orderBy(ts, "_side", F.col("_v").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r, allowMissingColumns=True).withColumn(name, F.last("_v", ignorenulls=True).over(w))
    return both.where(F.col("_side") == (0 if not inclusive else 1)).drop("_side", "_v")


def interval_join(left: DataFrame, right: DataFrame, key: str, lts: str, rts: str, seconds: int) -> DataFrame:
    """Pairs of a key with 0 <= right - left <= seconds: an equi-join on key and time bucket, the bucket of the left and the next one."""
    bucket = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    l = left.withColumn("_b", F.explode(F.array(bucket(lts), bucket(lts) + 1)))
    r = right.withColumn("_b", bucket(rts))
    gap = F.col(rts).cast("timestamp").cast("double") - F.col(lts).cast("timestamp").cast("double")
    return l.join(r, [key, "_b"]).where((gap >= 0) & (gap <= seconds)).drop("_b")


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Points inside [low, high]: ranges are laid on a grid of `width`, so the join has an equality."""
    cell = lambda c: F.floor(F.col(c) / width)
    r = ranges.withColumn("_cell", F.explode(F.sequence(cell(low), cell(high))))
    return points.withColumn("_cell", cell(point)).join(r, "_cell").where(F.col(point).between(F.col(low), F.col(high))).drop("_cell")


def salted_join(big: DataFrame, small: DataFrame, on: str, salts: int = 8) -> DataFrame:
    """An equi-join whose hot keys are spread: big's rows get a salt from their content, small's rows are repeated for each."""
    s = F.pmod(F.xxhash64(*big.columns), F.lit(salts))
    return big.withColumn("_salt", s).join(small.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long")))), [on, "_salt"]).drop("_salt")


def topk(df: DataFrame, by: list, k: int) -> DataFrame:
    return df.orderBy(*by).limit(k)


def topk_per(df: DataFrame, part: str, by: list, k: int) -> DataFrame:
    w = Window.partitionBy(part).orderBy(*by)
    return df.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= k)


def set_op(left: DataFrame, right: DataFrame, kind: str, all_: bool = False) -> DataFrame:
    f = {("union", True): DataFrame.unionAll, ("union", False): lambda a, b: a.union(b).distinct(), ("intersect", True): DataFrame.intersectAll, ("intersect", False): DataFrame.intersect, ("except", True): DataFrame.exceptAll, ("except", False): DataFrame.subtract}
    return f[kind, all_](left, right)
