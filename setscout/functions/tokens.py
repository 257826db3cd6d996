"""From text and rows to sets of element codes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hashing import base31

WORD = r"[^\p{L}\p{N}]+"


def words(text: Column) -> Column:
    """Lower-cased words in order; null gives an empty array."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), WORD), lambda w: w != "")


def shingles(tokens: Column, n: int) -> Column:
    """Word n-grams joined by a space; fewer than n words give none. The n shifted copies of the tokens are zipped, so the tokens are made n times a row
    and not once a shingle."""
    last = F.greatest(F.size(tokens) - n + 1, F.lit(0))
    out = F.slice(tokens, F.lit(1), last)
    for k in range(1, n):
        out = F.zip_with(out, F.slice(tokens, F.lit(k + 1), last), lambda x, y: F.concat_ws(" ", x, y))
    return out


def codes(tokens: Column) -> Column:
    """Distinct element codes of tokens, in the order of first occurrence. A token that is repeated is hashed once a row."""
    return F.array_distinct(F.transform(F.array_distinct(tokens), lambda w: base31(F.concat(F.lit("t:"), w))))


def set_frame(df: DataFrame, id_: str, elems: Column, *more: Column) -> DataFrame:
    """id, elems, more, f: one set a row."""
    return df.select(F.col(id_).cast("long").alias("id"), elems.alias("elems"), *more).withColumn("f", F.size("elems"))


def sets_from_rows(rows: DataFrame, id_: str, key: str) -> DataFrame:
    """Sets from (id, key) rows: codes are made distinct before the shuffle and gathered a set at a time."""
    code = base31(F.concat(F.lit("t:"), F.col(key).cast("string")))
    return rows.select(F.col(id_).cast("long").alias("id"), code.alias("e")).distinct().groupBy("id").agg(F.sort_array(F.collect_list("e")).alias("elems")).withColumn("f", F.size("elems"))


def long_form(sf: DataFrame) -> DataFrame:
    return sf.select("id", F.explode("elems").alias("e"))
