"""Set collections and queries on the given tables."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import tokens as T
from ..functions.hashing import base31
from ..sources.tables import materialise, table


@dataclass(frozen=True)
class Workload:
    train: DataFrame
    query: DataFrame


def split(sf: DataFrame) -> Workload:
    """Queries are the rows whose id is divisible by 100; all rows are searched."""
    return Workload(sf, sf.where("id % 100 = 0"))


def doc_words(spark, d) -> DataFrame:
    return T.set_frame(table(spark, d, "documents"), "doc_id", T.codes(T.words(F.col("text"))))


def bench_words(spark, d) -> DataFrame:
    return T.set_frame(table(spark, d, "benchmark"), "item_id", T.codes(T.words(F.col("text"))))


def doc_bigrams(spark, d) -> DataFrame:
    return T.set_frame(table(spark, d, "documents"), "doc_id", T.codes(T.shingles(T.words(F.col("text")), 2)))


def bench_bigrams(spark, d) -> DataFrame:
    return T.set_frame(table(spark, d, "benchmark"), "item_id", T.codes(T.shingles(T.words(F.col("text")), 2)))


def basket_rows(spark, d) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", "o_custkey").join(table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_quantity"), F.col("o_orderkey") == F.col("l_orderkey"))


def customer_parts(spark, d) -> DataFrame:
    return T.sets_from_rows(basket_rows(spark, d), "o_custkey", "l_partkey")


def order_parts(spark, d) -> DataFrame:
    return T.sets_from_rows(table(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def part_buyers(spark, d) -> DataFrame:
    return T.sets_from_rows(basket_rows(spark, d), "l_partkey", "o_custkey")


def page_words(spark, d) -> DataFrame:
    clean = F.regexp_replace(F.regexp_replace("html", "(?is)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>", " "), "(?s)<[^>]*>", " ")
    return T.set_frame(table(spark, d, "pages"), "page_id", T.codes(T.words(clean)))


def conversation_words(spark, d) -> DataFrame:
    rows = table(spark, d, "conversations").select("conv_id", F.explode(T.words(F.col("text"))).alias("w"))
    return T.sets_from_rows(rows, "conv_id", "w")


def vector_bits(spark, d) -> DataFrame:
    bits = F.transform(F.filter(F.transform("embedding", lambda v, i: F.struct(v.alias("v"), i.alias("i"))), lambda s: s["v"] > 0), lambda s: s["i"].cast("string"))
    return T.set_frame(table(spark, d, "embeddings"), "vec_id", T.codes(bits))


def scaled_vectors(spark, d) -> DataFrame:
    v = F.transform("embedding", lambda x: x.cast("double") * (1 + F.col("label") / 10))
    return table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), v.alias("v"))


def user_keys(spark, d) -> DataFrame:
    return T.sets_from_rows(table(spark, d, "events").select("user_id", F.get_json_object("props", "$.k").alias("k")), "user_id", "k")


def customer_part_quantity(spark, d) -> DataFrame:
    return basket_rows(spark, d).groupBy(F.col("o_custkey").alias("id"), F.col("l_partkey").alias("e")).agg(F.sum("l_quantity").alias("w"))


def records(spark, d) -> Workload:
    """Part descriptions, and their distinct names as queries."""
    p = table(spark, d, "part")
    names = p.select("p_name").distinct().withColumn("id", base31(F.col("p_name")))
    return Workload(T.set_frame(p, "p_partkey", T.codes(T.words(F.concat_ws(" ", "p_name", "p_brand", "p_type")))), T.set_frame(names, "id", T.codes(T.words(F.col("p_name")))))


def language_words(spark, d, lang: str) -> DataFrame:
    """Word sets of one language's documents."""
    docs = table(spark, d, "documents").where(F.coalesce("lang", F.lit("")) == lang)
    return T.set_frame(docs, "doc_id", T.codes(T.words(F.col("text"))))


def languages(spark, d) -> list[str]:
    return sorted(r.l for r in table(spark, d, "documents").select(F.coalesce("lang", F.lit("")).alias("l")).distinct().collect())


SETS = {"doc_words": doc_words, "doc_bigrams": doc_bigrams, "customer_parts": customer_parts, "order_parts": order_parts, "part_buyers": part_buyers, "page_words": page_words, "conversation_words": conversation_words, "vector_bits": vector_bits}


def load(spark: SparkSession, d: str, name: str) -> Workload:
    if name == "doc_words":
        return Workload(doc_words(spark, d), bench_words(spark, d))
    if name == "doc_bigrams":
        return Workload(doc_bigrams(spark, d), bench_bigrams(spark, d))
    if name == "conversations":
        return Workload(doc_words(spark, d), conversation_words(spark, d))
    if name == "records":
        return records(spark, d)
    if name.startswith("doc_words_"):
        return split(language_words(spark, d, name.removeprefix("doc_words_")))
    return split(SETS[name](spark, d))


def spread(x: DataFrame) -> DataFrame:
    """In as many partitions as the session has cores, at least: small files are one each, and hashing their sets takes much longer than reading them."""
    n = x.sparkSession.sparkContext.defaultParallelism
    return x.repartition(n) if x.rdd.getNumPartitions() < n else x


def ready(spark: SparkSession, d: str, name: str) -> Workload:
    """load() with both sides computed once and without empty sets: for plans that read them several times. Empty sets go afterwards: a filter on sizes before
    would be pushed below the sets, which would then be made twice."""
    w = load(spark, d, name)
    x = materialise(spread(w.train)).where("f > 0")
    own = name in SETS and name not in ("doc_words", "doc_bigrams") or name.startswith("doc_words_")
    return Workload(x, materialise(x.where("id % 100 = 0")) if own else materialise(w.query).where("f > 0"))


def ready_all(spark: SparkSession, d: str, names: list[str]) -> Iterator[tuple[str, Workload]]:
    """ready() of several collections; documents are tokenised once for all languages and for the conversations."""
    docs = table(spark, d, "documents")
    sets = T.set_frame(docs, "doc_id", T.codes(T.words(F.col("text"))), F.coalesce("lang", F.lit("")).alias("lang"))
    sets = materialise(spread(sets)).where("f > 0") if any(n.startswith("doc_words_") or n == "conversations" for n in names) else None
    for n in names:
        if n.startswith("doc_words_"):
            x = materialise(sets.where(F.col("lang") == n.removeprefix("doc_words_")).drop("lang"))
            yield n, Workload(x, materialise(x.where("id % 100 = 0")))
        elif n == "conversations":
            yield n, Workload(sets.drop("lang"), materialise(conversation_words(spark, d)).where("f > 0"))
        else:
            yield n, ready(spark, d, n)
