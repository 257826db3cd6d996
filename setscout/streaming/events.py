"""Streaming queries over events, run to their end, and stateful sketches: minima merge, so sketches are incremental.

Each query reads the events as a file stream, and its result is the table its sink holds when all input is processed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashing as H
from ..functions.tokens import codes
from ..operators import index, signatures as S, workloads as W
from ..sources.tables import event_stream, shared_folder, table

QUERIES: dict = {}
SQL: dict[str, str] = {}
LATE = "36500 days"  # input is one file without order, so nothing is late


def finish(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream to the end of its input and return what its Parquet sink holds: all rows (append), or the last batch's table (complete)."""
    spark = stream.sparkSession
    at = shared_folder(spark)
    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{at}/state")
    if mode == "append":
        writer.format("parquet").outputMode("append").option("path", f"{at}/out").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{at}/out")
    last = []

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out/{number}")
        last[:] = [number]

    writer.foreachBatch(put).outputMode(mode).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/out/{last[0]}") if last else spark.createDataFrame([], stream.schema)


def register(sql: str | None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


def windowed(events: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", LATE).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("v")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("v", 4).alias("v"))


@register("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS v FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    return finish(windowed(event_stream(spark, d), "1 day"), "complete")


@register("SELECT (date_trunc('hour', ts) - INTERVAL (hour(ts) % 6) HOUR - INTERVAL (6 * k) HOUR)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS v FROM events, range(4) t(k) GROUP BY ALL")
def stream_sliding(spark, d):
    return finish(windowed(event_stream(spark, d), "1 day", "6 hours"), "complete")


@register("SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def stream_session(spark, d):
    e = event_stream(spark, d).withWatermark("ts", LATE)
    return finish(e.groupBy(F.session_window("ts", "2 hours").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


@register("SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL")
def stream_static_join(spark, d):
    return finish(event_stream(spark, d).join(table(spark, d, "customer"), F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


@register("SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")
def stream_interval_join(spark, d):
    e = event_stream(spark, d)
    c = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u"), F.col("ts").alias("cts")).withWatermark("cts", LATE)
    p = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("v"), F.col("ts").alias("pts")).withWatermark("pts", LATE)
    return finish(c.join(p, F.expr("u = v AND pts >= cts AND pts <= cts + INTERVAL 1 HOUR")).select("click_id", "purchase_id"))


@register("SELECT event_id, event_type FROM events")
def stream_dedupe(spark, d):
    e = event_stream(spark, d)
    return finish(e.unionByName(e).withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"))


_KEYS = f"u AS (SELECT DISTINCT user_id AS id, {H.base31_sql(chr(39) + 't:' + chr(39) + ' || json_extract_string(props, ' + chr(39) + '$.k' + chr(39) + ')')} AS e FROM events)"


@register(f"WITH {_KEYS}, hs(j, a, b) AS (VALUES {H.affines_sql(8)}) SELECT id AS user_id, j, min((a * e + b) % {H.P}) AS h FROM u, hs GROUP BY ALL")
def stream_user_sketch(spark, d):
    """The running minimum of each hash of a user's keys; its last state is the batch signature."""
    hs = F.array(*(F.struct(F.lit(j).alias("j"), F.lit(int(a)).cast("long").alias("a"), F.lit(int(b)).cast("long").alias("b")) for j, (a, b) in enumerate(zip(*H.affines(8), strict=True))))
    code = F.element_at(codes(F.array(F.get_json_object("props", "$.k"))), 1)
    rows = event_stream(spark, d).select("user_id", code.alias("e"), F.explode(hs).alias("s"))
    return finish(rows.groupBy("user_id", F.col("s.j").alias("j")).agg(F.min((F.col("s.a") * F.col("e") + F.col("s.b")) % H.P).alias("h")), "complete")


def _two_files(spark, d) -> str:
    """The later half of the events in a first file and the rest, which is older than the watermark then, in a second."""
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    at = shared_folder(spark)
    middle = e.agg(F.expr("percentile_approx(unix_micros(ts), 0.5)")).head()[0]
    for k, part in enumerate((e.where(F.expr(f"unix_micros(ts) >= {middle}")), e.where(F.expr(f"unix_micros(ts) < {middle}")))):
        part.coalesce(1).write.parquet(f"{at}/in/part={k}")
    return f"{at}/in"


@register(None)
def stream_late_rows(spark, d):
    """Rows older than the watermark are dropped: only the first file's rows are counted."""
    path = _two_files(spark, d)
    schema = spark.read.parquet(path).drop("part").schema
    files = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/*")
    counted = files.withWatermark("ts", "1 second").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")
    return finish(counted)


@register(f"WITH {_KEYS} SELECT band, count(*) AS n FROM (SELECT DISTINCT id FROM u), (SELECT unnest(range(4))::INTEGER AS band) GROUP BY band")
def stream_index_upsert(spark, d):
    """New sets' bands are appended to an index in foreachBatch; a batch that runs again replaces its own part."""
    at = shared_folder(spark)
    W.user_keys(spark, d).write.parquet(f"{at}/sets")
    stream = spark.readStream.schema("id long, elems array<long>, f int").parquet(f"{at}/sets")

    def put(batch: DataFrame, number: int) -> None:
        index.bands(S.signature(batch, 16), 4, 4).write.mode("overwrite").parquet(f"{at}/index/batch={number}")

    stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{at}/index").groupBy("band").agg(F.count("*").alias("n"))


@register("SELECT event_type, count(*) AS n, max(event_id) AS last_id FROM events GROUP BY ALL")
def stream_update_mode(spark, d):
    """Update mode: a batch sends only the groups that it changed, and the table keeps each group's latest row. A batch that runs again replaces its
    own part."""
    at = shared_folder(spark)
    e = table(spark, d, "events")
    e.repartitionByRange(3, "event_id").select("event_id", "event_type").write.parquet(f"{at}/in")
    files = spark.readStream.schema("event_id long, event_type string").option("maxFilesPerTrigger", 1).parquet(f"{at}/in")
    counted = files.groupBy("event_type").agg(F.count("*").alias("n"), F.max("event_id").alias("last_id"))

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out/batch={number}")

    counted.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.option("basePath", f"{at}/out").parquet(f"{at}/out")
    return rows.groupBy("event_type").agg(F.max_by("n", "batch").alias("n"), F.max_by("last_id", "batch").alias("last_id"))


@register("SELECT k % 4 AS part, count(*) AS n FROM (SELECT unnest(range(1000)) AS k) GROUP BY ALL")
def stream_rate_source(spark, d):
    """Rows of the rate source, a fixed number a batch, into the append sink."""
    rate = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 1000).option("numPartitions", 2).load()
    got = finish(rate.select("value"))
    return got.where("value < 1000").groupBy((F.col("value") % 4).alias("part")).agg(F.count("*").alias("n"))
