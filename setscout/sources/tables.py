"""Tables in Parquet and other formats, sparse-set text, streams and generated sets."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def views(spark: SparkSession, sf_dir: str, names=NAMES) -> None:
    for n in names:
        table(spark, sf_dir, n).createOrReplaceTempView(n)


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder the cluster names in spark.checkpoint.dir. Only a local session gets a temporary one where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir names no folder that all executors share")
    return named or tempfile.mkdtemp(prefix="sets-")


def shared_folder(spark: SparkSession) -> str:
    """A new folder that all executors see."""
    return f"{checkpoint_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"


def materialise(df: DataFrame) -> DataFrame:
    """The same rows, computed once and written to the shared checkpoint folder: for tables that a plan reads more than once."""
    sc = df.sparkSession.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(checkpoint_folder(df.sparkSession))
    return df.checkpoint(eager=True)


def round_trip(df: DataFrame, kind: str, **options) -> DataFrame:
    """Write in a format and read again with the same schema."""
    path = f"{shared_folder(df.sparkSession)}/{kind}"
    df.write.format(kind).options(**options).mode("overwrite").save(path)
    return df.sparkSession.read.format(kind).options(**options).schema(df.schema).load(path)


def sparse_text(sf: DataFrame) -> DataFrame:
    """Sets as lines `id elem:1 elem:1 ...`."""
    return sf.select(F.concat_ws(" ", F.col("id").cast("string"), F.array_join(F.transform(F.array_sort("elems"), lambda e: F.concat(e.cast("string"), F.lit(":1"))), " ")).alias("value"))


def from_sparse_text(lines: DataFrame) -> DataFrame:
    parts = F.split("value", " ")
    elems = F.transform(F.filter(F.slice(parts, 2, F.greatest(F.size(parts) - 1, F.lit(0))), lambda x: x != ""), lambda x: F.split(x, ":")[0].cast("long"))
    return lines.select(parts[0].cast("long").alias("id"), elems.alias("elems")).withColumn("f", F.size("elems"))


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream, with ts as a timestamp that a watermark accepts."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/events*.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


class GeneratedSets(DataSource):
    """Sets of a given dimension and mean size, for scale tests: options n, d, f, partitions."""

    @classmethod
    def name(cls) -> str:
        return "generated_sets"

    def schema(self) -> str:
        return "id long, elems array<long>, f int"

    def reader(self, schema):
        o = {k: int(self.options.get(k, v)) for k, v in (("n", 1000), ("d", 100000), ("f", 50), ("partitions", 4))}

        class Reader(DataSourceReader):
            def partitions(self):
                return [InputPartition(k) for k in range(o["partitions"])]

            def read(self, partition):
                import numpy as np

                for i in range(partition.value, o["n"], o["partitions"]):
                    rng = np.random.default_rng(i)
                    e = np.unique(rng.integers(0, o["d"], max(1, rng.poisson(o["f"]))))
                    yield (i, e.tolist(), len(e))

        return Reader()


class SparseSets(DataSource):
    """Sets from a shared folder of lines `id elem:1 elem:1 ...` (sparse_text), one task a file; option path."""

    @classmethod
    def name(cls) -> str:
        return "sparse_sets"

    def schema(self) -> str:
        return "id long, elems array<long>, f int"

    def reader(self, schema):
        folder = self.options["path"].removeprefix("file:")

        class Reader(DataSourceReader):
            def partitions(self):
                import os

                return [InputPartition(f"{folder}/{n}") for n in sorted(os.listdir(folder)) if not n.startswith(("_", "."))]

            def read(self, partition):
                with open(partition.value) as lines:
                    for line in lines:
                        id_, *elems = line.split()
                        yield (int(id_), [int(e.split(":")[0]) for e in elems], len(elems))

        return Reader()
