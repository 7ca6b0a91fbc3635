"""Reading the tables and user records, keeping models, with explicit schemas where a format has none."""

from __future__ import annotations

import dataclasses
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

RECORDS = "record_id string, name string, source string, t int, attr string, vals array<string>"
TRIPLES = "entity_id long, attr string, b int, e int, vals array<string>"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_records(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = RECORDS) -> DataFrame:
    """Records of a user: parquet, json or csv (where value sets are written a|b)."""
    if fmt != "csv":
        return spark.read.schema(schema).format(fmt).load(path)
    flat = spark.read.schema(schema.replace("array<string>", "string")).option("header", True).csv(path)
    return flat.selectExpr("* except (vals)", "split(vals, '[|]') as vals") if "vals" in flat.columns else flat


def stream_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table's file as a stream; one that grows is watched the same way."""
    return spark.readStream.schema(read_table(spark, sf_dir, name).schema).option("pathGlobFilter", f"{name}.parquet*").parquet(sf_dir)


def drain(stream: DataFrame, mode: str, name: str) -> DataFrame:
    """Runs a stream over all that its source holds now and returns what it wrote: for ``complete`` the last batch's rows.

    Each batch overwrites its own folder, so that one repeated after a failure counts once.
    """
    spark, sink = stream.sparkSession, f"{shared_folder(stream.sparkSession)}/{name}-{uuid.uuid4().hex}"

    def write(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{sink}/rows/batch={batch}")

    stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{sink}/state").trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.LongType())])).parquet(f"{sink}/rows")
    if mode == "complete":
        rows = rows.join(F.broadcast(rows.agg(F.max("batch").alias("batch"))), "batch", "left_semi")
    return rows.drop("batch")


def save_parts(parts, path: str, by: str = "attr") -> None:
    """A dataclass of DataFrames as one Parquet folder each, partitioned by attribute and sorted within."""
    for f in dataclasses.fields(parts):
        df = getattr(parts, f.name)
        writer = df.sortWithinPartitions(*[c for c in ("attr", "dt") if c in df.columns]).write.mode("overwrite")
        (writer.partitionBy(by) if by in df.columns else writer).parquet(f"{path}/{f.name}")


def load_parts(spark: SparkSession, kind, path: str):
    return kind(**{f.name: spark.read.parquet(f"{path}/{f.name}") for f in dataclasses.fields(kind)})


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: that of ``spark.checkpoint.dir``. Only on one machine, as in tests, may it be
    unset; a temporary folder stands in then.
    """
    jsc = spark.sparkContext._jsc.sc()
    if jsc.getCheckpointDir().isEmpty():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(folder or tempfile.mkdtemp(prefix="chronolink-"))
    return jsc.getCheckpointDir().get()


def settle(df: DataFrame) -> DataFrame:
    """Computes ``df`` once and cuts its lineage, in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def tidy(spark: SparkSession) -> None:
    """Lets Spark free the shuffle files of what is settled, which it does once the driver collects garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def settle_parts(parts):
    """A dataclass of DataFrames, each settled."""
    return dataclasses.replace(parts, **{f.name: settle(getattr(parts, f.name)) for f in dataclasses.fields(parts)})
