"""Fields, blocks, matrices, traces and restart generations on disk; the stream of events; SQL views and functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.sources.tables import TABLES


def save_field(field: DataFrame, path: str) -> None:
    """Partitioned by component: products of one component read only its folder."""
    field.write.mode("overwrite").partitionBy("comp").parquet(path)


def load_field(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select(F.col("comp").cast("int").alias("comp"), "i", "j", "k", "val")


def save_blocks(blocks: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """A bucketed table: later joins by block need no exchange, and each generation is a restart point."""
    writer = blocks.repartition(buckets, "block_id").write.mode("overwrite").bucketBy(buckets, "block_id").sortBy("block_id")
    (writer.option("path", path) if path else writer).saveAsTable(table)


def write_trace(trace: DataFrame, path: str, fmt: str = "json") -> None:
    writer = trace.coalesce(1).write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)


def write_coo(coo: DataFrame, path: str) -> None:
    """Coordinate text: ``row col weight`` a line."""
    coo.select(F.concat_ws(" ", "row", "col", F.col("w").cast("string")).alias("value")).write.mode("overwrite").text(path)


def read_coo(spark: SparkSession, path: str) -> DataFrame:
    part = F.split("value", " ")
    return spark.read.text(path).select(part[0].cast("long").alias("row"), part[1].cast("long").alias("col"), part[2].cast("double").alias("w"))


def save_state(state: DataFrame, folder: str, generation: int) -> None:
    """Generation g of a state, whole or absent: a repeated write replaces it."""
    state.write.mode("overwrite").parquet(f"{folder}/generation={generation}")


def resume(spark: SparkSession, folder: str) -> tuple[int, DataFrame] | None:
    """The newest complete generation."""
    jpath = spark._jvm.org.apache.hadoop.fs.Path(folder)
    fs = jpath.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf())
    if not fs.exists(jpath):
        return None
    done = []
    for s in fs.listStatus(jpath):
        name = s.getPath().getName()
        if name.startswith("generation=") and fs.exists(spark._jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS")):
            done.append(int(name.split("=")[1]))
    return (max(done), spark.read.parquet(f"{folder}/generation={max(done)}")) if done else None


def event_stream(spark: SparkSession, folder: str, files: int = 1) -> DataFrame:
    """Events of a folder as a stream, ``files`` files a batch, with an event time that watermarks accept."""
    schema = spark.read.parquet(folder).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def register(spark: SparkSession, sf_dir: str, prefix: str = "") -> None:
    """Views of all tables and the library's functions under their SQL names."""
    from solenoid.functions.udfs import register_functions

    for t in TABLES:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(f"{prefix}{t}")
    register_functions(spark)
