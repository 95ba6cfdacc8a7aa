"""Edge lists, change logs and candidate tables in files: batch and streaming scans, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..model import CHANGE, EDGE


def edge_list(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Edges from parquet, csv (with header) or json lines, with the declared schema."""
    reader = spark.read.schema(EDGE)
    return reader.option("header", "true").csv(path) if form == "csv" else getattr(reader, form)(path)


def change_log(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    reader = spark.read.schema(CHANGE)
    return reader.option("header", "true").csv(path) if form == "csv" else getattr(reader, form)(path)


def change_stream(spark: SparkSession, path: str, form: str = "parquet", files_per_batch: int = 16) -> DataFrame:
    """The files of a folder as a stream of changes."""
    reader = spark.readStream.schema(CHANGE).option("maxFilesPerTrigger", files_per_batch)
    return reader.option("header", "true").csv(path) if form == "csv" else getattr(reader, form)(path)


def rate_changes(spark: SparkSession, rows_per_second: int = 100, streams: int = 4, vertices: int = 20) -> DataFrame:
    """A demonstration feed: pseudo-random insertions and deletions from the rate source."""
    r = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    v = F.col("value")
    return r.select(
        (v % streams).alias("stream_id"), F.floor(v / (streams * 8)).alias("t"), F.when(v % 3 == 2, "del").otherwise("ins").alias("op"), (v * 7 % vertices).alias("u"), ((v * 7 + 1 + v % (vertices - 1)) % vertices).alias("v"),
        F.concat(F.lit("L"), (v * 7 % vertices % 4).cast("string")).alias("u_label"), F.concat(F.lit("L"), ((v * 7 + 1 + v % (vertices - 1)) % vertices % 4).cast("string")).alias("v_label"), F.lit("-").alias("elabel"),
    )


def write_candidates(df: DataFrame, path: str, by: str | None = "t") -> None:
    """Parquet, one folder a tick where there are ticks, for pruned reads."""
    w = df.write.mode("overwrite")
    (w.partitionBy(by) if by and by in df.columns else w).parquet(path)
