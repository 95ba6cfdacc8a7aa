"""A session with the settings that the engine is tested with; any other session works too."""

from __future__ import annotations

import atexit
import shutil
import tempfile
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window, functions as F


def session(master: str = "local[*]", partitions: int = 8, memory: str = "4g") -> SparkSession:
    return (
        SparkSession.builder.master(master)
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def checkpoint_dir(spark: SparkSession) -> str:
    """The session's shared checkpoint folder. Only a local master may do without: it gets one of its own, which goes when the driver ends."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            if not (sc.master == "local" or sc.master.startswith("local[")):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            named = tempfile.mkdtemp(prefix="ckpt-")
            atexit.register(shutil.rmtree, named, ignore_errors=True)
        sc.setCheckpointDir(named)
    return sc.getCheckpointDir()


def settle(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


#: Rows up to which pattern-sized data is a local relation, or is broadcast.
SMALL = 100_000


def local(df: DataFrame, limit: int = SMALL) -> DataFrame:
    """Pattern-sized data as a local relation of one partition, over which joins, aggregates and windows need no exchange; beyond ``limit`` rows a checkpoint."""
    rows = df.limit(limit + 1).toArrow()
    if rows.num_rows > limit:
        return settle(df)
    return df.sparkSession.createDataFrame(rows, df.schema).coalesce(1)


def small(df: DataFrame, limit: int = SMALL) -> DataFrame:
    """Pattern-sized data as a local relation to broadcast if it has at most ``limit`` rows; else as it is, for a shuffled join."""
    rows = df.limit(limit + 1).toArrow()
    return F.broadcast(df.sparkSession.createDataFrame(rows, df.schema).coalesce(1)) if rows.num_rows <= limit else df


#: Rows of a key and a label up to which they are broadcast without coming to Python.
NARROW = 1_250_000


def narrow(df: DataFrame, limit: int = NARROW) -> DataFrame:
    """Few narrow columns to broadcast if there are at most ``limit`` rows; else as they are, for a shuffled join."""
    return F.broadcast(df) if df.count() <= limit else df


def numbered(df: DataFrame, order: Sequence[str], name: str, limit: int = SMALL) -> DataFrame:
    """``df`` with numbers from 1 in the given order. Large data is sorted in ranges, which then get their offsets."""
    if df.limit(limit + 1).count() <= limit:
        return df.withColumn(name, F.row_number().over(Window.orderBy(*order)))
    placed = settle(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", 33)
    sizes = placed.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("_size"))
    before = sizes.select("_part", F.coalesce(F.sum("_size").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))  # a row a partition
    return placed.withColumn("_part", part).join(F.broadcast(before), "_part").withColumn(name, (F.col("_before") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)) + 1)).drop("_part", "_before", "_at")
