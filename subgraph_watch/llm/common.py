"""Helpers that the operators share: narrow inputs, reliable checkpoints, shared model values."""

from __future__ import annotations

import atexit
import shutil
import tempfile

from pyspark.sql import DataFrame, SparkSession, functions as F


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


def drop_folder(spark: SparkSession, path: str) -> None:
    """Delete a folder of ours on whatever file system it lies."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def settle(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint, so that a lost executor costs no recomputation."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


#: Rows up to which a settled table is broadcast.
BROADCAST_ROWS = 200_000


def few(settled: DataFrame) -> DataFrame:
    """``settled`` with a hint to broadcast it if it has few rows; else the planner joins it as it finds best."""
    return F.broadcast(settled) if settled.count() <= BROADCAST_ROWS else settled


def narrow(docs: DataFrame, *columns: str) -> DataFrame:
    """Only the named columns, renamed ``_0, _1, ...``: further columns can't clash with ours."""
    return docs.select(*[F.col(f"`{c}`").alias(f"_{i}") for i, c in enumerate(columns)])


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many underscores before it as make it differ from all columns of ``df``."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def n_bytes(text) -> F.Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")
