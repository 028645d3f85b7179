"""Helpers shared by the corpus operators."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: ASCII white space; words are the maximal runs of everything else.
WORD_GAP = "[\\x20\\x09-\\x0D]+"


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share: the cluster's ``spark.checkpoint.dir``.

    Where none is named, a folder of this machine serves a local master; a cluster is
    refused, since its executors would not find what others wrote.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext
    if named:
        if context.getCheckpointDir() is None:
            context.setCheckpointDir(named)
        return named
    if context.getCheckpointDir() is None:
        if not context.master.startswith("local"):
            raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
    return context.getCheckpointDir()


def durable(df: DataFrame) -> DataFrame:
    """``df`` computed once and kept in the shared folder; survives lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def require(df: DataFrame, *names: str) -> None:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; got {df.columns}")


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many leading underscores as make it clash with no column of ``df``."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = "_" + name
        taken.add(name.lower())
        out.append(name)
    return out


def numbered(df: DataFrame, keys: list[str], order: list[str], name: str, salt_by: str, salts: int) -> DataFrame:
    """Gapless numbers from 0 within ``keys``, without one task per key.

    Every key is cut into ``salts`` cells by a hash of ``salt_by``; rows are numbered
    inside their cell and the cell's start is the sum of the cells before it. A key
    that holds a third of all rows is therefore numbered by ``salts`` tasks. ``order``
    must order the rows of a cell totally, or ties must be interchangeable.
    """
    cell = df.withColumn("_cell", F.pmod(F.xxhash64(salt_by), F.lit(salts)).cast("int"))
    starts = (
        cell.groupBy(*keys, "_cell")
        .agg(F.count(F.lit(1)).alias("_rows"))
        .withColumn("_start", F.coalesce(F.sum("_rows").over(Window.partitionBy(*keys).orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        .drop("_rows")
    )
    local = cell.withColumn("_local", F.row_number().over(Window.partitionBy(*keys, "_cell").orderBy(*order)))
    return local.join(starts, [*keys, "_cell"]).withColumn(name, F.col("_start") + F.col("_local") - 1).drop("_cell", "_start", "_local")
