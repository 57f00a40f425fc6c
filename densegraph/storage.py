"""Tables that a method writes between its rounds, in the folder that all executors share.

A round's result is written as Parquet and read again: the lineage ends there, so a lost executor costs at most
the round at work, and the optimizer sees a plain scan.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only where it is unset and the master is local."""
    conf = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not conf and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    return (conf or f"file://{tempfile.gettempdir()}/densegraph-shared").rstrip("/")


def stored(df: DataFrame, name: str = "round") -> DataFrame:
    """``df``, computed once and read from a table."""
    spark, schema = df.sparkSession, df.schema
    path = f"{shared_folder(spark)}/densegraph/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(schema).parquet(path)


#: Ids that are broadcast at most; more are joined by a shuffle.
BROADCAST_IDS = 2_000_000


def few(ids: DataFrame) -> DataFrame:
    """``ids`` (a column or two of numbers), stored, and broadcast if there are few, so that what they are joined to stays in place."""
    ids = stored(ids, "few")
    return F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids


def counted(df: DataFrame, name: str, start: int = 0) -> tuple[DataFrame, int]:
    """``df``, stored, with a column of numbers start, start + 1, ... in no order that matters, and how many rows it has.

    One write and one count; what comes to the driver is a count for each partition.
    """
    mid = "__mid"
    placed = stored(df.withColumn(mid, F.monotonically_increasing_id()), "counted")
    part, place = F.shiftright(mid, 33), F.col(mid).bitwiseAND((1 << 33) - 1)
    before, at = [], start
    for p, n in sorted((r["p"], r["n"]) for r in placed.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()):
        before.append((p, at))
        at += n
    offsets = df.sparkSession.createDataFrame(before, "__p long, __at long")
    return placed.join(F.broadcast(offsets), part == F.col("__p")).withColumn(name, F.col("__at") + place).drop(mid, "__p", "__at"), at - start


def numbered(df: DataFrame, order: list[str], name: str, start: int = 0) -> DataFrame:
    """``df`` with a column of numbers start, start + 1, ... in the order of ``order``, without a global window.

    Rows are sorted in ranges; a row's number is its place in its range plus the rows of the ranges before. Only
    one count for each range comes to the driver.
    """
    mid = "__mid"
    placed = stored(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn(mid, F.monotonically_increasing_id()), "numbered")
    part, place = F.shiftright(mid, 33), F.col(mid).bitwiseAND((1 << 33) - 1)
    counts = sorted((r["p"], r["n"]) for r in placed.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())
    before, at = [], start
    for p, n in counts:
        before.append((p, at))
        at += n
    if not before:
        return placed.withColumn(name, F.lit(start).cast("long")).drop(mid)
    offsets = df.sparkSession.createDataFrame(before, "__p long, __at long")
    return placed.join(F.broadcast(offsets), part == F.col("__p")).withColumn(name, F.col("__at") + place).drop(mid, "__p", "__at")
