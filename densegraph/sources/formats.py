"""Edge lists as files: text formats with an explicit schema, a layout by source range, and sealed segments."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import shared_folder

EDGES = "src long, dst long"


def _path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/densegraph/{name}-{uuid.uuid4().hex}"


def round_trip(edges: DataFrame, kind: str) -> DataFrame:
    """Edges written as ``csv``, ``json``, ``orc`` or ``parquet`` and read with their schema, never inferred."""
    path = _path(edges.sparkSession, kind)
    edges.write.format(kind).save(path)
    return edges.sparkSession.read.format(kind).schema(EDGES).load(path)


def write_ranges(edges: DataFrame, width: int) -> str:
    """A folder for each range of ``width`` sources, sorted by source within files; gives the path."""
    path = _path(edges.sparkSession, "ranges")
    part = F.floor(F.col("src") / width)
    edges.withColumn("part", part).repartition("part").sortWithinPartitions("part", "src", "dst").write.partitionBy("part").parquet(path)
    return path


def read_range(path: str, spark: SparkSession, first: int, last: int, width: int) -> DataFrame:
    """Edges out of sources first..last: other folders aren't opened, and row groups are skipped by their statistics."""
    rows = spark.read.schema(f"{EDGES}, part long").parquet(path)
    return rows.where(F.col("part").between(first // width, last // width) & F.col("src").between(first, last)).select("src", "dst")


def adjacency(edges: DataFrame) -> DataFrame:
    """(src, nbrs), targets ascending."""
    return edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("nbrs"))


def edge_list(adj: DataFrame) -> DataFrame:
    return adj.select("src", F.explode("nbrs").alias("dst"))


def seal(edges: DataFrame, codec: str, width: int, **options) -> str:
    """Segments of a codec, written as a table; gives the path."""
    from ..functions import codecs

    path = _path(edges.sparkSession, "sealed")
    codecs.encode(edges, codec, width, **options).write.parquet(path)
    return path


def open_sealed(spark: SparkSession, path: str, codec: str, first: int | None = None, last: int | None = None, **options) -> DataFrame:
    """The edges of sealed segments, of a range of sources only if one is given."""
    from ..functions import codecs

    segments = spark.read.schema(codecs.SEGMENTS).parquet(path)
    if first is None or last is None:
        return codecs.decode(segments, codec, **options)
    return codecs.out_lists(segments, codec, first, last, **options)
