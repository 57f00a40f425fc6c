"""Edge streams: windowed counts, fingerprints that follow a stream, per-user state, and micro-batch mining.

A stream is files of events; its edge is (user_id, key in props). Event times are cast to timestamps with a zone, as
watermarks ask for.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.graphs import SHIFT, modular
from ..storage import shared_folder

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream with its schema."""
    rows = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def edge_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    key = F.get_json_object("props", "$.k").cast("long")
    return events(spark, sf_dir).select("event_id", "ts", F.col("user_id").alias("src"), (key + SHIFT).alias("dst")).where("src IS NOT NULL AND dst IS NOT NULL")


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that a stream gives of the files there are now; its state and its sink lie in the shared folder."""
    spark, home = stream.sparkSession, f"{shared_folder(stream.sparkSession)}/densegraph/stream-{uuid.uuid4().hex}"
    writer = stream.writeStream.option("checkpointLocation", f"{home}/state").trigger(availableNow=True).outputMode(mode)
    if mode == "append":
        writer.format("parquet").option("path", f"{home}/out").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{home}/out")

    def keep(df: DataFrame, k: int) -> None:
        df.write.mode("overwrite").parquet(f"{home}/out/batch={k:06d}")

    query = writer.foreachBatch(keep).start()
    query.awaitTermination()
    last = max((p["batchId"] for p in query.recentProgress), default=0)
    rows = spark.read.schema(stream.schema).option("recursiveFileLookup", "true")
    try:
        return rows.parquet(f"{home}/out/batch={last:06d}")
    except Exception as e:  # an empty stream has no batch
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return spark.createDataFrame([], stream.schema)


def window_counts(edges: DataFrame, size: str, step: str | None = None) -> DataFrame:
    """(start, n) of tumbling or sliding windows."""
    w = F.window("ts", size, step) if step else F.window("ts", size)
    return edges.groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(rows: DataFrame, gap: str) -> DataFrame:
    """(user_id, start, n): runs of a user's events with no pause of ``gap``."""
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def streamed_fingerprints(edges: DataFrame, p: int = 2, seed: int = 42) -> DataFrame:
    """Running minima of the hashes of each source's targets: after all files, the batch fingerprints."""
    return edges.groupBy("src").agg(*(F.min(F.expr(modular("dst", seed, j))).alias(f"h{j}") for j in range(p)))


def adjacency_state(edges: DataFrame) -> DataFrame:
    """(src, targets): number of distinct targets so far, from state kept for each source."""

    def update(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        known = set(state.get[0]) if state.exists else set()
        for pdf in parts:
            known.update(pdf["dst"].tolist())
        state.update((sorted(known),))
        yield pd.DataFrame({"src": [key[0]], "targets": [len(known)]})

    return edges.groupBy("src").applyInPandasWithState(update, "src long, targets long", "dst array<long>", "update", GroupStateTimeout.NoTimeout)


def mine_batches(spark: SparkSession, sf_dir: str, es: int = 6) -> tuple[DataFrame, DataFrame]:
    """(blocks, remainder) over the edges of a stream: each micro-batch's new edges are mined with what earlier ones
    left over, blocks are appended, the remainder is written anew."""
    from ..operators.discover import block_edges, discover_lists
    from ..operators.lists import by_lists
    from ..storage import stored

    home = f"{shared_folder(spark)}/densegraph/mined-{uuid.uuid4().hex}"
    state: dict = {"left": None, "blocks": []}

    def mine(df: DataFrame, k: int) -> None:
        new = df.select("src", "dst").distinct()
        for b in state["blocks"]:
            new = new.join(block_edges(b).select("src", "dst"), ["src", "dst"], "left_anti")
        left = stored(new if state["left"] is None else new.union(state["left"]).distinct(), "left")
        own = stored(discover_lists(by_lists(left, None), es)[0].select(F.struct(F.lit(k).alias("batch"), "cluster", "pick").alias("block"), "S", "C"), "blocks")
        state["blocks"].append(own)
        state["left"] = stored(left.join(block_edges(own).select("src", "dst"), ["src", "dst"], "left_anti"), "left")

    edge_stream(spark, sf_dir).writeStream.option("checkpointLocation", f"{home}/state").trigger(availableNow=True).foreachBatch(mine).start().awaitTermination()
    blocks = None
    for b in state["blocks"]:
        blocks = b if blocks is None else blocks.union(b)
    return blocks, state["left"]
