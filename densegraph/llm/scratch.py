"""Tables that an operator writes between two of its jobs.

They go to the folder that the cluster names in ``spark.checkpoint.dir`` and that all executors share, so a
lost executor costs no finished work. Only where that setting is absent and the master is local (tests, a laptop)
a temporary folder is used.
"""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_made: list[str] = []


def base(spark: SparkSession) -> str:
    """The shared folder."""
    conf = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not conf and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    return (conf or f"file://{tempfile.gettempdir()}/densegraph-shared").rstrip("/")


def lasting_path(spark: SparkSession, name: str) -> str:
    """A path that no other call gets and ``clear`` leaves alone."""
    return f"{base(spark)}/densegraph/{name}-{uuid.uuid4().hex}"


def new_path(spark: SparkSession, name: str) -> str:
    """A path that no other call gets."""
    _made.append(lasting_path(spark, name))
    return _made[-1]


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to a table and read again: it is computed once, and its lineage ends there."""
    spark, schema = df.sparkSession, df.schema
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(schema).parquet(path)


def partitions(docs: DataFrame, text: str, size: int) -> tuple[int, int]:
    """How many partitions the texts' bytes ask for, at ``size`` bytes each (the session's number at least), and the bytes."""
    read = docs.agg(F.sum(F.octet_length(F.col(text).cast("string")))).first()[0] or 0
    return max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-read // size)), read


def small_batches(spark: SparkSession, rows: int = 1000, size: str = "4m") -> None:
    """For a query or a pipeline, not for an operator: send workers this many rows, and bytes, at once. Texts are long
    rows, and both sides hold a batch in memory. What the session has set itself stays."""
    own = {k for k, _ in spark.sparkContext.getConf().getAll()}
    for key, usual, value in (("maxRecordsPerBatch", "10000", str(rows)), ("maxBytesPerBatch", None, size)):
        key = f"spark.sql.execution.arrow.{key}"
        if key not in own and usual in (None, spark.conf.get(key)):
            spark.conf.set(key, value)


def sweep(spark: SparkSession) -> None:
    """Let the driver's collector run, so that shuffles of plans that nobody holds are deleted on the executors."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


#: Bytes of a batch that a worker function gives to the JVM, which holds it outside its heap.
OUT = 1 << 20


def tidy(f: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """A worker function whose batches go out in small parts, and that gives its memory back to the system when its
    rows end: workers outlive their stage, and an allocator keeps what it has freed."""
    own = f.__globals__.get("encode") is not None

    def run(batches: Iterator) -> Iterator:
        try:
            for batch in f(batches):
                step = max(1, batch.num_rows * OUT // max(OUT, batch.nbytes))
                for k in range(0, max(1, batch.num_rows), step):
                    yield batch.slice(k, step)
        finally:
            release(own)

    return run


def release(tokenizers: bool = False) -> None:
    """Drop this process's caches (those of tokenizers only if no more are needed), and free memory that no object uses."""
    import ctypes

    import pyarrow as pa

    from . import encode, textscan

    textscan.forget()
    if not tokenizers:
        encode.forget()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def clear(spark: SparkSession) -> None:
    """Remove the tables written so far; for a caller who has stored every result that read them."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    while _made:
        path = jvm.org.apache.hadoop.fs.Path(_made.pop())
        path.getFileSystem(conf).delete(path, True)
