"""A corpus pipeline: five stages over documents, each written as Parquet and read again as the next one's input.

Every stage but the last gives the columns of its input, for the rows that it keeps; the last gives one row for
each piece of the packed sequences. Stages take whatever columns there are; only doc_id and text are needed, and
lang for learning the languages.
"""

from __future__ import annotations

from collections.abc import Callable

from densegraph.llm import decontam, langid, neardup, packing, scratch, suffix
from densegraph.session import ship
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _begin(spark: SparkSession) -> None:
    """What earlier stages wrote between their jobs isn't needed once their results are stored."""
    ship(spark)
    scratch.small_batches(spark)
    scratch.clear(spark)
    scratch.sweep(spark)


#: Ids (8 bytes each) that are broadcast at most; more are joined by a shuffle.
BROADCAST_IDS = 500_000


def _drop(docs: DataFrame, verdicts: DataFrame) -> DataFrame:
    """``docs`` without the ids of which no verdict (doc_id, keep) is to keep; a null id is an id of its own.

    What goes is little beside what stays, so the texts aren't shuffled unless many ids go.
    """
    gone = verdicts.groupBy(F.col("doc_id").alias("__gone")).agg(F.max("keep").alias("__keep")).where("NOT __keep").select("__gone")
    gone = scratch.stored(gone, "gone")
    gone = F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone
    return docs.join(gone, F.col("doc_id").cast("long").eqNullSafe(F.col("__gone")), "left_anti")


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts without a letter, and those that no learned language has half of the evidence for.

    Rows of one doc_id stay or go together: they stay if one of them is accepted.
    """
    _begin(spark)
    out = langid.held_out(F.col("doc_id"), 3, 1)
    model = langid.train(docs.where(~out).select("text", "lang"))
    return _drop(docs, langid.identify(docs, model).selectExpr("doc_id", "lang_pred <> 'und' AND score >= 0.5 AS keep"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of least id of each group of near duplicates (similarity 0.8 of five-word shingles).

    A null or empty text has no shingles and stays, as does a row without an id; equal rows of one id stay together.
    """
    _begin(spark)
    return _drop(docs, neardup.near_duplicates(docs, percent=80).select("doc_id", F.col("kept").alias("keep")))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes strings of 100 bytes that occur earlier out of the texts; a document of which nothing is left goes.

    n_chars, where it is a column, is counted anew. Rows of one doc_id have their own texts.
    """
    _begin(spark)
    found = suffix.remove_repeats(docs, length=100, with_text=True, keep=docs.columns)
    found = found.where("kept_text <> '' or n_bytes = 0")
    new = {"text": F.when(F.col("rest.text").isNotNull(), F.col("kept_text"))}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.length("kept_text").cast(dict(docs.dtypes)["n_chars"])
    return found.select(*(new.get(c, F.col("rest").getField(c)).alias(c) for c in docs.columns))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold ten words in a row of a test item (or a whole shorter one).

    A null or empty text holds none and stays. Rows of one doc_id go together if one of them holds a passage; an empty
    table, or an empty benchmark, drops nothing.
    """
    _begin(spark)
    found = decontam.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), window=10)
    return _drop(docs, found.groupBy("doc_id").agg((F.max("n_hit") == 0).alias("keep")))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs the documents into sequences of at most 4096 tokens; a null or empty text is its end token alone, and equal
    rows are documents of their own."""
    _begin(spark)
    return packing.pack(docs, end_id=1, capacity=4096)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("decontamination", decontamination),
    ("packed", packed),
]

#: Language scores and tokenizers aren't SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = scratch.lasting_path(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    scratch.clear(spark)
    return docs
