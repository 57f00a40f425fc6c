"""Quality rules on whole texts, by DataFrame functions alone.

Base rules look at one text: its words, signs, repeated lines and repeated runs of three words. The cross-document
rule counts, for each normalised line of a host, the distinct documents of that host that have it; lines above
the limits are boilerplate and are removed, and a document of which too little is left is *depleted* and rejected.

Counts are summed on the map side first, so a host or line that a third of all rows share costs one row a task;
lines go to their documents by an equi-join with the few lines above the limits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: White space that ends a word, and the signs counted as symbols (fixed values).
BLANK = r"[\x20\x09-\x0D]+"
NOT_SYMBOL = r"[^#*$%&|<>]+"


def words(text: Column) -> Column:
    """The words of a text in order; of a null, none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), BLANK), lambda w: w != "")


def _hash(*x: Column) -> Column:
    """A 126-bit hash as a pair of longs."""
    return F.struct(F.xxhash64(*x).alias("h"), F.xxhash64(F.lit("second"), *x).alias("g"))


def base_rules(docs: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed of each row.

    A run of three words counts as repeated if it occurs twice or more in the text; n_repeat_words is the number of
    words that some repeated run covers. Runs are compared by 64-bit hashes within one text.
    """
    whole = F.coalesce(F.col("text"), F.lit(""))
    lines = F.filter(F.split(whole, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    rows = docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    rows = rows.select("doc_id", F.length(F.regexp_replace(whole, NOT_SYMBOL, "")).cast("long").alias("n_symbols"), lines.alias("lines"), words(F.col("text")).alias("words"))
    rows = rows.select("doc_id", "n_symbols", (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"), F.size("words").cast("long").alias("n_words"), F.aggregate("words", F.lit(0).cast("long"), lambda n, w: n + F.length(w)).alias("word_chars"), "words")
    at = lambda shift: F.slice("words", 1 + shift, F.greatest(F.size("words") - 2, F.lit(0)))
    runs = F.zip_with(F.zip_with(at(0), at(1), lambda a, b: F.xxhash64(a, b)), at(2), lambda h, c: F.xxhash64(h, c))
    rows = rows.withColumn("runs", runs)
    placed = F.sort_array(F.transform("runs", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    rows = rows.withColumn("placed", F.when(F.size("runs") > F.size(F.array_distinct("runs")), placed).otherwise(F.slice(placed, 1, 0)))
    n = F.size("placed")
    pairs = F.zip_with(F.slice("placed", 1, F.greatest(n - 1, F.lit(0))), F.slice("placed", 2, F.greatest(n - 1, F.lit(0))), lambda a, b: F.when(a.h == b.h, F.array(a.i, b.i)))
    rows = rows.withColumn("found", F.sort_array(F.array_distinct(F.flatten(F.filter(pairs, lambda p: p.isNotNull())))))
    m = F.size("found")
    gaps = F.zip_with(F.slice("found", 1, F.greatest(m - 1, F.lit(0))), F.slice("found", 2, F.greatest(m - 1, F.lit(0))), lambda a, b: F.least(b - a, F.lit(3)))
    covered = F.when(m > 0, F.aggregate(gaps, F.lit(3).cast("long"), lambda s, g: s + g)).otherwise(0).cast("long")
    rows = rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", covered.alias("n_repeat_words"))
    return rows.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))


def normalised(line: Column) -> Column:
    """A line in lower case, its runs of anything but letters and digits made one space."""
    return F.trim(F.regexp_replace(F.lower(line), r"[^\p{L}\p{N}]+", " "))


def _lines(docs: DataFrame, doc: str, text: str, host: str) -> DataFrame:
    """doc_id, host, i, key and n_words of each line with a letter or digit."""
    rows = docs.select(F.col(doc).cast("long").alias("doc_id"), F.coalesce(F.col(host).cast("string"), F.lit("")).alias("host"), F.posexplode(F.split(F.coalesce(F.col(text).cast("string"), F.lit("")), "\n")).alias("i", "line"))
    rows = rows.select("doc_id", "host", "i", normalised(F.col("line")).alias("line"), F.size(words(F.col("line"))).alias("n"))
    return rows.where("line <> ''").select("doc_id", "host", "i", _hash(F.col("line")).alias("key"), F.col("n").cast("long").alias("n_words"))


def frequent_lines(docs: DataFrame, max_docs: int = 10, max_share: float = 0.001, doc: str = "doc_id", text: str = "text", host: str = "source") -> DataFrame:
    """host, key, n_docs of the lines that more than ``max_docs`` distinct documents of the host have, and more
    than the share ``max_share`` of its documents.

    A null host is the empty one; rows of one doc_id are one document, and so are those without.
    """
    once = _lines(docs, doc, text, host).select("doc_id", "host", "key").distinct()
    counts = once.groupBy("host", "key").agg(F.count("*").alias("n_docs")).where(F.col("n_docs") > max_docs)
    hosts = docs.select(F.coalesce(F.col(host).cast("string"), F.lit("")).alias("host"), F.col(doc).cast("long").alias("doc_id")).distinct().groupBy("host").agg(F.count("*").alias("in_host"))
    return counts.join(hosts, "host").where(F.col("n_docs") > max_share * F.col("in_host")).select("host", "key", "n_docs")


def line_rules(docs: DataFrame, max_docs: int = 10, max_share: float = 0.001, least_left: float = 0.3, doc: str = "doc_id", text: str = "text", host: str = "source") -> DataFrame:
    """doc_id, removed (the numbers of the lines above the limits, ascending), n_line_words, n_removed_words, depleted of
    each doc_id with a line.

    Depleted is a document that keeps less than the share ``least_left`` of its words.
    """
    flagged = frequent_lines(docs, max_docs, max_share, doc, text, host).select("host", "key", F.lit(True).alias("frequent"))
    rows = _lines(docs, doc, text, host).join(flagged, ["host", "key"], "left").withColumn("frequent", F.coalesce("frequent", F.lit(False)))
    out = rows.groupBy("doc_id").agg(
        F.sort_array(F.collect_set(F.when(F.col("frequent"), F.col("i")))).alias("removed"),
        F.sum("n_words").alias("n_line_words"),
        F.sum(F.when(F.col("frequent"), F.col("n_words")).otherwise(0)).alias("n_removed_words"),
    )
    return out.withColumn("depleted", F.col("n_line_words") - F.col("n_removed_words") < least_left * F.col("n_line_words"))


def quality_rules(docs: DataFrame, max_docs: int = 10, max_share: float = 0.001, least_left: float = 0.3, doc: str = "doc_id", text: str = "text", host: str = "source") -> DataFrame:
    """All rules: the columns of ``base_rules``, removed, n_removed_words, depleted, kept; a row for each row.

    A null or empty text has no words, so it fails the base rules. Rows of one doc_id share a line verdict.
    """
    lines = line_rules(docs, max_docs, max_share, least_left, doc, text, host).select(F.col("doc_id").alias("id"), "removed", "n_removed_words", "depleted")
    rows = base_rules(docs, doc, text)
    rows = rows.join(lines, rows.doc_id.eqNullSafe(lines.id), "left").drop("id")
    rows = rows.withColumns({"removed": F.coalesce("removed", F.array().cast("array<int>")), "n_removed_words": F.coalesce("n_removed_words", F.lit(0)).cast("long"), "depleted": F.coalesce("depleted", F.lit(False))})
    return rows.withColumn("kept", ~F.col("base_failed") & ~F.col("depleted"))


def cleaned(docs: DataFrame, verdicts: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """The kept rows of ``docs``, all their columns, with the frequent lines taken out of the text.

    ``verdicts`` are those of ``quality_rules``; a row is kept if the verdicts of its doc_id are.
    """
    own = verdicts.groupBy(F.col("doc_id").alias("__doc")).agg(F.min("kept").alias("__kept"), F.first("removed").alias("__removed")).where("__kept")
    rows = docs.join(own, F.col(doc).cast("long").eqNullSafe(F.col("__doc")))
    numbered = F.transform(F.split(F.col(text), "\n"), lambda x, i: F.struct(i.alias("i"), x.alias("x")))
    left = F.transform(F.filter(numbered, lambda s: ~F.array_contains("__removed", s.i)), lambda s: s.x)
    return rows.withColumn(text, F.when(F.size("__removed") > 0, F.array_join(left, "\n")).otherwise(F.col(text))).select(*docs.columns)
