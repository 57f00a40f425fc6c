"""Near-duplicate detection by bottom-k sketches of one hash function, with exact Jaccard of whole shingle sets.

1. Each text gives the set of its hashed word shingles; kept are its size, a fingerprint of the set, and its
   *sketch*, the ``k`` least hashes.
2. Texts of equal sets form a class, by fingerprint; from here on a class is its least document id.
3. Inverted lists of the retained values. Two sets of the wanted similarity share most of their sketches, so
   they share one of the rarest few of each (prefix filtering with frequency as order); values beyond are not
   listed, which leaves common passages out of the lists.
4. In a list not all pairs are formed. Its most central member is its pivot, and the others are paired with it;
   pairs that the two positions in the sketches, the union sketch's estimate or the sizes rule out go, and the
   rest is verified on whole sets. Documents of lists that still have several components are open: for them the
   same filtering is done once more on whole sets, where its bounds are exact, and only pairs across components
   are formed. So a link is left out only where both ends are known to be connected.
5. Components by minimum labels with pointer jumping.

The sketch filters are set ``Z`` standard deviations below the wanted similarity (one link in 10**11 is lost at
most); where both sets fit into their sketches they are exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import scratch, textscan
from .textscan import U64

K = 64
Z = 7.0
#: A list of this many ids (8 bytes each) is broadcast; a longer one is joined by a shuffle.
BROADCAST_IDS = 500_000


def shingle_sets(column: pa.Array, width: int = 5) -> Iterator[np.ndarray]:
    """The sorted distinct 63-bit hashes of each text's shingles; a text of fewer words is one shingle."""
    for i, j, words, first in textscan.hashed_words(column):
        if first[-1] == 0:
            for _ in range(j - i):
                yield np.zeros(0, U64)
            continue
        grams = textscan.ngrams(words, width)
        for a, b in zip(first[:-1], first[1:], strict=True):
            if b - a >= width:
                yield textscan.distinct(grams[a : b - width + 1] >> U64(1))
            elif b > a:
                yield textscan.ngrams(words[a:b], int(b - a)) >> U64(1)
            else:
                yield np.zeros(0, U64)


def _fingerprint(h: np.ndarray) -> tuple[int, int]:
    with np.errstate(over="ignore"):
        return tuple(int(textscan.mix(h ^ U64(c)).sum(dtype=U64).astype(np.int64)) for c in (0x5851F42D4C957F2D, 0x14057B7EF767814F))


def _ids_and_texts(docs: DataFrame, doc: str, text: str) -> DataFrame:
    return docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))


def sketches(docs: DataFrame, width: int = 5, k: int = K, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n (set size), p and q (fingerprint), sketch (ascending) of each row."""
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("p", pa.int64()), ("q", pa.int64()), ("sketch", pa.list_(pa.int64()))])

    @scratch.tidy
    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                part, rows = batch.slice(at, 2048), []
                for h in shingle_sets(part.column(1), width):
                    rows.append((len(h), *_fingerprint(h), h[:k].astype(np.int64)))
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True), list(schema)[1:], strict=True))], schema=schema)

    return _ids_and_texts(docs, doc, text).mapInArrow(sketch, "doc_id long, n long, p long, q long, sketch array<long>")


def whole_sets(docs: DataFrame, ids: DataFrame, width: int = 5, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, shingles (ascending) of the rows whose id is in ``ids`` (column doc_id)."""
    schema = pa.schema([("doc_id", pa.int64()), ("shingles", pa.list_(pa.int64()))])

    @scratch.tidy
    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([h.astype(np.int64) for h in shingle_sets(part.column(1), width)], pa.list_(pa.int64()))], schema=schema)

    if ids.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    return _ids_and_texts(docs, doc, text).join(ids, "doc_id", "left_semi").mapInArrow(sets, "doc_id long, shingles array<long>")


def components(links: DataFrame) -> DataFrame:
    """node, component (least node that it is connected with) of the nodes of ``links`` (columns a, b)."""
    both = scratch.stored(links.select("a", "b").union(links.select("b", "a")).where("a <> b").distinct(), "links")
    labels, last = both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("label")), None
    while True:
        labels = scratch.stored(labels, "labels")
        now = labels.agg(F.sum(F.col("label").cast("decimal(38,0)")).alias("s")).first()["s"]
        if now == last:
            return labels.select("node", F.col("label").alias("component"))
        last = now
        near = both.join(labels, both.a == labels.node).groupBy(F.col("b").alias("node")).agg(F.min("label").alias("near"))
        stepped = labels.join(near, "node").select("node", F.least("label", "near").alias("label"))
        up = labels.select(F.col("node").alias("label"), F.col("label").alias("root"))
        labels = stepped.join(up, "label", "left").select("node", F.least("label", F.coalesce("root", "label")).alias("label"))


def _least_shared(s, t: float, k: int):
    """How many retained values two similar sets share at least, by the size s of the smaller one's sketch."""
    loose = F.floor(t * s - Z * F.sqrt(s * (t * (1 - t))))
    return F.greatest(F.lit(1), F.when(s <= int(t * k), F.ceil(F.round(t * s, 9))).otherwise(loose)).cast("long")


def _plausible(pairs: DataFrame, sketch: DataFrame, t: float, k: int) -> DataFrame:
    """Pairs (a, b) whose union sketch doesn't rule the similarity out."""
    a, b = (sketch.select(F.col("doc_id").alias(x), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}")) for x in "ab")
    both = pairs.join(a, "a").where(F.col("na") > 0).join(b, "b")
    both = both.where(F.least("na", "nb") >= F.round(t * F.greatest("na", "nb"), 9))
    both = both.withColumn("least", F.slice(F.sort_array(F.array_union("sa", "sb")), 1, k)).withColumn("shared", F.array_intersect("sa", "sb"))
    m, hits = F.size("least"), F.size(F.array_intersect("least", "shared"))
    exact = F.greatest("na", "nb") <= k
    whole = F.size("shared") >= F.round(t * (F.col("na") + F.col("nb") - F.size("shared")), 9)
    return both.where(F.when(exact, whole).otherwise(hits >= t * m - Z * F.sqrt(m * (t * (1 - t))))).select("a", "b")


def _verified(docs: DataFrame, pairs: DataFrame, percent: int, width: int, doc: str, text: str) -> DataFrame:
    """The pairs whose whole sets have 100 * intersection >= percent * union."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    sets = scratch.stored(whole_sets(docs, ids, width, doc, text), "sets")
    a, b = (sets.select(F.col("doc_id").alias(x), F.col("shingles").alias(f"s{x}")) for x in "ab")
    both = pairs.join(a, "a").join(b, "b").withColumn("shared", F.size(F.array_intersect("sa", "sb")).cast("long"))
    return both.where(100 * F.col("shared") >= percent * (F.size("sa") + F.size("sb") - F.col("shared"))).select("a", "b")


def _open_pairs(docs: DataFrame, still: DataFrame, t: float, width: int, doc: str, text: str) -> DataFrame:
    """Pairs (a, b) of the documents of ``still`` (doc_id, component) that may be linked and aren't connected yet.

    Exact, on whole sets: two sets of n and m shingles with similarity t share at least t / (1 + t) * (n + m). With the
    shingles of each in one order, rarest first, let h be the first that both have: what they share lies from h on,
    so both must have that many left there. A row of which no partner in the list can ask that little goes before
    any pair is formed, so copies with many changes of their own never meet each other.
    """
    sets = whole_sets(docs, still.select("doc_id"), width, doc, text).select("doc_id", F.size("shingles").cast("long").alias("n"), F.explode("shingles").alias("h"))
    sets = scratch.stored(sets, "shingles")
    share, own = t / (1 + t), Window.partitionBy("doc_id", "n")
    common = sets.groupBy("h").agg(F.count("*").alias("f")).where("f > 1")
    rows = sets.join(common, "h").withColumn("left", F.count("*").over(own) - F.row_number().over(own.orderBy("f", "h")) + 1)
    rows = scratch.stored(rows.where(F.col("left") >= F.round(t * F.col("n"), 9)).select("h", "doc_id", "n", "left"), "prefixes")
    for _ in range(2):
        least = rows.groupBy("h").agg(F.count("*").alias("f"), F.min("n").alias("m")).where("f > 1")
        rows = rows.join(least, "h").where(F.col("left") >= F.round(share * (F.col("n") + F.col("m")), 9)).select("h", "doc_id", "n", "left")
    rows = scratch.stored(rows.join(still, "doc_id"), "prefixes")
    mixed = rows.groupBy("h").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("h")
    rows = rows.join(mixed, "h", "left_semi")
    x, y = (rows.select("h", *(F.col(c).alias(c + i) for c in ("doc_id", "component", "n", "left"))) for i in "ab")
    need = F.round(share * (F.col("na") + F.col("nb")), 9)
    pairs = x.join(y, "h").where((F.col("doc_ida") < F.col("doc_idb")) & (F.col("componenta") != F.col("componentb")) & (F.least("lefta", "leftb") >= need))
    return pairs.select(F.col("doc_ida").alias("a"), F.col("doc_idb").alias("b")).distinct()


def near_duplicates(docs: DataFrame, percent: int = 80, width: int = 5, k: int = K, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of ``docs``: doc_id, n_shingles, component_id, kept.

    Linked are rows with 100 * intersection >= percent * union of their shingle sets; component_id is the least
    doc_id reachable, and kept is doc_id = component_id. A row without words has an empty set and is linked with
    nothing; nor is one without doc_id, whose component_id is null and which is kept. Rows of one doc_id are one
    node with the links of each.
    """
    t = percent / 100
    rows = scratch.stored(sketches(docs, width, k, doc, text), "sketches")
    full = rows.where("n > 0 and doc_id is not null")
    classes = full.groupBy("p", "q", "n").agg(F.min("doc_id").alias("rep"))
    member = scratch.stored(full.join(classes, ["p", "q", "n"]).select("doc_id", "n", "rep", F.when(F.col("doc_id") == F.col("rep"), F.col("sketch")).alias("sketch")), "classes")
    reps = member.where("sketch is not null").dropDuplicates(["doc_id", "n"]).select("doc_id", "n", "sketch")

    values = reps.select("doc_id", F.size("sketch").cast("long").alias("s"), F.explode("sketch").alias("v"))
    common = values.groupBy("v").agg(F.count("*").alias("f")).where("f > 1")
    own = Window.partitionBy("doc_id", "s")
    ranked = (
        values.join(common, "v")
        .withColumn("pos", F.col("s") - F.count("*").over(own) + F.row_number().over(own.orderBy("f", "v")) - 1)
        .withColumn("need", _least_shared(F.col("s"), t, k))
        .where("s - pos >= need")
        .select("v", "doc_id", "s", "pos", "need")
    )
    lists = scratch.stored(ranked, "lists")
    lists = lists.join(lists.groupBy("v").agg(F.count("*").alias("f")).where("f > 1").select("v"), "v", "left_semi")

    pivots = lists.groupBy("v").agg(F.min(F.struct((F.col("pos") - F.col("s")).alias("o"), F.col("doc_id").alias("p"), F.col("s").alias("ps"), F.col("need").alias("pneed"))).alias("x")).select("v", "x.*")
    star = lists.join(pivots, "v").where((F.col("doc_id") != F.col("p")) & (F.least(F.col("s") - F.col("pos"), -F.col("o")) >= F.greatest("need", "pneed")))
    star = star.select(F.least("doc_id", "p").alias("a"), F.greatest("doc_id", "p").alias("b")).distinct()
    tried = scratch.stored(_plausible(star, reps, t, k), "pairs")
    links = scratch.stored(_verified(docs, tried, percent, width, doc, text), "verified")

    joined = components(links)
    open_lists = lists.join(joined.select(F.col("node").alias("doc_id"), "component"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    split = open_lists.groupBy("v").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("v")
    still = scratch.stored(open_lists.join(split, "v", "left_semi").select("doc_id", "component").distinct(), "open")
    rest = _open_pairs(docs, still, t, width, doc, text).join(tried, ["a", "b"], "left_anti")
    more = _verified(docs, scratch.stored(_plausible(rest, reps, t, k), "pairs"), percent, width, doc, text)

    twice = member.groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("b")).where("a < b").select("a", "b")
    joined = components(links.union(more).union(twice))
    found = member.select("doc_id", "rep").distinct().join(joined.withColumnRenamed("node", "rep"), "rep", "left").groupBy("doc_id").agg(F.min(F.coalesce("component", "rep")).alias("component"))
    out = rows.select("doc_id", F.col("n").alias("n_shingles")).join(found, "doc_id", "left").withColumn("component_id", F.coalesce("component", "doc_id"))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))
