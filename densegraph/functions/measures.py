"""Accuracy and size measures, all as relations of few rows.

Sizes of structures that libraries of compact data hold in memory are models, named so; they follow the published
layouts: a wavelet tree without pointers, permutation-indexed sequences, sampled and compressed bitmaps, k²-trees.
"""

from __future__ import annotations

from math import comb

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def bit_length(x: Column) -> Column:
    """Binary digits of a positive integer, exactly."""
    return F.length(F.bin(x)).cast("long")


# clique recovery


def match_cliques(truth: DataFrame, found: DataFrame) -> DataFrame:
    """(clique, found, inter, r, f): true cliques (clique, node) of which one found clique holds more than half."""
    r = truth.groupBy("clique").agg(F.count("*").alias("r"))
    f = found.groupBy(F.col("clique").alias("found")).agg(F.count("*").alias("f"))
    inter = truth.join(found.select(F.col("clique").alias("found"), "node"), "node").groupBy("clique", "found").agg(F.count("*").alias("inter"))
    best = Window.partitionBy("clique").orderBy(F.desc("inter"), "f", "found")
    rows = inter.join(r, "clique").join(f, "found").where("2 * inter > r").withColumn("k", F.row_number().over(best)).where("k = 1")
    return rows.select("clique", "found", "inter", "r", "f")


def recovery(truth: DataFrame, matches: DataFrame) -> DataFrame:
    """(true_cliques, found_cliques, are, precision, recall, share): the size error over the found ones, the node-set
    precision and recall over them, and the share of true cliques found."""
    n = truth.agg(F.count_distinct("clique").alias("true_cliques"))
    m = matches.agg(
        F.count("*").alias("found_cliques"),
        F.round(F.avg(F.abs(F.col("r") - F.col("f")) / F.col("r")), 6).alias("are"),
        F.round(F.sum("inter") / F.sum("f"), 6).alias("precision"),
        F.round(F.sum("inter") / F.sum("r"), 6).alias("recall"),
    )
    return n.join(m).withColumn("share", F.round(F.col("found_cliques") / F.nullif("true_cliques", F.lit(0)), 6))


# blocks


def coverage(blocks: DataFrame, edges: DataFrame) -> DataFrame:
    """(edges, in_blocks, coverage): edges between different nodes that blocks stand for; needs edge-disjoint blocks."""
    own = blocks.agg(F.coalesce(F.sum((F.size("S") * F.size("C") - F.size(F.array_intersect("S", "C"))).cast("long")), F.lit(0)).alias("in_blocks"))
    n = edges.where("src <> dst").agg(F.count("*").alias("edges"))
    return n.join(own).select("edges", "in_blocks", F.round(F.col("in_blocks") / F.nullif("edges", F.lit(0)), 6).alias("coverage"))


def store_stats(blocks: DataFrame) -> DataFrame:
    """(blocks, re, length, ratio): edges in blocks with loops, nodes written, edges for each node written."""
    out = blocks.agg(F.count("*").alias("blocks"), F.coalesce(F.sum((F.size("S") * F.size("C")).cast("long")), F.lit(0)).alias("re"), F.coalesce(F.sum(F.size(F.array_union("S", "C")).cast("long")), F.lit(0)).alias("length"))
    return out.withColumn("ratio", F.round(F.col("re") / F.nullif("length", F.lit(0)), 6))


def pattern_stats(classified: DataFrame) -> DataFrame:
    """(cliques, clique_edges, bicliques, edges, nodes, ratio) of the pure patterns."""
    e, v = (F.size("S") * F.size("C")).cast("long"), F.size(F.array_union("S", "C")).cast("long")
    clique, pure = F.col("kind") == "clique", F.col("kind") != "other"
    out = classified.agg(F.count_if(clique).alias("cliques"), F.coalesce(F.sum(F.when(clique, e)), F.lit(0)).alias("clique_edges"), F.count_if(F.col("kind") == "biclique").alias("bicliques"), F.coalesce(F.sum(F.when(pure, e)), F.lit(0)).alias("edges"), F.coalesce(F.sum(F.when(pure, v)), F.lit(0)).alias("nodes"))
    return out.withColumn("ratio", F.round(F.col("edges") / F.nullif("nodes", F.lit(0)), 6))


def pattern_mix(classified: DataFrame) -> DataFrame:
    """(kind, n, fraction, size): share and mean number of nodes of cliques, bicliques and others."""
    rows = classified.groupBy("kind").agg(F.count("*").alias("n"), F.round(F.avg(F.size(F.array_union("S", "C"))), 6).alias("size"))
    total = classified.agg(F.count("*").alias("total"))
    return rows.join(F.broadcast(total)).select("kind", "n", F.round(F.col("n") / F.col("total"), 6).alias("fraction"), "size")


# sizes in bits


def entropy_bits(df: DataFrame, column: str) -> DataFrame:
    """(n, bits): zero-order entropy of a column, times its length."""
    counts = df.groupBy(column).agg(F.count("*").alias("c"))
    total = df.agg(F.count("*").alias("n"))
    rows = counts.join(F.broadcast(total)).groupBy("n").agg(F.sum(F.col("c") * F.log2(F.col("n") / F.col("c"))).alias("bits"))
    return rows.select("n", F.round("bits", 4).alias("bits"))


def sequence_bits(seq: DataFrame, kind: str = "wavelet") -> DataFrame:
    """(bits) of the node sequence: ``wavelet``: a bitmap for each level, with an eighth for ranks; ``permutation``: one
    number a position and an inverse index of half that."""
    n, sigma = F.count("*"), F.count_distinct("node")
    width = F.greatest(F.lit(1), bit_length(F.greatest(sigma - 1, F.lit(1)).cast("long")))
    return seq.agg(F.round(n * width * (1.125 if kind == "wavelet" else 1.5), 4).alias("bits"))


def bitmap_bits(bits: DataFrame, kind: str = "compressed", sample: int = 32) -> DataFrame:
    """(bits) of a bitmap (pos, bit): ``plain`` with a counter for each ``sample`` words of 32, or ``compressed`` in
    words of 15: a 4-bit class and an offset among the words of that class, with two counters a sample."""
    if kind == "plain":
        return bits.agg((F.count("*") + F.ceil(F.count("*") / (32.0 * sample)) * 32).cast("long").alias("bits"))
    words = bits.groupBy(F.floor(F.col("pos") / 15).alias("w")).agg(F.sum("bit").cast("int").alias("ones"))
    offsets = F.array(*(F.lit((comb(15, k) - 1).bit_length()) for k in range(16)))
    return words.agg((F.sum(4 + F.element_at(offsets, F.col("ones") + 1)) + F.ceil(F.count("*") / float(sample)) * 64).cast("long").alias("bits"))


def loop_bits(loops: DataFrame, n: int) -> DataFrame:
    """(bits) that name the set of marked nodes among n: the binary logarithm of the number of such sets, by entropy."""
    k = F.count("*").cast("double")
    h = lambda x: F.when(x > 0, x * F.log2(F.lit(float(n)) / x)).otherwise(0.0)
    return loops.agg(F.round(h(k) + h(F.lit(float(n)) - k), 4).alias("bits"))


def k2_bits(edges: DataFrame, n: int | None = None, k: int = 2) -> DataFrame:
    """(bits) of a k²-tree: k² bits for each non-empty block of the level above, from the whole matrix to cells.

    One pass over the edges: a block's bits are counted at each level by its distinct ids.
    """
    n = n or edges.agg(F.coalesce(F.greatest(F.max("src"), F.max("dst")) + 1, F.lit(1)).alias("n")).first()["n"]
    sizes, b = [], k
    while b < n:
        sizes.append(b)
        b *= k
    out = edges.agg(F.lit(k * k).cast("long").alias("bits"), F.count("*").alias("m")).select(F.when(F.col("m") > 0, F.col("bits")).otherwise(0).alias("bits"))
    for b in sizes:
        out = out.union(edges.select(F.floor(F.col("src") / b).alias("r"), F.floor(F.col("dst") / b).alias("c")).distinct().agg((F.count("*") * k * k).alias("bits")))
    return out.agg(F.sum("bits").cast("long").alias("bits"))


def k2_site_bits(inner: DataFrame, width: int) -> DataFrame:
    """(bits) of k²-trees (k = 2) of sites of ``width`` ids, a power of two, for edges inside sites: four for the root of
    each site with an edge, and four for each block with an edge of the levels below, down to two ids."""
    out, b = None, width
    while b >= 2:
        one = inner.select(F.floor(F.col("src") / b).alias("r"), F.floor(F.col("dst") / b).alias("c")).distinct().agg((F.count("*") * 4).alias("bits"))
        out, b = one if out is None else out.union(one), b // 2
    return out.agg(F.sum("bits").cast("long").alias("bits"))


def gaps(edges: DataFrame) -> DataFrame:
    """(src, dst, gap): steps in ascending lists; the first target counts from 0, plus one."""
    before = F.lag("dst").over(Window.partitionBy("src").orderBy("dst"))
    return edges.select("src", "dst", F.coalesce(F.col("dst") - before, F.col("dst") + 1).alias("gap"))


def gap_bits(edges: DataFrame, code: str = "gamma") -> DataFrame:
    """(bits) of all gaps in ``gamma``, ``delta`` or ``byte`` code."""
    b = bit_length(F.col("gap"))
    size = {"gamma": 2 * b - 1, "delta": b - 1 + 2 * bit_length(b) - 1, "byte": 8 * F.ceil(b / 7.0)}[code]
    return gaps(edges).agg(F.sum(size).cast("long").alias("bits"))


def bits_per_edge(bits: float, edges: int) -> float:
    return round(bits / edges, 6) if edges else 0.0


# disk


def block_touches(edges: DataFrame, clusters: DataFrame, block: int = 4096, batch: int = 1000) -> DataFrame:
    """(touches): disk blocks read when lists of 8 bytes a target lie by source and clusters come in batches."""
    part = F.floor(F.col("src") / 4096)
    size = edges.groupBy("src").agg((8 * F.count("*")).alias("size"))
    own = size.withColumn("part", part)
    whole = own.groupBy("part").agg(F.sum("size").alias("whole"))
    from ..storage import numbered, stored

    # sums of sums: 2**24 lists make one row of the only window without partitions
    whole = stored(whole.withColumn("group", F.floor(F.col("part") / 4096)), "touches")
    group = whole.groupBy("group").agg(F.sum("whole").alias("all"))
    group = group.select("group", (F.sum("all").over(Window.orderBy("group")) - F.col("all")).alias("below"))
    before = whole.join(group, "group").select("part", (F.col("below") + F.sum("whole").over(Window.partitionBy("group").orderBy("part")) - F.col("whole")).alias("base"))
    at = own.join(before, "part").select("src", "size", (F.col("base") + F.sum("size").over(Window.partitionBy("part").orderBy("src")) - F.col("size")).alias("at"))
    order = numbered(clusters.select("cluster").distinct(), ["cluster"], "k")
    rows = clusters.join(order, "cluster").join(at, "src").select(F.floor(F.col("k") / batch).alias("batch"), F.explode(F.sequence(F.floor(F.col("at") / block), F.floor((F.col("at") + F.col("size") - 1) / block))).alias("b"))
    return rows.distinct().agg(F.count("*").alias("touches"))
