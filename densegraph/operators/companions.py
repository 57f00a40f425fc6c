"""Graph companions: ranking, triangles, reciprocity, common neighbours, and user functions over blocks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..storage import stored
from .hubs import HubGraph
from .lists import quotient
from .prepare import nodes


def pagerank(edges: DataFrame, steps: int, damping: float = 0.85) -> DataFrame:
    """(id, r) after some steps from equal ranks; what a node without targets holds is not passed on."""
    ids = stored(nodes(edges), "ids")
    n = ids.count()
    shares = stored(edges.join(edges.groupBy("src").agg(F.count("*").alias("k")), "src"), "shares")
    rank = ids.withColumn("r", F.lit(1.0 / max(1, n)))
    for _ in range(steps):
        got = shares.join(rank.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("r") / F.col("k")).alias("s"))
        rank = stored(ids.join(got, "id", "left").select("id", (F.lit((1 - damping) / n) + damping * F.coalesce("s", F.lit(0.0))).alias("r")), "rank")
    return rank


def pagerank_on_hubs(g: HubGraph, ids: DataFrame, steps: int, damping: float = 0.85) -> DataFrame:
    """The same ranks on the reduced graph: sums flow through hubs, in the order of their rounds, so a block of s times c
    edges costs s + c additions. Loops that only expansion would bring (S and C sharing a node) are taken off again."""
    ids = stored(ids.select("id"), "ids")
    n, rounds = ids.count(), g.hubs.agg(F.coalesce(F.max("round"), F.lit(0)).alias("r")).first()["r"]
    hubs = stored(g.hubs, "hubs")
    edges = stored(g.edges, "edges")

    def through(weights: DataFrame) -> DataFrame:
        """(id, s): for each node the sum of the weights (id, w) of its sources, over all paths."""
        # a node pushes its weight along its links; hubs push on what they have got, as often as hubs can follow hubs
        front, total = weights.select("id", "w"), None
        for _ in range(2 ** max(1, rounds) + 1):
            got = stored(edges.join(front.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum("w").alias("w")), "flow")
            ends = got.join(hubs.select("id"), "id", "left_anti")
            total = ends if total is None else total.union(ends)
            front = got.join(hubs.select("id"), "id", "left_semi")
            if front.isEmpty():
                break
        return total.groupBy("id").agg(F.sum("w").alias("s"))

    from .hubs import _follow

    paths = stored(_follow(edges, ids, g.last).where("start = at").groupBy(F.col("start").alias("id")).agg(F.count("*").alias("spare")), "spare")
    loops = g.loops.withColumn("loop", F.lit(1))
    own = stored(ids.join(paths, "id", "left").join(loops, "id", "left").select("id", (F.coalesce("loop", F.lit(0)) - F.coalesce("spare", F.lit(0))).alias("own")), "own")
    degree = _follow(edges, ids, g.last).groupBy(F.col("start").alias("id")).agg(F.count("*").alias("k"))
    degree = stored(own.join(degree, "id", "left").select("id", (F.coalesce("k", F.lit(0)) + F.col("own")).alias("k"), "own"), "degree")
    rank = ids.withColumn("r", F.lit(1.0 / max(1, n)))
    for _ in range(steps):
        weights = stored(rank.join(degree.where("k > 0"), "id").select("id", (F.col("r") / F.col("k")).alias("w"), "own"), "weights")
        got = through(weights).join(weights.select("id", (F.col("w") * F.col("own")).alias("more")), "id", "full").select("id", (F.coalesce("s", F.lit(0.0)) + F.coalesce("more", F.lit(0.0))).alias("s"))
        rank = stored(ids.join(got, "id", "left").select("id", (F.lit((1 - damping) / n) + damping * F.coalesce("s", F.lit(0.0))).alias("r")), "rank")
    return rank


def hits_step(edges: DataFrame, scores: DataFrame) -> DataFrame:
    """(id, authority, hub) after one step from hub scores (id, hub), not scaled."""
    authority = edges.join(scores.select(F.col("id").alias("src"), "hub"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum("hub").alias("authority"))
    hub = edges.join(authority.withColumnRenamed("id", "dst"), "dst").groupBy(F.col("src").alias("id")).agg(F.sum("authority").alias("hub"))
    return authority.join(hub, "id", "left").select("id", "authority", F.coalesce("hub", F.lit(0)).alias("hub"))


def _inner(w: DataFrame, links: DataFrame) -> DataFrame:
    """(a, b, c, na, nb, nc): triples a < b < c of linked classes, with the nodes of each."""
    up = links.where("a < b")
    size = lambda x: w.select(F.col("cls").alias(x), F.col("w").alias(f"n{x}"))
    closed = up.join(up.select(F.col("a").alias("b"), F.col("b").alias("c")), "b").join(up.select("a", F.col("b").alias("c")), ["a", "c"], "left_semi")
    return closed.join(size("a"), "a").join(size("b"), "b").join(size("c"), "c")


def triangles(edges: DataFrame) -> DataFrame:
    """(triangles) of an undirected graph, counted on classes of nodes with equal neighbours: three nodes of one class,
    two and one of linked classes, and one each of three. Edges are distinct; those of falling ids don't count."""
    e = edges.where("src < dst")
    ways = F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    _, w, links = quotient(e.select(ways.alias("e")).select("e.src", "e.dst"))
    two = links.join(w.select(F.col("cls").alias("a"), F.col("w").alias("na")), "a").join(w.select(F.col("cls").alias("b"), F.col("w").alias("nb")), "b")
    parts = w.selectExpr("w * (w - 1) * (w - 2) div 6 AS t").union(two.selectExpr("na * (na - 1) div 2 * nb AS t")).union(_inner(w, links).selectExpr("na * nb * nc AS t"))
    return parts.agg(F.coalesce(F.sum("t"), F.lit(0)).cast("long").alias("triangles"))


def reciprocity(edges: DataFrame) -> DataFrame:
    """(edges, both): edges between different nodes, and those that exist both ways."""
    e = edges.where("src <> dst").select("src", "dst")
    back = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(1).alias("back"))
    return e.join(back, ["src", "dst"], "left").agg(F.count("*").alias("edges"), F.count("back").alias("both"))


def common_targets(edges: DataFrame, least: int) -> DataFrame:
    """(a, b, shared) of sources a < b with ``least`` common targets or more; targets of one source only don't join."""
    shared = edges.groupBy("dst").agg(F.count("*").alias("n")).where("n > 1").select("dst")
    rows = edges.join(shared, "dst", "left_semi")
    x, y = (rows.select("dst", F.col("src").alias(i)) for i in "ab")
    return x.join(y, "dst").where("a < b").groupBy("a", "b").agg(F.count("*").alias("shared")).where(F.col("shared") >= least)


@F.pandas_udf(T.LongType())
def gamma_bits(x: pd.Series) -> pd.Series:
    """Length of the gamma code of positive integers."""
    return x.map(lambda v: 2 * int(v).bit_length() - 1)


#: Most sources and targets of a piece of a block, of which one batch comes out, and how many pieces on a side go to a task together.
CALL, TOGETHER = (256, 256), (2, 32)


@F.arrow_udtf(returnType="src long, dst long")
class expand_block:
    """All edges of the blocks of a table (S, C), a batch for each."""

    def eval(self, blocks: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for s, c in zip(blocks.column("S"), blocks.column("C"), strict=True):
            s, c = s.values.to_numpy(zero_copy_only=False), c.values.to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(s, len(c))), pa.array(np.tile(c, len(s)))], names=["src", "dst"])


def expand_blocks(blocks: DataFrame) -> DataFrame:
    """(src, dst) of blocks (S, C), dealt out in pieces, and cut on both sides so that a batch has few rows."""

    def cut(rows: DataFrame, s: int, c: int) -> DataFrame:
        part = lambda x, k: F.explode(F.transform(F.sequence(F.lit(1), F.size(x), F.lit(k)), lambda i: F.slice(x, i, F.lit(k))))
        return rows.select(part("S", s).alias("S"), "C").select("S", part("C", c).alias("C"))

    spark = blocks.sparkSession  # few bytes stand for many rows: the number of tasks is given
    parts = max(16 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    pieces = cut(blocks.where("size(S) > 0 AND size(C) > 0"), *(k * n for k, n in zip(CALL, TOGETHER, strict=True)))
    return expand_block(cut(pieces.repartition(parts), *CALL).asTable()).select("src", "dst")


@F.pandas_udf(T.LongType())
def gamma_total(x: pd.Series) -> int:
    """Length of the gamma codes of a group of positive integers, as an aggregate."""
    return int(sum(2 * int(v).bit_length() - 1 for v in x))


@F.arrow_udf(T.LongType())
def byte_code_bytes(x: pa.Array) -> pa.Array:
    """Bytes of the byte code of non-negative integers, on Arrow arrays."""
    n = pa.array([1] * len(x), pa.int64())
    for k in range(1, 9):
        n = pc.add(n, pc.cast(pc.greater_equal(x, pa.scalar(1 << (7 * k), pa.int64())), pa.int64()))
    return n


def against_reference(edges: DataFrame, back: int = 1) -> DataFrame:
    """(src, copied, added): how each list comes out of the list of source - ``back``, by a cogrouped map."""

    def compare(own: pa.Table, before: pa.Table) -> pa.Table:
        mine, other = set(own.column("dst").to_pylist()), set(before.column("other").to_pylist())
        names = ["src", "copied", "added"]
        if not mine:
            return pa.Table.from_arrays([pa.array([], pa.int64())] * 3, names=names)
        return pa.Table.from_arrays([pa.array([v], pa.int64()) for v in (own.column("src")[0].as_py(), len(mine & other), len(mine - other))], names=names)

    shifted = edges.select((F.col("src") + back).alias("at"), F.col("dst").alias("other"))
    return edges.groupBy("src").cogroup(shifted.groupBy("at")).applyInArrow(compare, "src long, copied long, added long")


def two_hops(edges: DataFrame) -> DataFrame:
    """(src, dst) of different nodes two steps apart."""
    a, b = edges.select("src", F.col("dst").alias("v")), edges.select(F.col("src").alias("v"), "dst")
    return a.join(b, "v").where("src <> dst").select("src", "dst").distinct()


def clustering(edges: DataFrame) -> DataFrame:
    """(id, coefficient): of an undirected graph's nodes of degree 2 and more, the share of pairs of neighbours that are
    linked. Edges are distinct and in both directions; nodes with equal neighbours are counted as one class."""
    g, w, links = quotient(edges.where("src <> dst"))
    near = links.join(w.select(F.col("cls").alias("b"), F.col("w").alias("nb")), "b").groupBy(F.col("a").alias("cls")).agg(F.sum("nb").alias("m"), F.sum(F.expr("nb * (nb - 1) div 2")).alias("own"))
    three = stored(_inner(w, links), "inner")
    across = three.selectExpr("a AS cls", "nb * nc AS t").union(three.selectExpr("b", "na * nc")).union(three.selectExpr("c", "na * nb")).groupBy("cls").agg(F.sum("t").alias("across"))
    rows = w.join(near, "cls", "left").join(across, "cls", "left").na.fill(0, ["m", "own", "across"])
    rows = rows.selectExpr("cls", "w - 1 + m AS k", "(w - 1) * (w - 2) div 2 + (w - 1) * m + own + across AS t").where("k > 1")
    return g.members.join(rows, "cls").select(F.col("src").alias("id"), F.round(2 * F.col("t") / (F.col("k") * (F.col("k") - 1)), 6).alias("coefficient"))
