"""A graph by its different target lists: sources with equal lists are one class, so a dense group costs one list.

Classes are told by 128 bits and the length of their lists, from one partial aggregation over the edges; only one row a
source is shuffled. The edges are read a second time for one source of each class. Everything that treats equal lists
alike (clusters, blocks, hubs, flow) goes by classes, and no step writes the edges of a class out.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import few, stored


@dataclass
class Lists:
    """members (cls, src), each source in one class; lists (cls, dst); loops (id) of real loops; ids (id) of all nodes."""

    members: DataFrame
    lists: DataFrame
    loops: DataFrame
    ids: DataFrame

    def edges(self) -> DataFrame:
        return self.members.join(self.lists, "cls").select("src", "dst")

    def weights(self) -> DataFrame:
        """(cls, w): sources of each class."""
        return self.members.groupBy("cls").agg(F.count("*").alias("w"))


    def plain_edges(self) -> DataFrame:
        """(e2): how many edges lie between different nodes, from the lengths of lists."""
        rows = self.lists.groupBy("cls").agg(F.count("*").alias("n")).join(self.weights(), "cls").agg(F.coalesce(F.sum(F.col("n") * F.col("w")), F.lit(0)).alias("n"))
        loops = self.members.join(self.lists.withColumnRenamed("dst", "src"), ["cls", "src"], "left_semi").agg(F.count("*").alias("k"))
        return rows.join(loops).select((F.col("n") - F.col("k")).alias("e2"))


def hashes(*parts: Column | str) -> list[Column]:
    """Two 64-bit hashes of a value, of which sets are told by their exclusive ors."""
    return [F.xxhash64(*parts), F.xxhash64(F.lit(0x9E3779B9), *parts)]


def by_lists(edges: DataFrame, loops: bool | None = True) -> Lists:
    """The classes of distinct ``edges``; with ``loops`` real loops go and every node gets one, without they only go, and
    with None edges are taken as they are."""
    real = F.col("src") == F.col("dst")
    kept = F.lit(True) if loops is None else ~real
    x, y = (F.coalesce(F.bit_xor(F.when(kept, h)), F.lit(0)) for h in hashes("dst"))
    prints = edges.groupBy("src").agg(x.alias("x"), y.alias("y"), F.count(F.when(kept, 1)).alias("n"), F.max(real).alias("loop"))
    prints = stored(prints, "prints")
    mine = prints
    if loops:
        mine = mine.select("src", *(F.col(c).bitwiseXOR(h).alias(c) for c, h in zip("xy", hashes("src"), strict=True)), (F.col("n") + 1).alias("n"))
    mine = mine.where("n > 0")
    names = mine.groupBy("x", "y", "n").agg(F.min("src").alias("cls"))
    members = stored(mine.join(names, ["x", "y", "n"]).select("cls", "src"), "members")
    first = few(members.where("cls = src").select("src"))
    lists = edges.where(kept).join(first, "src", "left_semi").select(F.col("src").alias("cls"), "dst")
    lists = stored(lists, "lists")
    sources = prints.select(F.col("src").alias("id"))
    more = stored(lists.select(F.col("dst").alias("id")).distinct().join(sources, "id", "left_anti"), "ids")
    ids = sources.union(more)
    if loops:
        alone = more.select(F.col("id").alias("cls"), F.col("id").alias("other"))
        own = members.where("cls = src").select("cls", "src").union(alone)
        members, lists = members.union(alone), stored(lists.union(own), "lists")
    return Lists(members, lists, prints.where("loop").select(F.col("src").alias("id")), ids)


def by_groups(groups: DataFrame) -> Lists:
    """The classes, with a loop for every node, of the graph of all pairs of different nodes in each group of (group, id),
    an id being in one group; a null is in none. With its loop, a node's list is its group: the aggregation of `by_lists`
    goes below the join that makes the pairs, and no pair is walked."""
    groups = stored(groups.dropna().select("group", "id"), "groups")
    prints = groups.groupBy("group").agg(F.min("id").alias("cls"), F.count("*").alias("n")).where("n > 1")
    members = stored(groups.join(prints, "group").select("cls", F.col("id").alias("src")), "members")
    return Lists(members, members.withColumnRenamed("src", "dst"), members.where("false").select(F.col("src").alias("id")), members.select(F.col("src").alias("id")))


def each_alone(edges: DataFrame) -> Lists:
    """Every source as a class of its own, edges as they are."""
    edges = edges.select(F.col("src").alias("cls"), "dst")
    own = edges.select("cls").distinct().select("cls", F.col("cls").alias("src"))
    return Lists(own, edges, own.where("false").select(F.col("src").alias("id")), own.select(F.col("src").alias("id")))


def split_by(graph: Lists, groups: DataFrame) -> tuple[Lists, DataFrame]:
    """Classes cut so that each lies in one group of ``groups`` (src, cluster), and (src, cluster) of the new classes."""
    named = graph.members.join(groups, "src").select("cls", "src", "cluster")
    names = named.groupBy("cls", "cluster").agg(F.min("src").alias("new"))
    names = stored(names, "split")
    members = stored(named.join(names, ["cls", "cluster"]).select(F.col("new").alias("cls"), "src"), "members")
    lists = graph.lists.join(names, "cls").select(F.col("new").alias("cls"), "dst")
    return Lists(members, stored(lists, "lists"), graph.loops, graph.ids), names.select(F.col("new").alias("src"), "cluster")


def without(graph: Lists, blocks: DataFrame) -> Lists:
    """``graph`` without the edges of blocks (K, C), K the classes of their sources."""
    gone = blocks.select(F.explode("K").alias("cls"), "C").select("cls", F.explode("C").alias("dst"))
    return Lists(graph.members, stored(graph.lists.join(gone, ["cls", "dst"], "left_anti").select("cls", "dst"), "left"), graph.loops, graph.ids)


def through_hubs(graph: Lists, blocks: DataFrame) -> Lists:
    """``graph`` with each block (hub, K, C) replaced by the links of its hub, which is a class of its own."""
    gone = blocks.select(F.explode("K").alias("cls"), "C").select("cls", F.explode("C").alias("dst"))
    rest = graph.lists.join(gone, ["cls", "dst"], "left_anti").select("cls", "dst")
    into = blocks.select(F.explode("K").alias("cls"), F.col("hub").alias("dst"))
    out = blocks.select(F.col("hub").alias("cls"), F.explode("C").alias("dst"))
    members = graph.members.union(blocks.select(F.col("hub").alias("cls"), F.col("hub").alias("src")))
    return Lists(stored(members, "members"), stored(rest.union(into).union(out), "lists"), graph.loops, graph.ids)


def both_ways(edges: DataFrame) -> bool:
    """Whether each of the distinct edges between different nodes has its opposite: then each pair comes twice."""
    ends = F.explode(F.array(F.struct(F.col("src").alias("id"), F.col("dst").alias("x")), F.struct(F.col("dst").alias("id"), F.col("src").alias("x"))))
    rows = edges.where("src <> dst").select(ends.alias("e")).select("e.id", "e.x")
    x, y = (F.bit_xor(h) for h in hashes("x"))
    return rows.groupBy("id").agg(x.alias("x"), y.alias("y")).where("x <> 0 OR y <> 0").isEmpty()


def quotient(edges: DataFrame) -> tuple[Lists, DataFrame, DataFrame]:
    """Of a graph with both directions of each edge: its classes of nodes with equal neighbours, themselves included (so
    a class is a clique, and two classes are linked altogether or not at all), (cls, w), and links (a, b) of classes."""
    g = by_lists(edges, True)
    named = g.members.where("cls = src").select(F.col("cls").alias("dst"))
    links = g.lists.join(named, "dst", "left_semi").where("cls <> dst").select(F.col("cls").alias("a"), F.col("dst").alias("b"))
    return g, stored(g.weights(), "weights"), stored(links, "links")


def symmetric(g: Lists) -> bool:
    """Whether each edge between different nodes has its opposite, told from the lists of a graph with a loop for every
    node: a node's sources are whole classes, so no edge is walked."""
    x, y = (F.bit_xor(h) for h in hashes("src"))
    classes = g.members.groupBy("cls").agg(x.alias("x"), y.alias("y"))
    into = g.lists.join(classes, "cls").groupBy(F.col("dst").alias("src")).agg(F.bit_xor("x").alias("x"), F.bit_xor("y").alias("y"))
    x, y = (F.bit_xor(h) for h in hashes("dst"))
    out = g.members.join(g.lists.groupBy("cls").agg(x.alias("x"), y.alias("y")), "cls").select("src", "x", "y")
    return into.union(out).groupBy("src").agg(F.bit_xor("x").alias("x"), F.bit_xor("y").alias("y")).where("x <> 0 OR y <> 0").isEmpty()
