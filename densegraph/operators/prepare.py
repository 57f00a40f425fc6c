"""Graph preparation: simple directed graphs, self-loops, node orders and degrees."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import few, numbered, stored
from .lists import Lists, by_lists, symmetric


def to_graph(df: DataFrame, src: str, dst: str) -> DataFrame:
    """Distinct edges (src, dst) of two columns; rows with a null end are left out."""
    return df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst")).dropna().distinct()


def symmetrize(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").union(edges.select("dst", "src")).distinct()


def transpose(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def nodes(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()


def split_loops(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The edges between different nodes, and the marks (id) of nodes with a loop."""
    return edges.where("src <> dst"), edges.where("src = dst").select(F.col("src").alias("id"))


def add_loops(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """A loop for every node; ``edges`` must have none."""
    return edges.union(ids.select(F.col("id").alias("src"), F.col("id").alias("dst")))


def natural_ids(labels: DataFrame, key: Column | None = None) -> DataFrame:
    """(label, id): ids from 0 in the order of ``key``, then label."""
    keyed = labels.select("label").distinct().withColumn("__key", F.col("label") if key is None else key)
    return numbered(keyed, ["__key", "label"], "id").select("label", "id")


def relabel_strings(links: DataFrame, ids: DataFrame, src: str, dst: str) -> DataFrame:
    a, b = (ids.select(F.col("label").alias(c), F.col("id").alias(n)) for c, n in ((src, "src"), (dst, "dst")))
    return links.select(src, dst).join(a, src).join(b, dst).select("src", "dst").distinct()


def relabel(edges: DataFrame, order: DataFrame) -> DataFrame:
    """The edges under the permutation ``order`` (old, new)."""
    a, b = (order.select(F.col("old").alias(c), F.col("new").alias(f"n{c}")) for c in ("src", "dst"))
    return edges.join(a, "src").join(b, "dst").select(F.col("nsrc").alias("src"), F.col("ndst").alias("dst"))


def bfs_levels(edges: DataFrame, roots: DataFrame, most: int | None = None) -> DataFrame:
    """(id, level): steps from the nearest of ``roots`` (id) along edges in their direction."""
    seen, level = stored(roots.select("id", F.lit(0).alias("level")), "bfs"), 0
    edges = edges.select("src", "dst")
    while most is None or level < most:
        front = seen.where(F.col("level") == level).select(F.col("id").alias("src"))
        new = stored(edges.join(front, "src").select(F.col("dst").alias("id")).distinct().join(seen, "id", "left_anti").withColumn("level", F.lit(level + 1)), "bfs")
        if new.isEmpty():
            break
        seen, level = stored(seen.union(new), "bfs"), level + 1
    return seen


def bfs_order(edges: DataFrame) -> DataFrame:
    """(old, new): breadth-first order over both directions, from the least node of each component.

    A level is ranked by the rank of a node's first parent, then by id. Labels of components come from minimum
    labels, so that all components are traversed at once, in as many rounds as the deepest has levels.
    """
    both = stored(symmetrize(edges.where("src <> dst")), "bfs")
    ids = nodes(edges)
    root = components(both).join(ids, "id", "right").select("id", F.coalesce("component", "id").alias("root"))
    root = stored(root, "bfs")
    done = stored(root.where("id = root").select("id", "root", F.lit(0).alias("level"), F.lit(0).cast("long").alias("parent")), "bfs")
    front = done.select("id", "root", F.lit(0).cast("long").alias("rank"))
    level = 0
    while True:
        level += 1
        reached = both.join(front, both.src == front.id).groupBy(F.col("dst").alias("new")).agg(F.min("rank").alias("parent"), F.min("root").alias("root"))
        reached = stored(reached.withColumnRenamed("new", "id").join(done.select("id"), "id", "left_anti"), "bfs")
        if reached.isEmpty():
            break
        done = stored(done.union(reached.select("id", "root", F.lit(level).alias("level"), "parent")), "bfs")
        front = numbered(reached, ["root", "parent", "id"], "rank").select("id", "root", "rank")
    return numbered(done, ["root", "level", "parent", "id"], "new").select(F.col("id").alias("old"), "new")


def components(both: DataFrame) -> DataFrame:
    """(id, component) by minimum labels and pointer jumping over symmetric edges."""
    labels, last = both.groupBy(F.col("src").alias("id")).agg(F.least(F.min("dst"), F.first("src")).alias("component")), None
    while True:
        labels = stored(labels, "labels")
        now = labels.agg(F.sum(F.col("component").cast("decimal(38,0)")).alias("s")).first()["s"]
        if now == last:
            return labels
        last = now
        near = both.join(labels, both.src == labels.id).groupBy(F.col("dst").alias("id")).agg(F.min("component").alias("near"))
        up = labels.select(F.col("id").alias("component"), F.col("component").alias("root"))
        labels = labels.join(near, "id").select("id", F.least("component", "near").alias("component")).join(up, "component", "left").select("id", F.least("component", F.coalesce("root", "component")).alias("component"))


def symmetric_lists(edges: DataFrame) -> Lists:
    """The classes of the undirected graph of ``edges``, loops apart; only a graph that lacks opposites is symmetrized."""
    g = by_lists(edges, True)
    return g if symmetric(g) else by_lists(symmetrize(edges), True)


def label_step(graph: DataFrame | Lists, labels: DataFrame) -> DataFrame:
    """One round of label propagation: the commonest label among a node's neighbours and itself, the least of equals.

    Nodes with equal neighbours, themselves included, get the same votes, which are counted once. A real loop is one more
    vote of a node for its own label."""
    g = graph if isinstance(graph, Lists) else by_lists(graph.select("src", "dst"), True)
    rank = F.struct((-F.col("n")).alias("n"), F.col("label").alias("l"))
    votes = stored(g.lists.join(labels.select(F.col("id").alias("dst"), "label"), "dst").groupBy("cls", "label").agg(F.count("*").alias("n")), "votes")
    best = g.members.join(votes.groupBy("cls").agg(F.min(rank).alias("best")), "cls").select(F.col("src").alias("id"), "cls", "best")
    looped = labels.join(g.loops, "id", "left_semi").join(g.members.withColumnRenamed("src", "id"), "id").join(votes, ["cls", "label"])
    looped = looped.withColumn("n", F.col("n") + 1).select("id", rank.alias("own"))
    known = best.join(looped, "id", "left").select("id", F.least("best", F.coalesce("own", "best"))["l"].alias("label"))
    return known.union(labels.select("id", "label").join(known.select("id"), "id", "left_anti"))


def label_order(edges: DataFrame, rounds: int = 3) -> DataFrame:
    """(old, new): nodes by their labels after some rounds of label propagation, then by id."""
    both = symmetric_lists(edges.where("src <> dst"))
    labels = nodes(edges).select("id", F.col("id").alias("label"))
    for _ in range(rounds):
        labels = stored(label_step(both, labels), "labels")
    return numbered(labels, ["label", "id"], "new").select(F.col("id").alias("old"), "new")


def order_by(edges: DataFrame, kind: str, seed: int = 42) -> DataFrame:
    """(old, new): ``natural``, ``reverse``, ``random`` (by hash) or ``degree`` (most targets first)."""
    ids = nodes(edges)
    if kind == "degree":
        ids = ids.join(edges.groupBy(F.col("src").alias("id")).agg((-F.count("*")).alias("k")), "id", "left").withColumn("k", F.coalesce("k", F.lit(0)))
    else:
        ids = ids.withColumn("k", {"natural": F.col("id"), "reverse": -F.col("id"), "random": F.xxhash64(F.lit(seed), "id")}[kind])
    return numbered(ids, ["k", "id"], "new").select(F.col("id").alias("old"), "new")


def drop_intra_site(edges: DataFrame, site: DataFrame) -> DataFrame:
    """Edges between nodes of different sites (id, site): what some rivals mine."""
    a, b = (site.select(F.col("id").alias(c), F.col("site").alias(f"s{c}")) for c in ("src", "dst"))
    return edges.join(a, "src").join(b, "dst").where("ssrc <> sdst").select("src", "dst")


def drop_isolated(ids: DataFrame, edges: DataFrame) -> DataFrame:
    return ids.join(nodes(edges), "id", "left_semi")


def degrees(edges: DataFrame, direction: str = "out") -> DataFrame:
    end = "src" if direction == "out" else "dst"
    return edges.groupBy(F.col(end).alias("id")).agg(F.count("*").alias("degree"))


def degree_histogram(edges: DataFrame, direction: str = "out") -> DataFrame:
    return degrees(edges, direction).groupBy("degree").agg(F.count("*").alias("nodes"))


def degree_stats(edges: DataFrame) -> DataFrame:
    """nodes, edges, mean degree and the greatest out-degree."""
    n = nodes(edges).agg(F.count("*").alias("nodes"))
    d = degrees(edges).agg(F.coalesce(F.sum("degree"), F.lit(0)).alias("edges"), F.max("degree").alias("max_out"))
    return n.join(d).select("nodes", "edges", F.round(F.col("edges") / F.nullif("nodes", F.lit(0)), 6).alias("mean_degree"), "max_out")


def merge_graphs(a: DataFrame, b: DataFrame) -> DataFrame:
    """The edges of two graphs, each of distinct edges. ``b`` is the smaller one: only edges of ``a`` between its nodes
    can be equal to its own, so the rest of ``a`` isn't shuffled."""
    b = stored(b.select("src", "dst"), "merged")
    near = a.select("src", "dst")
    for end in ("src", "dst"):
        near = near.join(few(b.select(end).distinct()), end, "left_semi").select("src", "dst")
    return a.select("src", "dst").union(b.join(near, ["src", "dst"], "left_anti").select("src", "dst"))
