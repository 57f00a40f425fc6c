"""Discovery of dense blocks: min-hash fingerprints, prefix-refined clusters, frequency-ordered prefix trees.

A block is a pair of node sets (S, C) with an edge from every node of S to every node of C. Adjacency lists with
equal fingerprints meet in a cluster; in it a prefix tree over the lists (frequent targets first) has a block at
each tree node: the lists through it, and the targets on the way to it. Blocks are taken by falling gain, which is
recomputed for the tree nodes above and below a taken one.

Fingerprints, clusters and lists are DataFrame operations; only the greedy choice, local to a cluster, is Python.
"""

from __future__ import annotations

import heapq
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.graphs import modular
from ..storage import stored
from .lists import Lists, both_ways, by_lists, each_alone, hashes, quotient, split_by, without

GAINS = ("product", "hub", "union")


def fingerprints(edges: DataFrame, p: int = 2, seed: int = 42, scheme: str = "minwise") -> DataFrame:
    """(src, h): of each list, the least value of each of ``p`` hash functions (``minwise``), or the ``p`` least values
    of one (``bottom``). One partial aggregation; only one row a source is shuffled."""
    if scheme == "minwise":
        return edges.groupBy("src").agg(F.array(*(F.min(F.expr(modular("dst", seed, j))) for j in range(p))).alias("h"))
    if scheme != "bottom":
        raise ValueError(scheme)
    # the p least by p rounds of a plain minimum, so that no buffer grows with the list
    hashed = edges.select("src", F.expr(modular("dst", seed, 0)).alias("x")).distinct()
    out = hashed.groupBy("src").agg(F.array(F.min("x")).alias("h"))
    for k in range(1, p):
        more = hashed.join(out, "src").where(F.col("x") > F.element_at("h", -1)).groupBy("src").agg(F.min("x").alias("x"))
        out = out.join(more, "src", "left").select("src", F.when(F.col("x").isNull(), F.col("h")).otherwise(F.array_append("h", F.col("x"))).alias("h"))
    return out


def cluster(fp: DataFrame, p: int, max_cluster: int = 100, min_size: int = 2, limit: int | None = None) -> DataFrame:
    """(src, cluster, level): sources grouped by their first fingerprints, one more for each group above ``max_cluster``.

    Groups that are still larger after the last are clusters too, whatever their size; only a caller that names a ``limit``
    gets those of more rows cut by source hash. Clusters of fewer than ``min_size`` are left out. Only groups above the limit are joined back, and they are few.
    A column ``w`` of ``fp`` says how many sources a row stands for; ``limit`` is on rows. With a column ``part`` no
    cluster has sources of two parts, and names begin with the part.
    """
    parts = ["part"] if "part" in fp.columns else []
    own = F.col("w") if "w" in fp.columns else F.lit(1).cast("long")
    rows = fp.select("src", *(F.coalesce(F.get("h", F.lit(i)), F.lit(-1)).alias(f"h{i}") for i in range(p)), F.lit(1).alias("level"), own.alias("w"), *parts)
    for i in range(1, p):
        keys = [*parts, *(f"h{j}" for j in range(i))]
        big = rows.groupBy(*keys).agg(F.sum("w").alias("n")).where(F.col("n") > max_cluster).select(*keys, F.lit(1).alias("big"))
        rows = rows.join(big, keys, "left").withColumn("level", F.col("level") + F.coalesce("big", F.lit(0))).drop("big")
    key = F.concat_ws("-", *(F.when(F.col("level") > i, F.col(f"h{i}").cast("string")) for i in range(p)))
    rows = rows.select("src", F.concat_ws(":", *parts, F.col("level").cast("string"), key).alias("cluster"), "level", "w")
    sizes = rows.groupBy("cluster").agg(F.count("*").alias("n"), F.sum("w").alias("w")).where(F.col("w") >= min_size).select("cluster", "n")
    rows = rows.join(sizes, "cluster")
    if limit is None:
        return rows.select("src", "cluster", "level")
    slices = F.ceil(F.col("n") / limit)
    cut = F.concat_ws("/", "cluster", F.expr(modular("src", 7)) % slices)
    return rows.select("src", F.when(slices > 1, cut).otherwise(F.col("cluster")).alias("cluster"), "level")


def ordered_lists(edges: DataFrame, clusters: DataFrame) -> DataFrame:
    """(cluster, src, list): targets that the cluster has twice or more, the most frequent first, then by id."""
    rows = edges.join(clusters.select("src", "cluster"), "src")
    rows = rows.withColumn("f", F.count("*").over(Window.partitionBy("cluster", "dst"))).where("f > 1")
    lists = rows.groupBy("cluster", "src").agg(F.array_sort(F.collect_list(F.struct((-F.col("f")).alias("f"), F.col("dst").alias("d")))).alias("x"))
    return lists.select("cluster", "src", F.transform("x", lambda t: t.d).alias("list"))


def trie_nodes(lists: DataFrame, es: int = 6) -> DataFrame:
    """(cluster, path, depth, members, gain) of the prefix-tree nodes with two members or more and a product of ``es`` or more."""
    each = lists.select("cluster", "src", F.explode(F.sequence(F.lit(1), F.size("list"))).alias("depth"), "list").select("cluster", "src", "depth", F.slice("list", F.lit(1), F.col("depth")).alias("path"))
    found = each.groupBy("cluster", "path", "depth").agg(F.count("*").alias("s"), F.sort_array(F.collect_list("src")).alias("members"))
    return found.where((F.col("s") > 1) & (F.col("s") * F.col("depth") >= es)).select("cluster", "path", F.col("depth").cast("long").alias("depth"), "members", (F.col("s") * F.col("depth")).alias("gain"))


def saving(s: int, c: int, both: int, gain: str) -> int:
    """Edges saved: the product itself, by a hub (less its links), or in the block store (less the nodes written)."""
    return s * c - (0 if gain == "product" else s + c if gain == "hub" else s + c - both)


def _shared(a: tuple[int, ...], b: tuple[int, ...]) -> int:
    """Length of the common prefix."""
    lo, hi = 0, min(len(a), len(b))
    while hi - lo > 8:
        mid = (lo + hi) // 2
        if a[lo:mid] == b[lo:mid]:
            lo = mid
        else:
            hi = mid
    while lo < hi and a[lo] == b[lo]:
        lo += 1
    return lo


def pick_blocks(lists: dict[int, list[int]], es: int, gain: str = "product", allow_loss: bool = False, most: int | None = None, weights: dict[int, int] | None = None) -> list[tuple[list[int], list[int]]]:
    """Blocks (S, C) of one cluster, edge-disjoint, by falling gain; equal gains by more targets, more sources, path.

    ``lists`` holds each source's targets, most frequent first. Tree nodes are the common prefixes of neighbouring
    lists in sorted order, found by one pass with a stack; deeper nodes with the same sources replace shallower ones.
    ``weights`` says how many sources with the same list one stands for (not with the gain ``union``, which needs them).
    """
    if gain == "union" and weights and max(weights.values()) > 1:
        raise ValueError("the gain union needs every source")
    rows = sorted((tuple(x), s) for s, x in lists.items() if x)
    size = [weights[s] if weights else 1 for _, s in rows]
    upto = list(accumulate(size, initial=0))
    tree: list[list[int]] = []  # first row, end, depth
    stack: list[list[int]] = []
    for k in range(1, len(rows) + 1):
        a, b = rows[k - 1][0], rows[k][0] if k < len(rows) else ()
        shared = _shared(a, b)
        if size[k - 1] > 1 and (not stack or stack[-1][2] < len(a)):
            stack.append([k - 1, 0, len(a)])
        first = k - 1
        while stack and stack[-1][2] > shared:
            node = stack.pop()
            node[1] = k
            tree.append(node)
            first = node[0]
        if shared and (not stack or stack[-1][2] < shared):
            stack.append([first, 0, shared])
    tree.sort(key=lambda n: (n[0], -n[1], n[2]))
    parent, path = [-1] * len(tree), []
    for k, (lo, hi, _) in enumerate(tree):
        while path and tree[path[-1]][1] < hi or path and tree[path[-1]][1] <= lo:
            path.pop()
        parent[k] = path[-1] if path else -1
        path.append(k)
    gone, chosen, taken = [0] * len(tree), [False] * len(tree), [0] * len(rows)

    def base(k: int) -> int:
        """The depth up to which the lists through k are used up by a block above it."""
        k = parent[k]
        while k >= 0 and not chosen[k]:
            k = parent[k]
        return tree[k][2] if k >= 0 else 0

    def sides(k: int) -> tuple[list[int], list[int]]:
        lo, hi, depth = tree[k]
        b = base(k)
        return [rows[r][1] for r in range(lo, hi) if taken[r] <= b], list(rows[lo][0][b:depth])

    def key(k: int) -> tuple:
        lo, hi, depth = tree[k]
        s, c = upto[hi] - upto[lo] - gone[k], depth - base(k)
        if gain == "union":
            own, targets = sides(k)
            return (-saving(s, c, len(set(own) & set(targets)), gain), -c, -s, lo, k)
        return (-saving(s, c, 0, gain), -c, -s, lo, k)

    heap = [key(k) for k in range(len(tree))]
    heapq.heapify(heap)
    out: list[tuple[list[int], list[int]]] = []
    while heap and (most is None or len(out) < most):
        top = heapq.heappop(heap)
        k = top[-1]
        if (now := key(k)) != top:
            heapq.heappush(heap, now)
            continue
        s, c = -top[2], -top[1]
        if chosen[k] or s < 2 or c < 1 or s * c < es:
            continue
        own, targets = sides(k)
        if not allow_loss and saving(s, c, len(set(own) & set(targets)), "union" if gain == "union" else "hub") <= 0:
            continue
        b = base(k)
        lo, hi, depth = tree[k]
        for r in range(lo, hi):
            if taken[r] <= b:
                taken[r] = depth
        chosen[k] = True
        up = parent[k]
        while up >= 0 and not chosen[up]:
            gone[up] += s
            up = parent[up]
        out.append((sorted(own), sorted(targets)))
    return out


_BLOCKS = pa.schema([("cluster", pa.string()), ("pick", pa.int64()), ("S", pa.list_(pa.int64())), ("C", pa.list_(pa.int64()))])


def mine_blocks(edges: DataFrame, clusters: DataFrame, es: int = 6, gain: str = "product", allow_loss: bool = False, most: int | None = None) -> DataFrame:
    """(cluster, pick, S, C): the blocks of every cluster, by the greedy choice; one shuffle by cluster."""

    def mine(rows: pa.Table) -> pa.Table:
        pdf = rows.to_pandas()
        name, f = pdf["cluster"].iloc[0], pdf.groupby("dst")["src"].transform("size")
        pdf = pdf[f > 1].assign(f=-f).sort_values(["src", "f", "dst"])
        found = pick_blocks({s: x.tolist() for s, x in pdf.groupby("src")["dst"]}, es, gain, allow_loss, most)
        return pa.Table.from_arrays([pa.array(x, f.type) for x, f in zip(([name] * len(found), range(len(found)), [s for s, _ in found], [c for _, c in found]), _BLOCKS, strict=True)], schema=_BLOCKS)

    rows = edges.join(clusters.select("src", "cluster"), "src").select("cluster", "src", "dst")
    return rows.groupBy("cluster").applyInArrow(mine, "cluster string, pick long, S array<long>, C array<long>")


def _first(graph: Lists, named: DataFrame, es: int) -> DataFrame:
    """(cluster, K, S, C) of each cluster's first block, of classes named (cls, cluster, w). A tree node is told by its
    depth and a hash of its path's set, as all lists of a cluster are in one order; only the best nodes' paths are written."""
    rows = graph.lists.join(named, "cls").withColumn("f", F.sum("w").over(Window.partitionBy("cluster", "dst"))).where("f > 1")
    order = Window.partitionBy("cluster", "cls").orderBy(F.desc("f"), "dst")
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    x, y = (F.bit_xor(h).over(upto) for h in hashes("dst"))
    key = ["cluster", "depth", "x", "y"]
    rows = stored(rows.select("cluster", "cls", "w", "dst", F.row_number().over(order).alias("depth"), x.alias("x"), y.alias("y")), "paths")
    nodes = rows.groupBy(*key).agg(F.sum("w").alias("s"), F.min("cls").alias("one")).withColumn("gain", F.col("s") * F.col("depth")).where(F.col("s") > 1).where(F.col("gain") >= es)
    best = nodes.withColumn("r", F.rank().over(Window.partitionBy("cluster").orderBy(F.desc("gain"), F.desc("depth")))).where("r = 1").select(*key, "one")
    steps = rows.select("cluster", F.col("cls").alias("one"), F.col("depth").alias("at"), "dst")
    paths = best.join(steps, ["cluster", "one"]).where("at <= depth").groupBy(*key).agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "dst"))), lambda t: t.dst).alias("path"))
    top = paths.withColumn("r", F.row_number().over(Window.partitionBy("cluster").orderBy("path"))).where("r = 1")
    own = rows.join(top.select(*key), key, "left_semi").select("cluster", "cls").join(graph.members, "cls")
    own = own.groupBy("cluster").agg(F.collect_set("cls").alias("K"), F.array_sort(F.collect_list("src")).alias("S"))
    return own.join(top.select("cluster", F.array_sort("path").alias("C")), "cluster")


def _named(edges: DataFrame, clusters: DataFrame) -> tuple[Lists, DataFrame]:
    graph, groups = split_by(by_lists(edges, None), clusters.select("src", "cluster"))
    return graph, stored(groups.withColumnRenamed("src", "cls").join(graph.weights(), "cls"), "named")


def first_picks(edges: DataFrame, clusters: DataFrame, es: int = 6) -> DataFrame:
    """(cluster, S, C) of each cluster's first block, by DataFrame operations alone."""
    return _first(*_named(edges, clusters), es).select("cluster", "S", "C")


def discover(edges: DataFrame, es: int = 6, p: int = 2, max_cluster: int = 100, loops: bool = True, gain: str = "product", seed: int = 42, scheme: str = "minwise", clustering: str = "minhash", inflation: float = 2.0) -> DataFrame:
    """(block, S, C): one run of discovery. With ``loops`` every node gets one first, so that S and C may share nodes;
    without, only bicliques of loop-free graphs are found."""
    graph = by_lists(edges, loops)
    return stored(discover_lists(graph, es, p, max_cluster, gain, seed, scheme, clustering, inflation)[0].select(F.struct("cluster", "pick").alias("block"), "S", "C"), "blocks")


def greedy_picks(edges: DataFrame, clusters: DataFrame, es: int = 6, picks: int = 3) -> DataFrame:
    """(cluster, pick, S, C): up to ``picks`` blocks of each cluster by DataFrame operations alone; a pick's edges go
    before the next is chosen, with lists and prefixes made anew."""
    (graph, named), out = _named(edges, clusters), None
    for k in range(picks):
        own = stored(_first(graph, named, es).select("cluster", F.lit(k).cast("long").alias("pick"), "K", "S", "C"), "picks")
        if own.isEmpty():
            break
        out, graph = own if out is None else out.union(own), without(graph, own)
    return (out if out is not None else own).select("cluster", "pick", "S", "C")


def maximal_cliques(edges: DataFrame, least: int = 2) -> DataFrame:
    """(nodes, ascending) of all maximal cliques of ``least`` nodes or more of the undirected graph: the exact oracle
    for small graphs. Nodes with equal neighbours go as one class, which lies in a clique or not. One task for each class that comes first in its clique: it holds that node's later and earlier
    neighbours and the edges among them, and branches on pivots."""
    plain = edges.where("src <> dst").select("src", "dst")
    both = plain if both_ways(plain) else plain.union(plain.select("dst", "src")).distinct()
    g, sizes, both = quotient(both)
    both = both.select(F.col("a").alias("src"), F.col("b").alias("dst"))
    two = both.alias("a").join(both.alias("b"), F.col("a.dst") == F.col("b.src")).join(both.alias("c"), (F.col("a.src") == F.col("c.src")) & (F.col("b.dst") == F.col("c.dst")), "left_semi")
    near = both.select(F.col("src").alias("v"), F.col("dst").alias("x"), F.lit(None).cast("long").alias("y")).union(two.select("a.src", "a.dst", "b.dst"))

    def cliques(rows: pa.Table) -> pa.Table:
        v = rows.column("v")[0].as_py()
        links: dict[int, set[int]] = {}
        for x, y in zip(rows.column("x").to_pylist(), rows.column("y").to_pylist(), strict=True):
            own = links.setdefault(x, set())
            if y is not None:
                own.add(y)
        found, todo = [], [([v], {x for x in links if x > v}, {x for x in links if x < v})]
        while todo:
            own, free, done = todo.pop()
            if not free and not done:
                found.append(own)
            elif free:
                pivot = max(free | done, key=lambda u: len(free & links[u]))
                for x in sorted(free - links[pivot]):
                    todo.append(([*own, x], free & links[x], done & links[x]))
                    free, done = free - {x}, done | {x}
        return pa.table({"k": pa.array(range(len(found)), pa.int64()), "v": pa.array([v] * len(found), pa.int64()), "classes": pa.array(found, pa.list_(pa.int64()))})

    found = near.groupBy("v").applyInArrow(cliques, "k long, v long, classes array<long>").select("v", "k", F.explode("classes").alias("cls"))
    alone = sizes.join(both.select(F.col("src").alias("cls")), "cls", "left_anti").select(F.col("cls").alias("v"), F.lit(0).cast("long").alias("k"), "cls")
    rows = found.union(alone).join(g.members, "cls").groupBy("v", "k").agg(F.array_sort(F.collect_list("src")).alias("nodes"))
    return rows.where(F.size("nodes") >= least).select("nodes")


def mine_lists(graph: Lists, clusters: DataFrame, es: int = 6, gain: str = "product") -> DataFrame:
    """(cluster, pick, K, C): the blocks of every cluster (src, cluster) of classes, K the classes of their sources."""

    def mine(rows: pa.Table) -> pa.Table:
        pdf = rows.to_pandas()
        name, f = pdf["cluster"].iloc[0], pdf.groupby("dst")["w"].transform("sum")
        pdf = pdf[f > 1].assign(f=-f).sort_values(["cls", "f", "dst"])
        lists = {s: x.tolist() for s, x in pdf.groupby("cls")["dst"]}
        found = pick_blocks(lists, es, gain, weights=dict(zip(pdf["cls"].tolist(), pdf["w"].tolist(), strict=True)))
        return pa.Table.from_arrays([pa.array(x, f.type) for x, f in zip(([name] * len(found), range(len(found)), [s for s, _ in found], [c for _, c in found]), _BLOCKS, strict=True)], schema=_BLOCKS).rename_columns(["cluster", "pick", "K", "C"])

    named = clusters.select(F.col("src").alias("cls"), "cluster").join(graph.weights(), "cls")
    rows = graph.lists.join(named, "cls").select("cluster", "cls", "w", "dst")
    return rows.groupBy("cluster").applyInArrow(mine, "cluster string, pick long, K array<long>, C array<long>")


def discover_lists(graph: Lists, es: int, p: int = 2, max_cluster: int = 100, gain: str = "product", seed: int = 42, scheme: str = "minwise", clustering: str = "minhash", inflation: float = 2.0, parts: DataFrame | None = None) -> tuple[DataFrame, Lists]:
    """((cluster, pick, K, S, C), the graph by the classes that K names), on lists taken as they are. With ``parts`` (src,
    part) of all classes, a block's sources are of one part, which comes as a column too."""
    if gain == "union":
        graph = each_alone(stored(graph.edges(), "alone"))
    if clustering == "flow":
        from .flow import flow_clusters

        groups = flow_clusters(graph, inflation).select(F.col("id").alias("src"), F.col("cluster").cast("string").alias("cluster"))
        graph, groups = split_by(graph, groups)
    else:
        fp = fingerprints(graph.lists.withColumnRenamed("cls", "src"), p, seed, scheme).join(graph.weights().withColumnRenamed("cls", "src"), "src")
        groups = cluster(fp if parts is None else fp.join(parts, "src"), p, max_cluster)
    found = stored(mine_lists(graph, groups, es, gain), "mined")
    own = found.select("cluster", "pick", F.explode("K").alias("cls")).join(graph.members, "cls").groupBy("cluster", "pick").agg(F.array_sort(F.collect_list("src")).alias("S"))
    part = [] if parts is None else [F.substring_index("cluster", ":", 1).cast("int").alias("part")]
    return found.join(own, ["cluster", "pick"]).select("cluster", "pick", "K", "S", "C", *part), graph


def classify(blocks: DataFrame) -> DataFrame:
    """Adds ``kind``: clique (S = C), biclique (no common node) or other."""
    both = F.size(F.array_intersect("S", "C"))
    return blocks.withColumn("kind", F.when((both == F.size("S")) & (both == F.size("C")), "clique").when(both == 0, "biclique").otherwise("other"))


def block_edges(blocks: DataFrame) -> DataFrame:
    """(block, src, dst): the edges that the blocks stand for."""
    return blocks.select("block", F.explode("S").alias("src"), "C").select("block", "src", F.explode("C").alias("dst"))


def spread_edges(blocks: DataFrame) -> DataFrame:
    """The same of few blocks that may be very large: dealt out by block, and joined instead of exploded."""
    parts = max(4 * blocks.sparkSession.sparkContext.defaultParallelism, int(blocks.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    s, c = (blocks.select("block", F.explode(side).alias(end)).repartition(parts, "block") for side, end in (("S", "src"), ("C", "dst")))
    return s.join(c.hint("merge"), "block").select("block", "src", "dst")


def trawl_round(edges: DataFrame, i: int, j: int) -> DataFrame:
    """Core pruning: keeps edges whose source has ``j`` targets or more and whose target has ``i`` sources or more."""
    wide = edges.groupBy("src").agg(F.count("*").alias("n")).where(F.col("n") >= j).select("src")
    known = edges.groupBy("dst").agg(F.count("*").alias("n")).where(F.col("n") >= i).select("dst")
    return edges.join(wide, "src", "left_semi").join(known, "dst", "left_semi").select("src", "dst")


def trawl_cores(edges: DataFrame, i: int = 3, j: int = 3) -> DataFrame:
    """Rounds of pruning until nothing changes: what can still hold an (i, j) core."""
    now, n = edges.select("src", "dst"), -1
    while True:
        now = stored(trawl_round(now, i, j), "cores")
        if (m := now.count()) == n:
            return now
        n = m
