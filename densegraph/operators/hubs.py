"""Hub reduction: each block S x C becomes S → hub → C, round after round, on the graph that the round before left.

Original nodes get a loop each before the first round, hubs never; a loop that a block has used isn't offered again,
and those left at the end go. Real loops are kept apart. Each edge that a round removes is replaced by one path, so
an original edge has one path in the reduced graph, and no step of a query needs a distinct.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import counted, numbered, stored
from .discover import discover_lists
from .lists import Lists, by_lists, split_by, through_hubs
from .prepare import add_loops, nodes, split_loops, transpose


@dataclass
class HubGraph:
    """edges (src, dst) over nodes and hubs; hubs (id, round), all ids above ``last``; loops (id) of real loops."""

    edges: DataFrame
    hubs: DataFrame
    loops: DataFrame
    last: int


def reduce_graph(edges: DataFrame | Lists, es: int = 6, rounds: int = 5, p: int = 2, max_cluster: int = 100, gain: str = "product", loops: bool = True, seed: int = 42) -> HubGraph:
    """Up to ``rounds`` rounds, each with hashes of its own; ends with the first that finds no block.

    The least and the count of blocks are all that comes to the driver in a round. ``edges`` may be given by their lists,
    which then have the loops asked for.
    """
    now = edges if isinstance(edges, Lists) else by_lists(edges.select("src", "dst"), loops)
    last = now.ids.agg(F.coalesce(F.max("id"), F.lit(-1)).alias("m")).first()["m"]
    hubs, top = None, last
    for k in range(rounds):
        blocks, now = discover_lists(now, es, p, max_cluster, gain, seed + k)
        found, n = counted(blocks.select("K", "C"), "hub", top + 1)
        if not n:
            break
        own = found.select(F.col("hub").alias("id"), F.lit(k + 1).alias("round"))
        hubs = own if hubs is None else hubs.union(own)
        now, top = through_hubs(now, found), top + n
    if hubs is None:
        hubs = now.ids.sparkSession.createDataFrame([], "id long, round int")
    return HubGraph(now.edges().where("src <> dst"), hubs, now.loops, last)


def expand(g: HubGraph) -> DataFrame:
    """The original edges: rounds undone from the last to the first, then without added loops and with real ones."""
    edges = g.edges
    rounds = sorted((k for (k,) in g.hubs.select("round").distinct().collect()), reverse=True)
    for k in rounds:
        own = g.hubs.where(F.col("round") == k).select("id")
        into = edges.join(own.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", F.col("dst").alias("hub"))
        out = edges.join(own.withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("src").alias("hub"), "dst")
        rest = edges.join(own.withColumnRenamed("id", "src"), "src", "left_anti").join(own.withColumnRenamed("id", "dst"), "dst", "left_anti").select("src", "dst")
        edges = rest.union(into.join(out, "hub").select("src", "dst"))
        if k != rounds[-1]:  # the last is as large as the graph, and read once
            edges = stored(edges, "expanded")
    return edges.where("src <> dst").union(g.loops.select(F.col("id").alias("src"), F.col("id").alias("dst")))


def _follow(edges: DataFrame, ids: DataFrame, last: int) -> DataFrame:
    """(start, end): targets of the given starts (id), through hubs to original nodes."""
    front = ids.select(F.col("id").alias("start"), F.col("id").alias("at"))
    found = None
    while True:
        step = front.join(edges, front["at"] == edges["src"]).select("start", F.col("dst").alias("at"))
        step = stored(step, "front")
        ends = step.where(F.col("at") <= last)
        found = ends if found is None else found.union(ends)
        front = step.where(F.col("at") > last)
        if front.isEmpty():
            return found


def out_neighbors(g: HubGraph, ids: DataFrame) -> DataFrame:
    """(src, dst) for every original edge out of ``ids`` (id)."""
    found = _follow(g.edges, ids, g.last).where("start <> at").select(F.col("start").alias("src"), F.col("at").alias("dst"))
    return found.union(g.loops.join(ids, "id", "left_semi").select(F.col("id").alias("src"), F.col("id").alias("dst")))


def in_neighbors(g: HubGraph, ids: DataFrame) -> DataFrame:
    """(src, dst) for every original edge into ``ids`` (id), by the same graph backward."""
    found = _follow(transpose(g.edges), ids, g.last).where("start <> at").select(F.col("at").alias("src"), F.col("start").alias("dst"))
    return found.union(g.loops.join(ids, "id", "left_semi").select(F.col("id").alias("src"), F.col("id").alias("dst")))


def transposed(g: HubGraph) -> HubGraph:
    """The transposed graph's reduction, without mining it."""
    return HubGraph(transpose(g.edges), g.hubs, g.loops, g.last)


def hub_flags(g: HubGraph, order: DataFrame) -> DataFrame:
    """(id, is_hub) under a new order (old, new)."""
    return order.select(F.col("new").alias("id"), (F.col("old") > g.last).alias("is_hub"))


def parted(edges: DataFrame, parts: int) -> DataFrame:
    """(part, src, dst): sources in ranges of about as many edges each. A source is in one part, so one with more than
    a part's share of all edges makes its part larger; parts are numbered from 0 without those that stay empty."""
    placed = stored(numbered(edges.select("src", "dst"), ["src", "dst"], "pos"), "parted")
    total = max(1, placed.count())
    at = placed.groupBy("src").agg(F.floor(F.min("pos") * parts / F.lit(total)).cast("int").alias("part"))
    return placed.join(at, "src").select("part", "src", "dst")


def part_sizes(rows: DataFrame) -> DataFrame:
    """(part, edges, nodes) of (part, src, dst)."""
    v = rows.select("part", F.col("src").alias("id")).union(rows.select("part", "dst")).distinct().groupBy("part").agg(F.count("*").alias("nodes"))
    return rows.groupBy("part").agg(F.count("*").alias("edges")).join(v, "part")


#: Edges of a part that one task reduces by itself, as Python objects (a fixed value).
PART = 1_000_000


def reduce_partitioned(edges: DataFrame, parts: int, es: int = 15, rounds: int = 10, most: int = PART, **options) -> HubGraph:
    """Each range of sources (about as many edges each) is reduced alone, without clusters across parts. A part of up to
    ``most`` edges is reduced in one task from the first round to the last without a shuffle; larger ones go together
    through rounds whose clusters lie in one part each, so no task holds a part. Hub ids are made unique, and all parts
    are merged."""
    edges = stored(edges.select("src", "dst"), "graph")
    plain, real = split_loops(edges)
    last = edges.agg(F.coalesce(F.greatest(F.max("src"), F.max("dst")), F.lit(-1)).alias("m")).first()["m"]
    rows = stored(parted(add_loops(plain, nodes(edges)), parts), "parted")
    big = [r["part"] for r in rows.groupBy("part").count().where(F.col("count") > most).select("part").collect()]
    large = F.col("part").isin(big) if big else F.lit(False)
    links, named = _reduce_alone(rows.where(~large), es, rounds, last + 1, **options)
    links, hubs = stored(links, "links"), stored(named, "hubs")
    if big:
        more, own = _reduce_together(rows.where(large), es, rounds, last + 1 + hubs.count(), **options)
        links, hubs = links.union(more), hubs.union(own)
    return HubGraph(links.where("src <> dst"), hubs, real, last)


def _reduce_alone(rows: DataFrame, es: int, rounds: int, start: int, **options) -> tuple[DataFrame, DataFrame]:
    """(edges, hubs (id, round) from ``start`` on) of parts (part, src, dst), one task each."""
    import pandas as pd

    from .local import reduce_edges

    def reduce_part(pdf: pd.DataFrame) -> pd.DataFrame:
        own, hubs = reduce_edges(list(zip(pdf["src"].tolist(), pdf["dst"].tolist(), strict=True)), es, rounds, **options)
        return pd.DataFrame(_frame(int(pdf["part"].iloc[0]), own, hubs))

    out = stored(rows.groupBy("part").applyInPandas(reduce_part, "part int, src long, dst long, hub int"), "parts")
    named = numbered(out.where("hub > 0").select("part", "src", "hub"), ["hub", "part", "src"], "id", start)
    named = stored(named, "parts")
    links = out.where("hub = 0")
    a, b = (named.select("part", F.col("src").alias(c), F.col("id").alias(f"n{c}")) for c in ("src", "dst"))
    links = links.join(a, ["part", "src"], "left").join(b, ["part", "dst"], "left").select(F.coalesce("nsrc", "src").alias("src"), F.coalesce("ndst", "dst").alias("dst"))
    return links, named.select("id", F.col("hub").alias("round"))


def _reduce_together(rows: DataFrame, es: int, rounds: int, start: int, p: int = 2, max_cluster: int = 100, gain: str = "product", seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """The same of parts of any size: a round's clusters are made by part and fingerprints, and a hub is of its block's part."""
    part = stored(rows.select("src", "part").distinct(), "part")
    now, part = split_by(by_lists(rows.select("src", "dst"), None), part.withColumnRenamed("part", "cluster"))
    part = part.withColumnRenamed("cluster", "part")
    hubs, top = None, start
    for k in range(rounds):
        blocks, now = discover_lists(now, es, p, max_cluster, gain, seed + k, parts=part)
        found, n = counted(blocks.select("K", "C", "part"), "hub", top)
        if not n:
            break
        own = found.select(F.col("hub").alias("id"), F.lit(k + 1).alias("round"))
        hubs = own if hubs is None else hubs.union(own)
        now, part, top = through_hubs(now, found), part.union(found.select("hub", "part")), top + n
    if hubs is None:
        hubs = rows.sparkSession.createDataFrame([], "id long, round int")
    return now.edges(), hubs


def _frame(part: int, own: list[tuple[int, int]], hubs: dict[int, int]) -> dict:
    """Rows of a part: its edges, and one for each hub with its round."""
    src = [s for s, _ in own] + list(hubs)
    return {"part": [part] * len(src), "src": src, "dst": [d for _, d in own] + [0] * len(hubs), "hub": [0] * len(own) + list(hubs.values())}


def reduction_stats(edges: DataFrame | Lists, g: HubGraph) -> DataFrame:
    """edges without loops, reduced edges, gain, nodes, hubs and mean degree after reduction, in one row. Of lists, edges
    are counted by class and not walked."""
    if isinstance(edges, Lists):
        e2, ids = edges.plain_edges(), edges.ids
    else:
        e2, ids = edges.where("src <> dst").agg(F.count("*").alias("e2")), nodes(edges)
    e3 = g.edges.agg(F.count("*").alias("e3"))
    v = ids.agg(F.count("*").alias("nodes"))
    h = g.hubs.agg(F.count("*").alias("hubs"))
    return e2.join(e3).join(v).join(h).select("e2", "e3", F.round(F.col("e2") / F.nullif("e3", F.lit(0)), 6).alias("gain"), "nodes", "hubs", F.round(F.col("e3") / F.nullif(F.col("nodes") + F.col("hubs"), F.lit(0)), 6).alias("mean_degree"))
