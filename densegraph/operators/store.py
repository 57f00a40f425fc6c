"""The block store: edge-disjoint blocks as one node sequence with a bitmap, and the remainder graph.

A block (S, C) is written as L = S - C, M = S & C, R = C - S. In the sequence a node of L or M points to all of M and
R; a node of M or R is pointed to by all of L and M. The bitmap has a one before each component and a zero for each
node, and one more one at the end, so that the last component has a follower.

As relations: ``seq`` (pos, node, block, comp) and ``bits`` (pos, bit). Rank is a count over an index, select a join
on the node, access a join on the position.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..storage import counted, numbered, stored
from . import local
from .discover import block_edges, discover_lists
from .lists import Lists, by_lists, without

#: Falling least block sizes (fixed values).
SIZES = (500, 100, 50, 30, 15, 6)
#: Rounds on lists of at most this many targets in all run inside one task (8 bytes each, a few times over): a round of
#: jobs costs seconds there, and a graph without structure has very many that find little.
LOCAL = 8_000_000
#: Edges of one group at most that `extract_from_groups` is meant for: a machine holds several groups at once.
GROUP = 2_000_000
#: Rounds of a job by groups, and what its rows are besides blocks: a group's ids, or the edges that it has left.
AHEAD, _ALL, _EDGES = 16, -2, -1
_TAKEN = "block long, es int, K array<long>, C array<long>"


def _extract_here(left: Lists, sizes: tuple[int, ...], top: int, *how) -> tuple[DataFrame, Lists]:
    """(blocks (block, es, S, C), what is left) by all further rounds inside one task."""

    def work(rows: pa.Table) -> pa.Table:
        found, cls, dst = local.extract(*(rows.column(c).to_numpy() for c in ("cls", "dst", "w")), sizes, *how)
        start = np.flatnonzero(np.diff(cls, prepend=cls[0] - 1)) if len(cls) else np.zeros(0, np.int64)
        n, m = len(found), len(start)
        rest = pa.ListArray.from_arrays(pa.array(np.append(start, len(cls)), pa.int32()), pa.array(dst, pa.int64()))
        lists = lambda x, more: pa.chunked_array([pa.array(x, pa.list_(pa.int64())), more])
        own = pa.ListArray.from_arrays(pa.array(np.arange(m + 1), pa.int32()), pa.array(cls[start], pa.int64()))
        return pa.table({"block": pa.array([*range(top, top + n), *[None] * m], pa.int64()), "es": pa.array([f[0] for f in found] + [None] * m, pa.int32()), "K": lists([f[1] for f in found], own), "C": lists([f[2] for f in found], rest)})

    rows = stored(left.lists.join(left.weights(), "cls").select("cls", "dst", "w", F.lit(0).alias("one")).groupBy("one").applyInArrow(work, _TAKEN), "taken")
    own = rows.where("block IS NOT NULL").select("block", "es", F.explode("K").alias("cls")).join(left.members, "cls").groupBy("block", "es").agg(F.array_sort(F.collect_list("src")).alias("S"))
    blocks = own.join(rows.where("block IS NOT NULL").select("block", "C"), "block").select("block", "es", "S", "C")
    rest = rows.where("block IS NULL").select(F.col("K")[0].alias("cls"), F.explode("C").alias("dst"))
    return blocks, Lists(left.members, rest, left.loops, left.ids)


def extract_blocks(edges: DataFrame | Lists, sizes: tuple[int, ...] = SIZES, threshold: int = 10, p: int = 2, max_cluster: int = 100, loops: bool = True, gain: str = "product", seed: int = 42, clustering: str = "minhash", inflation: float = 2.0) -> tuple[DataFrame, DataFrame]:
    """(blocks (block, es, S, C), remainder (src, dst)) of a graph, or of its lists as they are.

    Rounds take blocks out of what is left; the next least size comes when a round finds fewer than ``threshold``, and
    a size has as many rounds as that takes (each takes edges away, so they end). One count comes to the driver in a
    round. As soon as what is left fits one task, all further rounds run there.
    """
    left = edges if isinstance(edges, Lists) else by_lists(edges.select("src", "dst"), loops)
    found, k, top = None, 0, 0
    for i, es in enumerate(sizes):
        while True:
            if clustering == "minhash" and gain != "union" and left.lists.count() <= LOCAL:
                own, left = _extract_here(left, sizes[i:], top, threshold, p, max_cluster, gain, seed + k)
                return stored(own if found is None else found.union(own), "blocks"), left.edges().where("src <> dst")
            blocks, left = discover_lists(left, es, p, max_cluster, gain, seed + k, clustering=clustering, inflation=inflation)
            own, n = counted(blocks.select("K", "S", "C"), "block", top)
            k += 1
            if n:
                left, own = without(left, own), own.select("block", F.lit(es).alias("es"), "S", "C")
                found = own if found is None else found.union(own)
                top += n
            if n < threshold or not n:
                break
    if found is None:
        found = left.lists.sparkSession.createDataFrame([], "block long, es int, S array<long>, C array<long>")
    return stored(found, "blocks"), left.edges().where("src <> dst")


def extract_from_groups(groups: DataFrame, sizes: tuple[int, ...] = SIZES, threshold: int = 10, p: int = 2, max_cluster: int = 100, gain: str = "product", seed: int = 42, ahead: int = AHEAD) -> tuple[DataFrame, DataFrame]:
    """What `extract_blocks` gives without loops for the graph of all pairs of different nodes in each group of (group, id),
    an id being in one group.

    No list has targets of two groups, so a round is one of each group alone, and only its number of blocks is common.
    A job goes ``ahead`` rounds of a least size in every group; rounds after the one that ends the size are then dropped,
    and the next job starts without them. Edges are made in the task of their group, and written only once a block is gone.
    """
    spark = groups.sparkSession
    parts = max(8 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ids = groups.dropna().groupBy("group").agg(F.array_sort(F.collect_set("id")).alias("K"))
    now = stored(ids.where(F.size("K") > 1).select(F.col("K")[0].cast("long").alias("part"), F.lit(_ALL).alias("round"), F.lit(0).alias("es"), F.col("K").cast("array<long>").alias("K"), F.array().cast("array<long>").alias("C")), "groups")
    schema = pa.schema([("part", pa.int64()), ("round", pa.int32()), ("es", pa.int32()), ("K", pa.list_(pa.int64())), ("C", pa.list_(pa.int64()))])

    def go(rows: DataFrame, es: int, seed: int, rounds: int) -> DataFrame:
        def work(table: pa.Table) -> pa.Table:
            at = table.column("round").to_numpy()
            side = lambda c, k: table.column(c)[int(k)].values.to_numpy()
            first = int(np.flatnonzero(at < 0)[0])
            gone = [(side("K", k), side("C", k)) for k in np.flatnonzero(at >= 0)]
            cls, dst = local.pairs_of(side("K", first)) if at[first] == _ALL else (side("K", first), side("C", first))
            left = local.Left(cls, dst, np.ones(len(cls), np.int64))
            left.take_named(gone)
            part, out = table.column("part")[0].as_py(), []
            if gone or at[first] != _ALL:
                out.append((_EDGES, 0, *left.edges()))
            else:
                out.append((_ALL, 0, side("K", first), []))
            for r in range(rounds):
                out += [(r, es, k, c) for k, c in left.round(es, seed + r, p, max_cluster, gain)]
            return pa.Table.from_arrays([pa.array(x, f.type) for x, f in zip(([part] * len(out), *zip(*out, strict=True)), schema, strict=True)], schema=schema)

        return rows.repartition(parts, "part").groupBy("part").applyInArrow(work, "part long, round int, es int, K array<long>, C array<long>")

    found, k = None, 0
    for es in sizes:
        ended = False
        while not ended:
            now = stored(go(now, es, seed + k, ahead), "ahead")
            n = dict(now.where("round >= 0").groupBy("round").count().collect())
            last = next((r for r in range(ahead) if n.get(r, 0) < max(1, threshold)), None)
            ended = last is not None
            k += last + 1 if ended else ahead
            now = now.where(F.col("round") <= last) if ended else now
            own = now.where("round >= 0").select("es", F.col("K").alias("S"), "C")
            found = own if found is None else found.union(own)
    rest = go(now, 0, 0, 0).where(F.col("round") == _EDGES).select(F.explode(F.arrays_zip("K", "C")).alias("e")).select(F.col("e.K").alias("src"), F.col("e.C").alias("dst"))
    whole = now.where((F.col("round") == _ALL)).join(now.where("round >= 0").select("part").distinct(), "part", "left_anti").select("K", F.explode("K").alias("src"))
    whole = whole.select("src", F.explode("K").alias("dst")).where("src <> dst")
    return counted(found, "block")[0].select("block", "es", "S", "C"), rest.union(whole)


def components(blocks: DataFrame) -> DataFrame:
    """(block, L, M, R), each ascending."""
    return blocks.select("block", F.array_sort(F.array_except("S", "C")).alias("L"), F.array_sort(F.array_intersect("S", "C")).alias("M"), F.array_sort(F.array_except("C", "S")).alias("R"))


def build_store(blocks: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(seq (pos, node, block, comp), bits (pos, bit)), positions from 0, blocks in order of their ids."""
    comp = components(blocks)
    rows = None
    for k, c in enumerate("LMR"):
        one = comp.select("block", F.lit(k).alias("k"), F.lit(c).alias("comp"), F.posexplode_outer(c).alias("i", "node")).withColumn("i", F.coalesce("i", F.lit(0)))
        rows = one if rows is None else rows.union(one)
    # each component gives a one, then its nodes
    bit = rows.where("node is not null").select("block", "k", (F.col("i") + 1).alias("i"), F.lit(0).alias("bit"))
    bit = bit.union(comp.select("block", F.explode(F.array(*map(F.lit, range(3)))).alias("k"), F.lit(0).alias("i"), F.lit(1).alias("bit")))
    seq = numbered(rows.where("node is not null"), ["block", "k", "i"], "pos").select("pos", "node", "block", "comp")
    bits = numbered(bit, ["block", "k", "i"], "pos").select("pos", "bit")
    end = bits.agg(F.coalesce(F.max("pos") + 1, F.lit(0)).cast("long").alias("pos"), F.lit(1).alias("bit"))
    return seq, bits.union(end)


# rank, select and access


def rank_x(seq: DataFrame, node: int, end: int) -> DataFrame:
    """How often the node stands before position ``end``."""
    return seq.where((F.col("node") == node) & (F.col("pos") < end)).agg(F.count("*").alias("rank"))


def ranks_x(seq: DataFrame) -> DataFrame:
    """(node, pos, rank): at each of its places, how often a node stands before."""
    return seq.select("node", "pos", (F.row_number().over(Window.partitionBy("node").orderBy("pos")).cast("long") - 1).alias("rank"))


def select_x(seq: DataFrame) -> DataFrame:
    """(node, i, pos): where the i-th occurrence (from 1) of each node stands."""
    return seq.select("node", F.row_number().over(Window.partitionBy("node").orderBy("pos")).cast("long").alias("i"), "pos")


def access_x(seq: DataFrame, positions: DataFrame) -> DataFrame:
    return positions.select("pos").join(seq.select("pos", "node"), "pos")


def rank_b(bits: DataFrame, bit: int, end: int) -> DataFrame:
    return bits.where((F.col("bit") == bit) & (F.col("pos") < end)).agg(F.count("*").alias("rank"))


def select_b(bits: DataFrame) -> DataFrame:
    """(bit, i, pos): where the i-th zero or one (from 1) stands; numbered in ranges, not by one window."""
    out = None
    for b in (0, 1):
        one = numbered(bits.where(F.col("bit") == b), ["pos"], "i", 1).select("bit", "i", "pos")
        out = one if out is None else out.union(one)
    return out


def block_count(bits: DataFrame) -> DataFrame:
    """Blocks by the ones of the bitmap: three for each, and one at the end."""
    return bits.agg(((F.sum("bit") - 1) / 3).cast("long").alias("blocks"))


# neighbours


def _side(seq: DataFrame, own: tuple[str, str], other: tuple[str, str], ids: DataFrame | None) -> DataFrame:
    mine = seq.where(F.col("comp").isin(*own)).select("block", F.col("node").alias("a"))
    if ids is not None:
        mine = mine.join(ids.select(F.col("id").alias("a")), "a", "left_semi")
    return mine.join(seq.where(F.col("comp").isin(*other)).select("block", F.col("node").alias("b")), "block").where("a <> b").select("a", "b")


def store_out(seq: DataFrame, ids: DataFrame | None = None) -> DataFrame:
    """(src, dst) of the blocks' edges out of ``ids`` (id; of all nodes without), loops left out."""
    return _side(seq, ("L", "M"), ("M", "R"), ids).select(F.col("a").alias("src"), F.col("b").alias("dst"))


def store_in(seq: DataFrame, ids: DataFrame | None = None) -> DataFrame:
    return _side(seq, ("M", "R"), ("L", "M"), ids).select(F.col("b").alias("src"), F.col("a").alias("dst"))


def neighbors(seq: DataFrame, remainder: DataFrame, loops: DataFrame, ids: DataFrame | None = None, direction: str = "out") -> DataFrame:
    """All edges out of (or into) ``ids``: those of blocks, those of the remainder, and real loops."""
    end = "src" if direction == "out" else "dst"
    rest = remainder.select("src", "dst").union(loops.select(F.col("id").alias("src"), F.col("id").alias("dst")))
    if ids is not None:
        rest = rest.join(ids.select(F.col("id").alias(end)), end, "left_semi").select("src", "dst")
    return (store_out if direction == "out" else store_in)(seq, ids).union(rest)


def out_degrees(blocks: DataFrame, remainder: DataFrame) -> DataFrame:
    """(id, degree) from block sizes, without expanding a block; loops don't count."""
    own = blocks.select(F.explode("S").alias("id"), "C").select("id", (F.size("C") - F.array_contains("C", F.col("id")).cast("int")).cast("long").alias("degree"))
    return own.union(remainder.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"))).groupBy("id").agg(F.sum("degree").alias("degree")).where("degree > 0")


# mining queries on the sequence


def sizes(seq: DataFrame) -> DataFrame:
    """(block, l, m, r)."""
    count = lambda c: F.count(F.when(F.col("comp") == c, 1))
    return seq.groupBy("block").agg(count("L").alias("l"), count("M").alias("m"), count("R").alias("r"))


def _nodes(seq: DataFrame, *comps: str):
    return F.sort_array(F.collect_list(F.when(F.col("comp").isin(*comps), F.col("node"))))


def list_patterns(seq: DataFrame) -> DataFrame:
    """(block, kind, S, C) of the pure cliques and bicliques."""
    return embedded(seq).join(sizes(seq), "block").where("(l = 0 AND r = 0) OR m = 0").select("block", F.when(F.col("m") == 0, "biclique").otherwise("clique").alias("kind"), "S", "C")


def embedded(seq: DataFrame) -> DataFrame:
    """(block, S, C, clique = M, and the bicliques' own sides L and R) of every block."""
    return seq.groupBy("block").agg(_nodes(seq, "L", "M").alias("S"), _nodes(seq, "M", "R").alias("C"), _nodes(seq, "M").alias("clique"), _nodes(seq, "L").alias("only_sources"), _nodes(seq, "R").alias("only_targets"))


def density(seq: DataFrame, count_loops: bool = False) -> DataFrame:
    """(block, v, e, density): edges against half the pairs of different nodes; null for a block of one node."""
    loops = F.lit(0) if count_loops else F.col("m")
    v = F.col("l") + F.col("m") + F.col("r")
    e = (F.col("l") + F.col("m")) * (F.col("m") + F.col("r")) - loops
    return sizes(seq).select("block", v.alias("v"), e.alias("e"), F.round(2 * e / F.nullif(v * (v - 1), F.lit(0)), 6).alias("density"))


def dense_over(seq: DataFrame, gamma: float, count_loops: bool = False) -> DataFrame:
    return density(seq, count_loops).where(F.col("density") >= gamma)


def clique_participation(seq: DataFrame, mode: str = "embedded") -> DataFrame:
    """(node, cliques): occurrences in M, of all blocks or (``pure``) of those that are cliques."""
    rows = seq.where("comp = 'M'")
    if mode == "pure":
        rows = rows.join(sizes(seq).where("l = 0 AND r = 0").select("block"), "block", "left_semi")
    return rows.groupBy("node").agg(F.count("*").alias("cliques"))


def biclique_participation(seq: DataFrame, mode: str = "embedded") -> DataFrame:
    """(node, as_source, as_target): occurrences in L and in R, of all blocks or of those without M."""
    rows = seq.where("comp <> 'M'")
    if mode == "pure":
        rows = rows.join(sizes(seq).where("m = 0").select("block"), "block", "left_semi")
    count = lambda c: F.count(F.when(F.col("comp") == c, 1))
    return rows.groupBy("node").agg(count("L").alias("as_source"), count("R").alias("as_target"))


def top_blocks(seq: DataFrame, k: int = 10) -> DataFrame:
    """The k blocks of most edges; equal ones by id."""
    return density(seq, True).orderBy(F.desc("e"), "block").limit(k).select("block", "v", "e")


def remainder_of(edges: DataFrame, blocks: DataFrame) -> DataFrame:
    """Edges in no block."""
    return edges.join(block_edges(blocks).select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst")


def blocks_of(seq: DataFrame, ids: DataFrame) -> DataFrame:
    return seq.join(ids.select(F.col("id").alias("node")), "node", "left_semi").select("node", "block", "comp")


def common_blocks(seq: DataFrame, u: int, v: int) -> DataFrame:
    return seq.where(F.col("node") == u).select("block").intersect(seq.where(F.col("node") == v).select("block"))


def block_overlap(seq: DataFrame) -> DataFrame:
    """(a, b, shared) of blocks a < b with common nodes."""
    x, y = (seq.select("node", F.col("block").alias(i)).distinct() for i in "ab")
    return x.join(y, "node").where("a < b").groupBy("a", "b").agg(F.count("*").alias("shared"))


def stored_blocks(spark: SparkSession, sf_dir: str, key: str, make) -> tuple[DataFrame, DataFrame]:
    """Blocks and remainder of a graph, extracted once for a session and folder."""
    name = (spark.sparkContext.applicationId, sf_dir, key)
    if name not in _kept:
        blocks, rest = make()
        _kept[name] = (blocks, stored(rest, "remainder"))
    return _kept[name]


_kept: dict[tuple, tuple[DataFrame, DataFrame]] = {}
