"""Flow clustering: alternate squaring a column-stochastic matrix (expansion) and raising its entries (inflation).

The matrix is a relation (i, j, x), x the flow from column j to row i; squaring is a self-join and a sum, and no entry is
left out, however small. Nodes with equal targets have equal columns and
nodes with equal sources equal rows, in every round: clusters are found on one column and one row of each such class.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import stored
from .lists import Lists, by_lists, hashes
from .prepare import components, nodes, symmetrize


def flow_matrix(edges: DataFrame) -> DataFrame:
    """Each node's links and a loop, with equal shares."""
    rows = edges.select("src", "dst").union(nodes(edges).select(F.col("id").alias("src"), F.col("id").alias("dst"))).distinct()
    share = 1.0 / F.count("*").over(Window.partitionBy("src"))
    return rows.select(F.col("dst").alias("i"), F.col("src").alias("j"), share.alias("x"))


def expand_flow(m: DataFrame) -> DataFrame:
    a, b = m.select("i", F.col("j").alias("k"), F.col("x").alias("y")), m.select(F.col("i").alias("k"), "j", "x")
    return a.join(b, "k").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("x"))


def inflate_flow(m: DataFrame, r: float) -> DataFrame:
    """All entries to the power r, columns scaled to 1. A column ``s`` of ``m`` says how many equal rows an entry stands for."""
    total = F.sum(F.col("x") * F.col("s") if "s" in m.columns else "x").over(Window.partitionBy("j"))
    return m.withColumn("x", F.pow("x", F.lit(r))).withColumn("x", F.col("x") / total)


def _columns(graph: Lists) -> tuple[DataFrame, DataFrame]:
    """(id, j) of the nodes that have an edge to or from another one, j the least with the same targets and itself; and
    (j, i): those targets."""
    size = graph.members.groupBy("cls").agg(F.count("*").alias("w"), F.min("src").alias("one"))
    reached = graph.lists.join(size, "cls").where("w > 1 OR one <> dst").select(F.col("dst").alias("id")).distinct()
    x, y = (F.bit_xor(h) for h in hashes("dst"))
    prints = graph.members.join(graph.lists.groupBy("cls").agg(x.alias("x"), y.alias("y"), F.count("*").alias("n")), "cls")
    loops = graph.lists.select("cls", F.col("dst").alias("src"), F.lit(1).alias("loop"))
    prints = prints.join(loops, ["cls", "src"], "left").withColumn("loop", F.coalesce("loop", F.lit(0))).where("n > loop")
    own = dict(zip("xy", hashes("id"), strict=True))
    closed = [F.when(F.col("loop") == 1, F.col(c)).otherwise(F.col(c).bitwiseXOR(h)).alias(c) for c, h in own.items()]
    prints = prints.withColumnRenamed("src", "id").select("id", "cls", *closed, (F.col("n") + 1 - F.col("loop")).alias("n"))
    rows = reached.join(prints, "id", "full").select("id", "cls", *(F.coalesce(c, h).alias(c) for c, h in own.items()), F.coalesce("n", F.lit(1)).alias("n"))
    rows = stored(rows, "flow")
    named = rows.join(rows.groupBy("x", "y", "n").agg(F.min("id").alias("j")), ["x", "y", "n"])
    named = stored(named.select("id", "cls", "j"), "flow")
    first = named.where("id = j")
    targets = first.join(graph.lists, "cls").select("j", F.col("dst").alias("i")).where("i <> j").union(first.select("j", F.col("id").alias("i")))
    return named.select("id", "j"), stored(targets, "flow")


def flow_clusters(edges: DataFrame | Lists, r: float = 2.0, rounds: int = 1) -> DataFrame:
    """(id, cluster) after some rounds: nodes joined to the row that gets most of their flow (the least of equals).

    Rows and columns stand for classes of nodes, named by their least: an entry has the number ``s`` of its row's nodes,
    and a step from row to column counts the nodes that both have."""
    column, cells = _columns(edges if isinstance(edges, Lists) else by_lists(edges.where("src <> dst"), True))
    x, y = (F.bit_xor(h) for h in hashes("j"))
    rows = stored(cells.groupBy("i").agg(x.alias("x"), y.alias("y"), F.count("*").alias("n")), "flow")
    names = rows.groupBy("x", "y", "n").agg(F.min("i").alias("row"), F.count("*").alias("s"))
    row = stored(rows.join(names, ["x", "y", "n"]).select("i", "row", "s"), "flow")
    both = stored(column.join(row.withColumnRenamed("i", "id"), "id").groupBy("j", "row").agg(F.count("*").alias("m")), "flow")
    share = cells.groupBy("j").agg((1.0 / F.count("*")).alias("x"))
    m = stored(cells.join(row.where("i = row"), "i").join(share, "j").select("i", "j", "x", "s"), "flow")
    for _ in range(rounds):
        into = m.join(both, "j").select("i", "s", F.col("row").alias("k"), (F.col("x") * F.col("m")).alias("y"))
        step = into.join(m.select(F.col("i").alias("k"), "j", "x"), "k").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("x"), F.first("s").alias("s"))
        m = stored(inflate_flow(step, r), "flow")
    best = m.groupBy("j").agg(F.min_by("i", F.struct((-F.round("x", 9)).alias("x"), F.col("i").alias("i"))).alias("to"))
    to = stored(column.join(best, "j").select("id", "to"), "flow")
    both = stored(symmetrize(to.select(F.col("id").alias("src"), F.col("to").alias("dst")).where("src <> dst")), "flow")
    return to.select("id").join(components(both), "id", "left").select("id", F.coalesce("component", "id").alias("cluster"))
