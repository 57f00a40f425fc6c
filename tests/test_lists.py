import glob
import random
from collections import defaultdict

import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F
from __spark_entry__ import queries
from densegraph.operators import discover as d
from densegraph.operators import companions, flow, hubs, prepare, store
from densegraph.operators.lists import by_groups, by_lists, symmetric, without
from densegraph.session import ship
from densegraph.sources.graphs import graph
from densegraph.storage import shared_folder

CLIQUES = [(a + o, b + o) for o in (0, 100) for a in range(60) for b in range(60) if a != b]


@pytest.fixture
def frame(spark):
    ship(spark)
    return lambda rows: spark.createDataFrame(rows, "src long, dst long")


def pairs(df):
    return sorted(map(tuple, df.select("src", "dst").collect()))


def rows_written(spark, f):
    """The result of f, and the most rows of a table that it stored."""
    home = f"{shared_folder(spark).removeprefix('file://')}/densegraph"
    before = set(glob.glob(f"{home}/*"))
    out = f()
    return out, max(sum(pq.read_metadata(p).num_rows for p in glob.glob(f"{t}/*.parquet")) for t in set(glob.glob(f"{home}/*")) - before)


def test_equal_lists_are_one_class(frame):
    rng = random.Random(3)
    rows = sorted({(rng.randrange(9), rng.randrange(6)) for _ in range(30)} | {(k, t) for k in range(20, 25) for t in (1, 2, 40)})
    for loops in (True, False, None):
        g = by_lists(frame(rows), loops)
        want = {(s, t) for s, t in rows if loops is None or s != t} | ({(v, v) for e in rows for v in e} if loops else set())
        assert pairs(g.edges()) == sorted(want)
        lists = defaultdict(set)
        for s, t in want:
            lists[s].add(t)
        assert g.lists.select("cls").distinct().count() == len({frozenset(x) for x in lists.values()})
        assert sorted(r.id for r in g.ids.collect()) == sorted({v for e in rows for v in e}) and sorted(r.id for r in g.loops.collect()) == [s for s, t in rows if s == t]


def test_groups_are_the_classes_of_their_pairs(frame, spark):
    own = [(k % 4, k) for k in range(30)] + [(9, 50), (None, 51), (None, 52)]
    rows = [(a, b) for g, a in own for h, b in own if g == h and g is not None and a != b]
    one, two = by_groups(spark.createDataFrame(own, "group long, id long")), by_lists(frame(rows))
    for part in ("members", "lists", "loops", "ids"):
        cols = sorted(getattr(one, part).columns)
        assert sorted(map(tuple, getattr(one, part).select(cols).collect())) == sorted(map(tuple, getattr(two, part).select(cols).collect()))


def test_weights_stand_for_sources():
    rng = random.Random(11)
    for _ in range(300):
        kinds = sorted({tuple(sorted(rng.sample(range(7), rng.randrange(1, 6)))) for _ in range(4)})
        times = [rng.randrange(1, 4) for _ in kinds]
        many = {100 * k + i: list(x) for k, x in enumerate(kinds) for i in range(times[k])}
        for gain in ("product", "hub"):
            full = d.pick_blocks(many, 4, gain)
            few = d.pick_blocks({100 * k: list(x) for k, x in enumerate(kinds)}, 4, gain, weights={100 * k: n for k, n in enumerate(times)})
            assert [([s for k in own for s in range(k, k + times[k // 100])], c) for own, c in few] == full


def test_hub_reduction_writes_no_clique_out(frame, spark):
    h, most = rows_written(spark, lambda: hubs.reduce_graph(frame(CLIQUES), 6, 2))
    assert most <= 600 and h.edges.count() == 240 and h.hubs.count() == 2
    assert pairs(hubs.expand(h)) == sorted(CLIQUES)


def test_extraction_writes_no_clique_out(frame, spark):
    (blocks, rest), most = rows_written(spark, lambda: store.extract_blocks(frame(CLIQUES), sizes=(6,), threshold=1))
    assert most <= 600 and rest.count() == 0 and sorted(len(r.S) for r in blocks.collect()) == [60, 60]


def test_blocks_go_by_classes(frame, spark):
    g = by_lists(frame(CLIQUES))
    blocks, g = d.discover_lists(g, 6)
    assert without(g, blocks).lists.count() == 0


def undirected(seed):
    rng = random.Random(seed)
    own = {(rng.randrange(14), rng.randrange(14)) for _ in range(40)} | {(a, b) for a in range(20, 26) for b in range(20, 26)} | {(30, 20), (30, 21), (31, 32)}
    return sorted({e for a, b in own if a != b for e in ((a, b), (b, a))})


@pytest.mark.parametrize("seed", range(2))
def test_companions_by_classes_are_those_by_nodes(frame, seed):
    rows = undirected(seed)
    near = defaultdict(set)
    for a, b in rows:
        near[a].add(b)
    closed = {v: sum(y in near[x] for x in near[v] for y in near[v] if x < y) for v in near}
    assert companions.triangles(frame(rows)).first()[0] == sum(closed.values()) // 3
    got = {r.id: r.coefficient for r in companions.clustering(frame(rows)).collect()}
    assert got == {v: pytest.approx(2 * closed[v] / (len(x) * (len(x) - 1)), abs=1e-6) for v, x in near.items() if len(x) > 1}

    def cliques(own, free, done):
        if not free and not done:
            yield sorted(own)
        for x in sorted(free):
            yield from cliques([*own, x], free & near[x], done & near[x])
            free, done = free - {x}, done | {x}

    want = sorted(cliques([], set(near), set()))
    for e in (rows, [(a, b) for a, b in rows if a < b]):
        assert sorted(list(r.nodes) for r in d.maximal_cliques(frame(e)).collect()) == want


def test_companions_write_no_clique_out(frame, spark):
    for f in (companions.triangles, companions.clustering, d.maximal_cliques):
        assert rows_written(spark, lambda: f(frame(CLIQUES)).count())[1] <= 600  # noqa: B023


def test_greedy_picks_write_no_clique_out(frame, spark):
    looped = frame(CLIQUES + [(v, v) for v in {a for a, _ in CLIQUES}])
    own, most = rows_written(spark, lambda: d.greedy_picks(looped, d.cluster(d.fingerprints(looped, 2), 2, 100), 6, 3).collect())
    assert most <= 600 and sorted((r.pick, len(r.S), len(r.C)) for r in own) == [(0, 60, 60)] * 2


def test_merging_shuffles_no_more_than_may_be_equal(frame):
    a, b = [(x, y) for x in range(30) for y in range(30) if x != y], [(1, 2), (2, 99), (50, 3), (7, 7)]
    out = prepare.merge_graphs(frame(a), frame(b))
    assert pairs(out) == sorted(set(a) | set(b))
    assert "deduplicate" not in out._jdf.queryExecution().analyzed().toString().lower()


def test_flow_clusters_write_no_clique_out(frame, spark):
    found, most = rows_written(spark, lambda: flow.flow_clusters(frame(CLIQUES)).collect())
    assert sorted((r.id, r.cluster) for r in found) == sorted((o + k, o) for o in (0, 100) for k in range(60)) and most < 600


@pytest.mark.parametrize("rounds", [1, 2])
def test_flow_by_classes_is_flow_by_nodes(frame, rounds):
    rng = random.Random(19)
    rows = {(rng.randrange(40), rng.randrange(40)) for _ in range(70)} | {(k, t) for k in range(50, 56) for t in (50, 51, 70, 71)} | {(90, 90)} | {(a, b) for a in range(100, 106) for b in range(100, 106)}
    edges = frame(sorted(rows)).where("src <> dst")
    m = flow.flow_matrix(edges)
    for _ in range(rounds):
        m = flow.inflate_flow(flow.expand_flow(m), 2.0)
    best = {}
    for r in m.collect():
        best[r.j] = min(best.get(r.j, (1.0, 0)), (-round(r.x, 9), r.i))
    group = {j: j for j in best}
    for _ in group:
        for j, (_, i) in best.items():
            group[i] = group[j] = min(group[i], group[j])
    want = sorted(group.items())
    assert sorted(map(tuple, flow.flow_clusters(frame(sorted(rows)), rounds=rounds).collect())) == want
    assert sorted(map(tuple, flow.flow_clusters(by_lists(frame(sorted(rows)), False), rounds=rounds).collect())) == want


def test_inflation_leaves_no_entry_out(spark):
    n = 12_000
    m = spark.range(n).select(F.col("id").alias("i"), F.lit(0).cast("long").alias("j"), F.lit(1.0 / n).alias("x"))
    out = flow.inflate_flow(m, 2.0).agg(F.count("*").alias("n"), F.sum("x").alias("x")).first()
    assert out.n == n and abs(out.x - 1) < 1e-9


def test_flow_clusters_of_a_large_group(spark):
    """One group of more nodes than 1 / 10,000 of a column's flow goes to each."""
    groups = spark.range(12_000).select(F.lit(1).alias("group"), "id")
    found = flow.flow_clusters(by_groups(groups))
    assert sorted(map(tuple, found.groupBy("cluster").count().collect())) == [(0, 12_000)]


def test_flow_discovery_leaves_edges_in_lists(spark, sf):
    ship(spark)
    g = graph(spark, sf, "cust_cliques").collect()
    found, most = rows_written(spark, lambda: queries()["f5_flow_discovery"](spark, sf).collect())
    assert sorted(map(tuple, found)) == sorted(map(tuple, g)) and most < len(g)


def test_spread_edges_are_block_edges(frame, spark):
    blocks = spark.createDataFrame([(1, [1, 2], [2, 3]), (2, [1, 2, 9], [5])], "block long, S array<long>, C array<long>")
    assert sorted(map(tuple, d.spread_edges(blocks).collect())) == sorted(map(tuple, d.block_edges(blocks).collect()))


def test_label_step_writes_no_clique_out(frame, spark):
    g, most = rows_written(spark, lambda: prepare.symmetric_lists(frame(CLIQUES)))
    got, more = rows_written(spark, lambda: prepare.label_step(g, g.ids.select("id", g.ids.id.alias("label"))).collect())
    assert sorted((r.id, r.label) for r in got) == sorted((o + k, o) for o in (0, 100) for k in range(60)) and max(most, more) < 600


def test_label_step_by_classes_is_by_nodes(frame, spark):
    rng = random.Random(23)
    rows = sorted({(rng.randrange(30), rng.randrange(30)) for _ in range(90)} | {(a, b) for a in range(40, 45) for b in range(40, 45)})
    labels = {v: rng.randrange(5) for v in range(60) if v not in (3, 41)}
    want = {}
    for v in {s for s, _ in rows} | set(labels):
        votes = [labels[t] for s, t in rows if s == v and t in labels] + ([labels[v]] if v in labels else [])
        if votes:
            want[v] = min(votes, key=lambda x: (-votes.count(x), x))
    got = prepare.label_step(frame(rows), spark.createDataFrame(sorted(labels.items()), "id long, label long"))
    assert sorted(map(tuple, got.collect())) == sorted(want.items())
    for some in (rows, rows + [(t, s) for s, t in rows], CLIQUES, CLIQUES[:-1]):
        assert symmetric(by_lists(frame(sorted(set(some))), True)) == ({(t, s) for s, t in some} <= set(some))


def test_reduction_stats_from_lists(frame):
    edges = frame(sorted({*CLIQUES, (0, 300), (300, 300), (301, 301), (301, 302)}))
    g = by_lists(edges, True)
    h = hubs.reduce_graph(g, 6, 2)
    assert hubs.reduction_stats(g, h).collect() == hubs.reduction_stats(edges, h).collect()
    assert pairs(hubs.expand(h)) == pairs(edges)


def test_hub_workload_walks_a_graph_once(spark, sf, monkeypatch):
    from densegraph.plans import workloads

    ship(spark)
    walked = []
    monkeypatch.setattr(workloads, "graph", lambda *a: walked.append(a[2]) or graph(*a))
    monkeypatch.setattr(workloads, "_kept", {})
    rows = {(r.graph, r.rounds): (r.e2, r.nodes) for r in workloads._reductions(spark, sf, ("cust_cliques",), (1, 2)).collect()}
    g = graph(spark, sf, "cust_cliques")
    assert set(rows.values()) == {(g.count(), prepare.nodes(g).count())} and walked == ["cust_cliques"]


def test_large_parts_go_through_common_rounds(frame):
    rng = random.Random(29)
    edges = sorted({*CLIQUES, *((rng.randrange(200, 260), rng.randrange(250)) for _ in range(200)), (5, 5), (300, 300)})
    seen = {}
    for most in (10**6, 100, 0):
        h = hubs.reduce_partitioned(frame(edges), 3, 6, 4, most=most)
        assert pairs(hubs.expand(h)) == edges
        ids = [r.id for r in h.hubs.collect()]
        assert len(ids) == len(set(ids)) and all(i > h.last for i in ids)
        seen[most] = h.edges.count()
    assert max(seen.values()) < 0.6 * len(edges)


def test_large_clusters_are_not_cut(spark):
    n = 20_500
    edges = spark.range(n).select(F.col("id").alias("src"), F.explode(F.array(*(F.lit(10**6 + k).cast("long") for k in range(3)))).alias("dst"))
    own = d.cluster(d.fingerprints(edges, 2), 2, 100)
    assert own.select("cluster").distinct().count() == 1
    assert [(len(r.S), len(r.C)) for r in d.greedy_picks(edges, own, 6, 1).collect()] == [(n, 3)]
    # lists that differ are classes of their own
    edges = edges.union(edges.select("src", (F.col("src") + 2 * 10**6).alias("dst")).distinct())
    fixed = edges.select("src").distinct().select("src", F.lit("c").alias("cluster"))
    assert [(len(r.S), len(r.C)) for r in d.first_picks(edges, fixed).collect()] == [(n, 3)]
