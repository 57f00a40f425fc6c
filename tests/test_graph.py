import random

import pytest
from densegraph.functions import measures as q
from densegraph.operators import discover as d
from densegraph.operators import flow, hubs, prepare, store
from densegraph.operators.local import reduce_edges
from densegraph.session import ship
from densegraph.storage import numbered

#: {1, 2, 3} → {2, 3, 4, 5} without 2 → 2 (3 → 3 is a real loop), and 1 ↔ 6.
WORKED = [(s, t) for s in (1, 2, 3) for t in (2, 3, 4, 5) if (s, t) != (2, 2)] + [(1, 6), (6, 1)]


@pytest.fixture
def frame(spark):
    ship(spark)
    return lambda rows: spark.createDataFrame(rows, "src long, dst long")


def pairs(df):
    return sorted(map(tuple, df.select("src", "dst").collect()))


def made(seed):
    rng = random.Random(seed)
    sets = [(rng.sample(range(40), rng.randrange(2, 8)), rng.sample(range(40), rng.randrange(2, 8))) for _ in range(5)]
    return sorted({(s, t) for a, b in sets for s in a for t in b} | {(rng.randrange(40), rng.randrange(40)) for _ in range(60)})


def test_worked_example(frame, spark):
    g = frame(WORKED)
    assert len(WORKED) == 13
    blocks = d.discover(g, es=6)
    (b,) = blocks.collect()
    assert (list(b.S), list(b.C)) == ([1, 2, 3], [2, 3, 4, 5])
    assert d.saving(3, 4, 2, "hub") == 5 and d.saving(3, 4, 2, "union") == 7
    h = hubs.reduce_graph(g, 6, 1)
    assert pairs(h.edges) == [(1, 6), (1, 7), (2, 7), (3, 7), (6, 1), (7, 2), (7, 3), (7, 4), (7, 5)]
    assert pairs(hubs.expand(h)) == sorted(WORKED)
    blocks, rest = store.extract_blocks(g, sizes=(6,), threshold=1)
    seq, bits = store.build_store(blocks)
    assert [r.node for r in seq.orderBy("pos").collect()] == [1, 2, 3, 4, 5]
    assert [r.bit for r in bits.orderBy("pos").collect()] == [1, 0, 1, 0, 0, 1, 0, 0, 1]
    assert pairs(rest) == [(1, 6), (6, 1)] and store.block_count(bits).first()[0] == 1
    ids = lambda *x: spark.createDataFrame([(i,) for i in x], "id long")
    assert pairs(store.store_out(seq, ids(2))) == [(2, 3), (2, 4), (2, 5)] and pairs(store.store_in(seq, ids(3))) == [(1, 3), (2, 3)] and pairs(store.store_out(seq, ids(4))) == []
    assert pairs(store.neighbors(seq, rest, prepare.split_loops(g)[1], ids(3))) == [(3, 2), (3, 3), (3, 4), (3, 5)]
    assert [store.density(seq, c).first().density for c in (True, False)] == [1.2, 1.0]
    assert d.classify(blocks).first().kind == "other"
    e = store.embedded(seq).first()
    assert (e.clique, e.only_sources, e.only_targets) == ([2, 3], [1], [4, 5])
    assert sorted(map(tuple, store.clique_participation(seq).collect())) == [(2, 1), (3, 1)]
    assert sorted(map(tuple, store.biclique_participation(seq).collect())) == [(1, 1, 0), (4, 0, 1), (5, 0, 1)]


@pytest.mark.parametrize("seed", range(3))
def test_reduction_and_store_lose_nothing(frame, seed):
    rows = made(seed)
    g = frame(rows)
    h = hubs.reduce_graph(g, 4, 3, max_cluster=10)
    assert pairs(hubs.expand(h)) == rows and pairs(hubs.expand(hubs.transposed(h))) == sorted((t, s) for s, t in rows)
    ids = prepare.nodes(g)
    assert pairs(hubs.out_neighbors(h, ids)) == rows and pairs(hubs.in_neighbors(h, ids)) == rows
    assert pairs(hubs.expand(hubs.reduce_partitioned(g, 3, 4, 3))) == rows
    blocks, rest = store.extract_blocks(g, sizes=(12, 4), threshold=1)
    seq, bits = store.build_store(blocks)
    real = prepare.split_loops(g)[1]
    assert pairs(store.neighbors(seq, rest, real)) == rows and pairs(store.neighbors(seq, rest, real, None, "in")) == rows
    inside = d.block_edges(blocks).select("src", "dst")
    assert inside.count() == inside.distinct().count()
    s = q.store_stats(blocks).first()
    assert s["length"] == seq.count() and bits.agg({"bit": "sum"}).first()[0] == 3 * s["blocks"] + 1
    assert all(len(b.S) * len(b.C) >= 4 for b in blocks.collect())


@pytest.mark.parametrize("gain", d.GAINS)
def test_picks_are_disjoint_blocks(gain):
    rng = random.Random(7)
    for _ in range(200):
        lists = {s: sorted(rng.sample(range(8), rng.randrange(0, 7))) for s in range(rng.randrange(1, 9))}
        left = {(s, t) for s, x in lists.items() for t in x}
        for own, targets in d.pick_blocks(lists, 4, gain):
            edges = {(s, t) for s in own for t in targets}
            assert len(own) > 1 and edges <= left and len(edges) >= 4 and d.saving(len(own), len(targets), len(set(own) & set(targets)), "union") > 0
            left -= edges


def test_edge_cases(frame, spark):
    cases = {
        "empty": [], "one loop": [(5, 5)], "swap": [(1, 2), (2, 1)], "star out": [(0, k) for k in range(1, 9)], "star in": [(k, 0) for k in range(1, 9)],
        "path": [(k, k + 1) for k in range(10)], "clique": [(a, b) for a in range(5) for b in range(5) if a != b], "biclique": [(a, 10 + b) for a in range(3) for b in range(4)],
        "equal lists": [(a, 1000 + b) for a in range(150) for b in range(5)], "large ids": [(2**31 + a, 2**40 + b) for a in range(3) for b in range(3)], "only loops": [(k, k) for k in range(4)],
    }
    for name, rows in cases.items():
        g = frame(rows)
        h = hubs.reduce_graph(g, 6, 2)
        assert pairs(hubs.expand(h)) == sorted(rows), name
        n = h.hubs.count()
        assert (n > 0) == (name in ("clique", "biclique", "equal lists", "large ids")), name  # a loop may split the sources of one
        if n:
            assert h.hubs.agg({"id": "min"}).first()[0] > h.last
    assert prepare.to_graph(spark.createDataFrame([(1, 2), (1, 2), (None, 3), (3, None)], "a int, b int"), "a", "b").count() == 1


def test_cliques_and_density(frame):
    k5 = frame([(a, b) for a in range(5) for b in range(5) if a != b])
    blocks, rest = store.extract_blocks(k5, sizes=(6,), threshold=1)
    assert d.classify(blocks).first().kind == "clique" and rest.count() == 0
    seq = store.build_store(blocks)[0]
    assert [store.density(seq, c).first().density for c in (False, True)] == [2.0, 2.5]
    c = q.coverage(blocks, k5).first()
    assert (c.edges, c.in_blocks, c.coverage) == (20, 20, 1.0)


def test_clusters_partition_and_refine(frame):
    g = frame(made(5))
    fp = d.fingerprints(g, 2)
    c = d.cluster(fp, 2, 3, min_size=1)
    assert c.count() == fp.count() == c.select("src").distinct().count()
    cut = d.cluster(d.fingerprints(frame([(s, t) for s in range(50) for t in (100, 101)]), 2), 2, 10, limit=20)
    assert cut.count() == 50 and cut.groupBy("cluster").count().agg({"count": "max"}).first()[0] < 50


def test_first_picks_of_both_engines(frame):
    g = frame(made(2))
    e = prepare.add_loops(prepare.split_loops(g)[0], prepare.nodes(g))
    c = d.cluster(d.fingerprints(e, 2), 2, 20)
    sql = {r.cluster: len(r.S) * len(r.C) for r in d.first_picks(e, c, 4).collect()}
    local = {r.cluster: len(r.S) * len(r.C) for r in d.mine_blocks(e, c, 4, allow_loss=True, most=1).collect()}
    assert sql == local


def test_one_part_is_the_local_reduction(frame):
    rows = [(s, t) for s, t in made(3) if s != t]
    own, found = reduce_edges(rows, 4, 3)
    assert len(own) <= len(rows) and all(h < 0 for h in found)


def test_recovery_measure(spark):
    t = spark.createDataFrame([(1, k) for k in range(5)] + [(2, k) for k in range(10, 14)], "clique long, node long")
    f = spark.createDataFrame([(7, k) for k in range(4)] + [(8, k) for k in range(10, 14)], "clique long, node long")
    r = q.recovery(t, q.match_cliques(t, f)).first()
    assert (r.found_cliques, r.are, r.precision, r.recall, r.share) == (2, 0.1, 1.0, round(8 / 9, 6), 1.0)


def test_orders_are_permutations(frame):
    g = frame(made(1))
    n = prepare.nodes(g).count()
    for order in (prepare.bfs_order(g), prepare.label_order(g), *(prepare.order_by(g, k) for k in ("natural", "reverse", "random", "degree"))):
        assert sorted(r.new for r in order.collect()) == list(range(n)) and order.select("old").distinct().count() == n
    chain = frame([(k, k + 1) for k in range(6)])
    assert {r.old: r.new for r in prepare.bfs_order(chain).collect()} == {k: k for k in range(7)}


def test_k2_size_is_that_of_the_codec(frame):
    from densegraph.functions import codecs

    rows = made(4)
    lists = {s: sorted(t for a, t in rows if a == s) for s, _ in rows}
    levels = max(max(e) for e in rows).bit_length()
    bits = q.k2_bits(frame(rows)).first()["bits"]
    assert abs(8 * len(codecs.encode_k2(lists)) - bits - (2 * levels.bit_length() - 1)) < 8


def test_flow_separates_cliques(frame):
    g = frame([(a + o, b + o) for o in (0, 10) for a in range(4) for b in range(4) if a != b])
    assert sorted(r.cluster for r in flow.flow_clusters(g).collect()) == [0] * 4 + [10] * 4


def test_numbers_follow_the_order(spark):
    df = spark.range(1000).selectExpr("id * 7919 % 1009 AS x")
    got = numbered(df.repartition(7), ["x"], "n", 5).orderBy("x").collect()
    assert [r.n for r in got] == list(range(5, 1005))


def test_nearest_vectors_are_of_all(spark, sf, monkeypatch):
    import numpy as np
    from densegraph.sources import graphs

    ship(spark)
    monkeypatch.setattr(graphs, "BLOCK", 150)
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "embedding").collect()
    rows = [(r.vec_id, list(r.embedding)) for r in rows] + [(10_000 + k, list(rows[0].embedding)) for k in range(15)] + [(20_000, [0.0] * 64), (None, [1.0] * 64), (20_001, None)]
    got = pairs(graphs.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(5), 10))
    good = sorted((i, x) for i, x in rows if i is not None and x is not None and any(x))
    x = np.array([np.array(x, np.float32) for _, x in good], float)
    x /= np.sqrt((x * x).sum(1))[:, None]
    score = np.rint(x @ x.T * 2.0**40)
    want = []
    for k, (i, _) in enumerate(good):
        order = [j for j in np.lexsort((np.arange(len(good)), -score[k])) if j != k][:10]
        want += [(i, good[j][0]) for j in order]
    assert got == sorted(want)


def test_vector_graph_crosses_labels(spark, sf):
    from densegraph.sources import graphs

    ship(spark)
    label = {r.vec_id: r.label for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()}
    got = pairs(graphs.graph(spark, sf, "vec_knn"))
    assert len(got) == 10 * len(label) and any(label[a] != label[b] for a, b in got)
