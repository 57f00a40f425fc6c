"""Block extraction inside one task against the distributed rounds."""

import random

import numpy as np
import pytest
from densegraph.operators import local, store
from densegraph.session import ship


def blocks_of(df):
    return sorted((r.es, tuple(r.S), tuple(sorted(r.C))) for r in df.collect())


def jobs(spark, f):
    """The result of f, and how many jobs it ran."""
    sc = spark.sparkContext
    sc.setJobGroup("counted", "")
    out = f()
    n = len(sc.statusTracker().getJobIdsForGroup("counted"))
    sc.setLocalProperty("spark.jobGroup.id", None)
    return out, n


@pytest.mark.parametrize(("most", "loops"), [(3, True), (100, False)])
def test_one_task_finds_the_same_blocks(spark, monkeypatch, most, loops):
    ship(spark)
    rng = random.Random(most)
    rows = {(rng.randrange(40), rng.randrange(12)) for _ in range(200)} | {(s, t) for s in range(50, 60) for t in range(50, 60)} | {(s, t) for s in range(70, 75) for t in (1, 80, 81)} | {(3, 3)}
    g = spark.createDataFrame(sorted(rows), "src long, dst long")
    run = lambda: [(blocks_of(b), sorted(map(tuple, r.collect()))) for b, r in [store.extract_blocks(g, sizes=(12, 4), threshold=2, max_cluster=most, loops=loops)]][0]
    (here, rest), few = jobs(spark, run)
    monkeypatch.setattr(store, "LOCAL", -1)
    (there, other), many = jobs(spark, run)
    assert here == there and rest == other and few < many
    assert here and {(s, t) for _, x, y in here for s in x for t in y if s != t} | set(rest) == {(s, t) for s, t in rows if s != t}


@pytest.mark.parametrize("ahead", [2, 16])
def test_extraction_by_groups_is_that_of_their_pairs(spark, ahead):
    sizes = [1, 2, 3, 40, 70, 100]
    rows = [(g, 1000 * (7 * i % 600) + g) for g, n in enumerate(sizes) for i in range(n)] + [(None, 5), (3, None)]
    groups = spark.createDataFrame(rows, "group int, id long")
    pairs = groups.alias("a").join(groups.alias("b"), "group").where("a.id <> b.id").selectExpr("a.id AS src", "b.id AS dst")
    for threshold in (1, 10):
        want = store.extract_blocks(pairs, (500, 100, 30, 6), threshold, loops=False)
        got = store.extract_from_groups(groups, (500, 100, 30, 6), threshold, ahead=ahead)
        assert set(map(str, got[0].select("es", "S", "C").collect())) == set(map(str, want[0].select("es", "S", "C").collect()))
        ids = [r.block for r in got[0].collect()]
        assert len(set(ids)) == len(ids) == want[0].count() > 20
        assert sorted(map(tuple, got[1].collect())) == sorted(map(tuple, want[1].collect())) != []


def test_extraction_by_groups_without_blocks(spark):
    groups = spark.createDataFrame([(1, 5), (1, 6), (2, 7)], "group int, id long")
    blocks, rest = store.extract_from_groups(groups, (6,))
    assert blocks.count() == 0 and sorted(map(tuple, rest.collect())) == [(5, 6), (6, 5)]
    blocks, rest = store.extract_from_groups(groups.where("false"))
    assert blocks.count() == 0 and rest.count() == 0


def test_clusters_without_room_are_not_walked(monkeypatch):
    walked = []
    monkeypatch.setattr(local, "pick_blocks", lambda lists, *a, **k: walked.append(lists) or [])
    x = np.arange(10)
    cls, dst = np.concatenate([np.repeat(x[:2], 2), np.repeat(x[2:6], 3)]), np.concatenate([np.tile([100, 101], 2), np.tile([200, 201, 202], 4)])
    local.extract(cls, dst, np.ones(len(cls), np.int64), (6,), 1)
    assert [sorted(w) for w in walked] == [[2, 3, 4, 5]]


def test_only_lists_with_room_for_a_block_are_walked(monkeypatch):
    """Rounds find what a walk of every list of a cluster finds, and lists that share one target alone are not walked."""
    rng = np.random.default_rng(3)
    rows = {(s, int(t)) for s in range(400) for t in rng.integers(0, 500, 12)} | {(s, 1000 + t) for s in range(20, 26) for t in range(4)} | {(s, 2000) for s in range(500, 560)} | {(s, 3000 + s) for s in range(500, 560)}
    walked, every = [], local.pick_blocks
    monkeypatch.setattr(local, "pick_blocks", lambda lists, *a, **k: walked.append(len(lists)) or every(lists, *a, **k))
    src, dst = (np.array(x) for x in zip(*sorted(rows), strict=True))
    for es in (4, 6, 15):
        lists = {}
        for s, t in sorted(rows):
            lists.setdefault(s, set()).add(t)
        want = []
        for group in local._clusters(lists, 2, 42, 100):
            f = {}
            for s in group:
                for t in lists[s]:
                    f[t] = f.get(t, 0) + 1
            want += every({s: sorted((t for t in lists[s] if f[t] > 1), key=lambda t: (-f[t], t)) for s in group}, es)
        walked.clear()
        left = local.Left(src, dst, np.ones(len(src), np.int64))
        found = left.round(es, 42, 2, 100, "product")
        assert sorted(found) == sorted(want) and sum(walked) < len(lists) // 2
        taken = {(s, t) for k, c in found for s in k for t in c}
        assert set(zip(*(x.tolist() for x in left.edges()), strict=True)) == rows - taken
