import random
import re

import pytest
from densegraph.llm import neardup
from densegraph.llm.queries import QUERIES

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(t):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute(rows, percent):
    """rows: (id, text) with ids that aren't null; the components of all pairs, by exact Jaccard."""
    sets = [(i, shingles(t)) for i, t in rows]
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    inverted = {}
    for k, (_, s) in enumerate(sets):
        for g in s:
            inverted.setdefault(g, []).append(k)
    seen = set()
    for own in inverted.values():
        for x in own:
            for y in own:
                if x < y and (x, y) not in seen:
                    seen.add((x, y))
                    (i, a), (j, b) = sets[x], sets[y]
                    if 100 * len(a & b) >= percent * len(a | b):
                        p, q = find(i), find(j)
                        root[max(p, q)] = min(p, q)
    return sorted((i, len(s), find(i), find(i) == i) for i, s in sets)


def made(seed):
    """Near copies of a few texts at all distances, chains, copies of copies, short and empty texts."""
    rng = random.Random(seed)
    vocabulary = [f"w{k}" for k in range(3000)]
    out = []
    for base in range(6):
        text = [rng.choice(vocabulary) for _ in range(rng.choice([3, 7, 30, 90, 300, 900]))]
        for _ in range(25):
            new = list(text)
            for _ in range(rng.choice([0, 0, 1, 1, 2, 3, 5, 9])):
                new[rng.randrange(len(new))] = rng.choice(vocabulary).upper() if rng.random() < 0.2 else rng.choice(vocabulary)
            if rng.random() < 0.3:
                text = new
            if rng.random() < 0.2:
                new = new + [rng.choice(vocabulary) for _ in range(rng.randrange(1 + len(new) // 8))]
            out.append(" ".join(new))
    out += [None, "", " \n", "a b", "A  b", "a b c d e", "passage " * 400]
    return [(k * 7 % 1009, t) for k, t in enumerate(out)]


@pytest.mark.parametrize("seed,percent", [(1, 85), (2, 80), (3, 85)])
def test_components_are_those_of_all_pairs(spark, seed, percent):
    rows = made(seed)
    df = spark.createDataFrame([(*r, "x", 1, None) for r in rows], "doc_id long, text string, sketch string, n int, component string").repartition(6)
    got = sorted(tuple(r) for r in neardup.near_duplicates(df, percent).collect())
    assert got == brute(rows, percent)


def test_nulls_repeats_and_nothing(spark):
    text = " ".join(f"v{k}" for k in range(60))
    df = spark.createDataFrame([(None, text), (9, text), (9, text), (4, text), (4, "other words stand here now"), (2, "other words stand here now"), (None, None)], "doc_id long, text string")
    got = sorted((tuple(r) for r in neardup.near_duplicates(df).collect()), key=str)
    assert got == sorted([(None, 56, None, True), (9, 56, 2, False), (9, 56, 2, False), (4, 56, 2, False), (4, 1, 2, False), (2, 1, 2, True), (None, 0, None, True)], key=str)
    assert neardup.near_duplicates(df.limit(0)).count() == 0


def test_query(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    assert sorted(tuple(r) for r in QUERIES["op3_bottom_k_near_duplicates"](spark, sf).collect()) == brute(rows, 85)
