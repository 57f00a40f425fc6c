import random

import pytest
from densegraph.functions import codecs


def lists(seed):
    rng = random.Random(seed)
    base = sorted(rng.sample(range(400), 30))
    out = {}
    for s in rng.sample(range(5000), 60):
        x = set(rng.sample(base, rng.randrange(1, 20))) | {rng.randrange(1 << rng.choice([3, 9, 33])) for _ in range(rng.randrange(0, 4))}
        out[s] = sorted(x)
    out[7] = out[max(out)]
    out[2**31 + 5] = [2**31 + 5, 2**33]
    return dict(sorted(out.items()))


@pytest.mark.parametrize("name", list(codecs.CODECS))
@pytest.mark.parametrize("seed", range(4))
def test_round_trip(name, seed):
    own = lists(seed)
    enc, dec = codecs.CODECS[name]
    assert {s: x for s, x in dec(enc(own)).items() if x} == own


@pytest.mark.parametrize("name", list(codecs.CODECS))
def test_on_tables(spark, name):
    edges = spark.createDataFrame([(s, d) for s, x in lists(9).items() for d in x], "src long, dst long")
    seg = codecs.encode(edges, name, width=256)
    assert codecs.decode(seg, name).exceptAll(edges).count() == 0 and codecs.decode(seg, name).count() == edges.count()
    assert sorted(map(tuple, codecs.out_lists(seg, name, 100, 900).collect())) == sorted(map(tuple, edges.where("src between 100 and 900").collect()))
    assert codecs.encode(edges.limit(0), name).count() == 0


def test_order_of_sizes():
    own = {s: list(range(1000, 1040)) for s in range(200)}
    size = {n: len(codecs.CODECS[n][0](own)) for n in codecs.CODECS}
    assert size["merge"] < size["plain"] / 20 and size["reference"] < size["plain"] / 20 and size["chunk"] < size["plain"] / 20 and size["k2"] < size["plain"]
