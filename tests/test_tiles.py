import random

import pytest
from densegraph.functions import codecs, tiles
from densegraph.operators.lists import by_lists
from densegraph.session import ship


def edges_of(seed, n=400):
    rng = random.Random(seed)
    return sorted({(rng.randrange(n) * rng.choice([1, 1, 37]), rng.randrange(n)) for _ in range(900)} | {(5, 5), (10**10, 3), (3, 10**10)})


@pytest.mark.parametrize("width", [2, 64, 1024])
def test_neighbours_both_ways(spark, width):
    own = edges_of(width)
    df = spark.createDataFrame(own + own[:9], "src long, dst long")
    t = tiles.encode_tiles(df, width)
    ids = sorted({x for e in own for x in e})[::3] + [777777, None]
    q = spark.createDataFrame([(i,) for i in ids], "id long")
    assert sorted(map(tuple, tiles.tile_neighbors(t, q, "out", width).collect())) == [e for e in own if e[0] in ids]
    assert sorted(map(tuple, tiles.tile_neighbors(t, q, "in", width).collect())) == [e for e in own if e[1] in ids]
    levels = width.bit_length() - 1
    want = 4 * sum(len({(s >> k, d >> k) for s, d in own}) for k in range(1, levels + 1))
    assert sum(r.nbits for r in t.collect()) == want
    assert tiles.encode_tiles(df.limit(0), width).count() == 0


@pytest.mark.parametrize("width", [2, 1024])
def test_classes_give_the_same_tiles(spark, width):
    ship(spark)
    own = sorted({*edges_of(width)[:300], (5, 5), (10**10, 3)} | {(s, t) for s in range(0, 9000, 900) for t in range(0, 9000, 900) if s != t})
    df = spark.createDataFrame(own, "src long, dst long")
    rows = lambda t: sorted((r.band, r.site, bytes(r.payload), r.nbits) for r in t.collect())
    assert rows(tiles.encode_lists(by_lists(df), width)) == rows(tiles.encode_tiles(df, width))


def test_width_is_a_power_of_two(spark):
    with pytest.raises(ValueError):
        tiles.encode_tiles(spark.createDataFrame([(1, 2)], "src long, dst long"), 100)


@pytest.mark.parametrize("name", list(codecs.CODECS))
def test_codec_neighbours(spark, name):
    own = edges_of(1)
    seg = codecs.encode(spark.createDataFrame(own, "src long, dst long"), name, width=64)
    ids = sorted({s for s, _ in own})[::4] + [888888]
    q = spark.createDataFrame([(i,) for i in ids + ids[:5]], "id long")
    assert sorted(map(tuple, codecs.neighbors(seg, name, q, width=64).collect())) == [e for e in own if e[0] in ids]
