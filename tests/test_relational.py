import __spark_entry__ as entry
from densegraph.session import ship


def test_best_of_equal_prices_is_the_first(spark, tmp_path):
    rows = [(k, 1, float(p)) for k, p in enumerate([5, 9, 9, 2, 2, 9, 7, 2])]
    spark.createDataFrame(rows[::-1], "o_orderkey long, o_custkey long, o_totalprice double").coalesce(1).write.parquet(f"{tmp_path}/orders.parquet")
    assert [tuple(r) for r in entry.queries()["r46_best"](spark, str(tmp_path)).collect()] == [(1, 1, 3)]


def test_blocks_are_expanded_in_pieces(spark, monkeypatch):
    from densegraph.operators import companions

    ship(spark)
    monkeypatch.setattr(companions, "CALL", (2, 3))
    df = companions.expand_blocks(spark.createDataFrame([(list(range(5)), list(range(10, 17))), ([7], [7]), ([], [1])], "S array<long>, C array<long>"))
    assert sorted(map(tuple, df.collect())) == sorted([(s, t) for s in range(5) for t in range(10, 17)] + [(7, 7)])


def test_blocks_are_expanded_in_batches(spark, tmp_path):
    """By Arrow batches, in as many tasks as there are pieces; customers without a nation or a segment are in no block."""
    rows = [(k, k % 2 if k < 8 else None, "a" if k < 9 else None) for k in range(10)]
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    df = entry.queries()["r105_table_function"](spark, str(tmp_path))
    assert sorted(map(tuple, df.collect())) == sorted((a, b) for a in range(8) for b in range(8) if a % 2 == b % 2)
    assert "ArrowEvalPythonUDTF" in df._jdf.queryExecution().executedPlan().toString()
