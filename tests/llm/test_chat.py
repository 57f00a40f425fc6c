from pyspark.sql import functions as F

from densegraph.llm import chat
from densegraph.llm.queries import QUERIES


def test_pairs(spark):
    rows = [
        (1, 0, "system", "be kind"), (1, 1, "user", "hi"), (1, 2, "assistant", "hello"), (1, 3, "user", "bye"), (1, 4, "assistant", "so long"), (1, 4, "assistant", "so long"),
        (2, 2, "assistant", "what?"), (2, 1, "user", "hi"), (2, 0, "system", "be kind"),
        (3, 0, "user", "same"), (4, 0, "user", "same"),
        (5, None, None, None), (5, 1, "assistant", ""), (6, 0, "user", "é" * 100000),
        (7, 0, "user", "alone"), (None, 0, "user", "nobody"),
    ]
    df = spark.createDataFrame([(*r, "x", 1) for r in rows], "conv_id long, turn long, role string, text string, turns string, a int").repartition(5)
    turns = chat.conversations(df)
    assert turns.count() == 7
    keyed = turns.selectExpr("turns", "int((conv_id + 1) / 2) AS pair_id", "conv_id % 2 AS side", "'q' AS prompt")
    got = {r.pair_id: r for r in chat.preference_pairs(keyed.where("side = 1"), keyed.where("side = 0")).collect()}
    assert sorted(got) == [1, 2, 3]
    one = got[1]
    assert (one.n_prompt_turns, one.prompt) == (2, "<|system|>\nbe kind<|end|>\n<|user|>\nhi<|end|>\n")
    assert one.chosen == "<|assistant|>\nhello<|end|>\n<|user|>\nbye<|end|>\n<|assistant|>\nso long<|end|>\n"
    assert [one.chosen[a:b] for a, b in one.chosen_mask] == ["hello<|end|>\n", "so long<|end|>\n"]
    assert [one.rejected[a:b] for a, b in one.rejected_mask] == ["what?<|end|>\n"]
    assert (got[2].n_prompt_turns, got[2].chosen, got[2].rejected, got[2].chosen_mask) == (1, "", "", [])
    assert (got[3].n_prompt_turns, got[3].prompt, got[3].chosen) == (0, "", "<||>\n<|end|>\n<|assistant|>\n<|end|>\n") and len(got[3].rejected) > 100000
    assert chat.preference_pairs(keyed.limit(0), keyed).count() == 0


def test_answers_replaced(spark):
    rows = [
        (0, 0, "user", "q"), (0, 1, "assistant", "first"), (0, 2, "user", "and"), (0, 3, "assistant", "a"), (0, 4, "user", "ok"),
        (1, 0, "user", "r"), (1, 1, "assistant", "b"), (2, 0, "user", "none"), (3, 0, "assistant", "c"), (5, 0, "assistant", "same"), (4, 0, "assistant", "same"),
    ]
    turns = chat.conversations(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    got = {r.pair_id: r for r in chat.formatted(chat.answered_otherwise(turns)).collect()}
    assert {k: r.n_prompt_turns for k, r in got.items()} == {0: 3, 1: 1, 2: 1, 3: 0, 4: 1, 5: 1}
    assert (got[0].chosen, got[0].rejected) == ("<|assistant|>\na<|end|>\n<|user|>\nok<|end|>\n", "<|assistant|>\nb<|end|>\n<|user|>\nok<|end|>\n")
    assert got[3].rejected == "<|assistant|>\n<|end|>\n" and got[3].rejected_mask == [(14, 22)]
    assert chat.formatted(chat.answered_otherwise(turns.limit(0))).count() == 0


def test_query(spark, sf):
    """One row a conversation; prompt and completion together are the conversation."""
    rows = {r.pair_id: r for r in QUERIES["op6_preference_pairs"](spark, sf).collect()}
    whole = chat.conversations(spark.read.parquet(f"{sf}/conversations.parquet")).select("conv_id", chat.render(F.col("turns")).alias("t"))
    assert {r.conv_id: r.t for r in whole.collect()} == {k: r.prompt + r.chosen for k, r in rows.items()}
    assert sum(r.n_prompt_turns > 0 for r in rows.values()) > 0.9 * len(rows)
