import random

from densegraph.llm import sentences
from densegraph.llm.queries import QUERIES


def brute(rows, run):
    first, out = {}, []
    key = lambda i: (i is not None, i or 0)
    runs = []
    for i, t in rows:
        each = [" ".join(s.lower().split()) for s in sentences.sentences(t or "")]
        runs.append([tuple(each[k : k + run]) for k in range(len(each) - run + 1)])
        for k, r in enumerate(runs[-1]):
            first[r] = min(first.get(r, (*key(i), k)), (*key(i), k))
    for (i, t), own in zip(rows, runs, strict=True):
        each = sentences.sentences(t or "")
        gone = {k + j for k, r in enumerate(own) if (*key(i), k) > first[r] for j in range(run)}
        out.append((i, len(each), len(gone), "".join(s for k, s in enumerate(each) if k not in gone)))
    return sorted(out, key=str)


def test_sentences_make_up_the_text():
    for t in ["", " ", "\n\n", "One. Two!  Three?\nFour", "a " * 100, "No end", 'He said "no." She: (yes!) ok... e.g. x', "x" * 5000]:
        assert "".join(sentences.sentences(t)) == t
    assert max(len(s.split()) for s in sentences.sentences("w " * 100)) == sentences.LONGEST


def test_against_brute_force(spark):
    rng = random.Random(4)
    pool = [" ".join(rng.choice("abcdefghij") for _ in range(rng.randrange(1, 30))) + rng.choice(". ! ?".split()) for _ in range(60)]
    rows = [(k * 7 % 53, " ".join(rng.choice(pool[:20]) if rng.random() < 0.6 else f"own {k} {j}." for j in range(rng.randrange(0, 30)))) for k in range(50)]
    rows += [(100, None), (101, ""), (None, " ".join(pool)), (102, "\n".join(pool[5:40]).upper()), (103, pool[3] * 3000), (104, rows[0][1]), (104, rows[0][1])]
    df = spark.createDataFrame([(*r, "t", 5) for r in rows], "doc_id long, text string, blob string, tag int").repartition(6)
    for run in (2, 3, 5):
        got = sentences.remove_repeats(df, run).collect()
        assert sorted(((r.doc_id, r.n_sentences, r.n_removed, r.kept_text) for r in got), key=str) == brute(rows, run)
    assert sentences.remove_repeats(df.limit(0)).count() == 0


def test_query(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = QUERIES["op2_sentence_spans"](spark, sf).collect()
    assert sorted(((r.doc_id, r.n_sentences, r.n_removed, r.kept_text) for r in got), key=str) == brute(rows, 3)


def test_passages_inside_other_sentences(spark):
    """Every repeated passage of 50 words loses a run, at any offset in host sentences without ends."""
    rng = random.Random(8)
    words = lambda n: [f"w{rng.randrange(3000)}" for _ in range(n)]
    rows = []
    for k in range(300):
        passage = words(50)
        if k % 2:  # sentences of 12 words
            passage = [w + "." if i % 12 == 11 else w for i, w in enumerate(passage)]
        rows += [(2 * k, " ".join(words(rng.randrange(40)) + passage + words(20))), (2 * k + 1, " ".join(words(rng.randrange(40)) + passage + words(20)))]
    got = {r.doc_id: r.n_removed for r in sentences.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert not any(got[2 * k] for k in range(300))
    assert all(got[2 * k + 1] >= 3 for k in range(300))
