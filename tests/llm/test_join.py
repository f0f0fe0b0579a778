"""The shingle join where groups are large, ids are missing or repeated, and bounds are tight."""

import random

import numpy as np

from streamcut.llm import jaccard

from test_operators import brute_components, by_id


def words(r, n):
    return [f"w{r.randint(0, 10**7)}" for _ in range(n)]


def changed(r, base, k):
    out = list(base)
    for _ in range(k):
        out[r.randrange(len(out))] = f"x{r.randint(0, 10**7)}"
    return out


def test_bit_rows_bound_the_intersection():
    r = np.random.default_rng(5)
    for _ in range(300):
        pool = r.integers(-(1 << 62), 1 << 62, 900)
        a, b = (np.unique(r.choice(pool, r.integers(1, 700))) for _ in range(2))
        shared = len(np.intersect1d(a, b))
        x, y = jaccard.bit_row(a), jaccard.bit_row(b)
        assert shared <= jaccard.most_shared(len(a), x, y) <= len(a) and shared <= jaccard.most_shared(len(b), y, x)
        assert (jaccard.folded(x, 8) == jaccard.folded(jaccard.folded(x, max(8, len(x) // 2)), 8)).all()


def test_large_groups_and_near_misses_equal_brute_force(spark):
    """A family of some hundred copies of copies, with many texts just beyond the threshold."""
    r = random.Random(21)
    texts, base = [], words(r, 120)
    texts += [" ".join(changed(r, base, r.randint(1, 5))) for _ in range(220)]
    texts += [" ".join(changed(r, base, r.randint(5, 9))) for _ in range(60)]
    for _ in range(30):
        texts.append(" ".join(changed(r, r.choice(texts[:220]).split(), r.randint(1, 4))))
    passage = words(r, 30)
    texts += [" ".join(words(r, r.randint(5, 60)) + passage + words(r, r.randint(0, 30))) for _ in range(80)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(6)
    got = {i: (x["n_shingles"], x["component_id"]) for i, x in by_id(jaccard.components(df)).items()}
    assert got == brute_components(list(enumerate(texts)))


def test_rows_without_an_id_link_what_they_link(spark):
    """Texts 1 and 3 are linked only through a text that no row with an id holds."""
    r = random.Random(2)
    base = words(r, 110)
    one, two = list(base), list(base)
    one[8] = one[30] = "a"
    two[60] = two[90] = "b"
    text = {1: " ".join(one), 3: " ".join(two)}
    assert {c for _, c in brute_components([(1, text[1]), (2, " ".join(base)), (3, text[3])]).values()} == {1}
    assert len({c for _, c in brute_components(list(text.items())).values()}) == 2
    df = spark.createDataFrame([(1, text[1]), (None, " ".join(base)), (3, text[3]), (None, None)], "doc_id long, text string")
    got = {(x["doc_id"], x["component_id"]) for x in jaccard.components(df).where("doc_id is not null").collect()}
    assert got == {(1, 1), (3, 1)}
    assert jaccard.keep_one(df).count() == 3  # the rows without an id stay


def test_repeated_ids_leave_one_row(spark):
    df = spark.createDataFrame([(5, "a b c d e f g"), (5, "a b c d e f g"), (7, "A b c d e f g"), (8, "z")], "doc_id long, text string")
    assert sorted(r["doc_id"] for r in jaccard.keep_one(df).collect()) == [5, 8]


def test_very_long_texts(spark):
    r = random.Random(3)
    long = words(r, 60_000)
    df = spark.createDataFrame([(0, " ".join(long)), (1, " ".join(changed(r, long, 900))), (2, " ".join(words(r, 50_000)))], "doc_id long, text string")
    assert [x["component_id"] for _, x in sorted(by_id(jaccard.components(df)).items())] == [0, 0, 2]
