"""Filtering stages with null and repeated ids: verdicts are the rows' own."""

from collections import Counter

from nnvote.llm import exact_dedup, near_dedup, quality

SCHEMA = "doc_id long, text string, lang string"
LONG = " ".join(f"w{i}" for i in range(400))


def kept(df):
    return Counter((r.doc_id, r.text) for r in df.collect())


def test_exact_keeps_one_row_of_each_text(spark):
    rows = [(None, "a b"), (None, "ab"), (None, "solo"), (None, "solo"), (7, "x"), (7, "y"), (3, "y"), (5, "z"), (5, "z"), (5, "z  "), (8, None), (None, "")]
    docs = spark.createDataFrame([(*r, "en") for r in rows], SCHEMA).repartition(3)
    want = {(None, "a b"): 1, (None, "solo"): 1, (7, "x"): 1, (3, "y"): 1, (5, "z  "): 1}
    got = kept(exact_dedup.without_copies(docs))
    empty = {k: got.pop(k) for k in [(None, ""), (8, None)] if k in got}
    assert got == want and empty == {(None, ""): 1}


def test_near_keeps_one_row_of_each_component(spark):
    rows = [(4, LONG), (None, LONG.upper()), (None, "alone with other words here"), (9, LONG + "\n"), (9, "nine of its own kind of text"), (None, "twice the same text in here"), (None, "twice  the same text in here"), (6, "six six"), (6, "six six")]
    docs = spark.createDataFrame([(*r, "en") for r in rows], SCHEMA).repartition(3)
    got = kept(near_dedup.without_near_copies(docs))
    twice = [k for k in got if (k[1] or "").startswith("twice")]
    assert len(twice) == 1 and got.pop(twice[0]) == 1
    assert got == {(4, LONG): 1, (None, "alone with other words here"): 1, (9, "nine of its own kind of text"): 1, (6, "six six"): 1}


def test_quality_rejects_rows_not_ids(spark):
    good = [(i, "the cat sat on the mat and the dog ate the food of the cat", "en") for i in range(40)]
    bad = "zq!9 " + " ".join(f"§{i}x!{i}" for i in range(200))
    odd = [(None, good[0][1], "en"), (None, bad, "en"), (77, good[0][1], "en"), (77, bad, "en")]
    docs = spark.createDataFrame(good + odd, SCHEMA).repartition(3)
    labels = spark.createDataFrame([(i, 1) for i in range(40)], "doc_id long, quality int")
    got = kept(quality.trusted_quality(docs, labels))
    assert got == Counter((i, t) for i, t, _ in good) + Counter([(None, good[0][1]), (77, good[0][1])])
