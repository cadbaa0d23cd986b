import hashlib
import re

import pytest
from pyspark.sql import functions as F

from nnvote.llm import exact_dedup
from nnvote.sources.tables import table

SCHEMA = "doc_id long, text string, h string, kept string"
ROWS = [
    (5, "a b", "x", "y"), (3, "ab", "x", "y"), (9, "a\tb\n", "x", "y"), (1, None, None, None), (2, "", "", ""), (4, " \x0b\x0c\r", "x", "y"),
    (6, " ab", "x", "y"), (7, "é" * 3, "x", "y"), (8, "é é é", "x", "y"), (10, "z" * 200_000, "x", "y"), (11, "z " * 200_000, "x", "y"), (3, "ab", "x", "y"), (None, "solo", "x", "y"),
]


def brute(rows):
    norm = {n: re.sub(r"[\x20\x09-\x0D]", "", t or "") for n, (_, t, *_) in enumerate(rows)}
    out = []
    for n, (i, _, *_) in enumerate(rows):
        group = [(-len(r[1] or ""), r[0]) for m, r in enumerate(rows) if norm[m] == norm[n]]
        keep = min(group, key=lambda g: (g[0], g[1] is not None, g[1] or 0))[1]
        out.append((i, keep, len(group), i == keep, hashlib.sha256(norm[n].encode()).hexdigest()))
    return sorted(out, key=repr)


def got(df):
    return sorted(((r.doc_id, r.keep_id, r.group_size, r.kept, r.text_sha256) for r in df.collect()), key=repr)


def test_odd_rows(spark):
    docs = spark.createDataFrame(ROWS, SCHEMA).repartition(3)
    assert got(exact_dedup.exact_dedup(docs)) == brute(ROWS)
    assert exact_dedup.exact_dedup(docs.limit(0)).count() == 0


@pytest.mark.parametrize("weak", [lambda c: F.lit(b"same"), lambda c: F.substring(F.unhex(F.md5(c)), 1, 1)])
def test_colliding_hashes_merge_nothing(spark, weak):
    docs = spark.createDataFrame(ROWS, SCHEMA)
    assert got(exact_dedup.exact_dedup(docs, hash_fn=weak)) == brute(ROWS)


def test_shuffled_join_of_hot_groups(spark, monkeypatch):
    rows = [(i, "hot" if i % 3 else f"t{i % 40}", "", "") for i in range(600)]
    monkeypatch.setattr(exact_dedup, "bounded", lambda df, n, size: (df, False))
    docs = spark.createDataFrame(rows, SCHEMA)
    assert got(exact_dedup.exact_dedup(docs, hot_rows=50, salts=7)) == brute(rows)


def test_kept_rows_have_all_columns(spark):
    docs = spark.createDataFrame(ROWS, SCHEMA)
    kept = exact_dedup.without_copies(docs)
    assert kept.columns == docs.columns
    assert sorted({r.doc_id or -1 for r in kept.collect()}) == [-1, 4, 6, 8, 9, 11]


def test_plan_has_no_python(spark):
    plan = exact_dedup.exact_dedup(table(spark, "/root/testdata/sf0.001", "documents"))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
