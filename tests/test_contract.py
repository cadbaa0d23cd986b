"""The driver's contract, the relational joins and streaming rules that SQL doesn't cover."""

import subprocess
import sys
from pathlib import Path

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as contract
from nnvote import registry
from nnvote.operators import joins
from nnvote.streaming import pipelines

ROOT = Path(__file__).resolve().parent.parent


def test_names_and_columns(spark):
    assert set(contract.oracle_sql()) <= set(contract.queries())
    out = contract.entry(spark)
    assert out.columns == ["query_id", "rank", "vec_id", "dist2", "dist"] and out.count() > 0


def test_the_rest_imports_without_the_training_data_operators(tmp_path):
    """With nnvote/llm and corpus_pipeline.py gone, the contract still imports and lists the library's queries."""
    import shutil

    shutil.copytree(ROOT / "nnvote", tmp_path / "nnvote", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'knn_exact' in q and not [n for n in q if n.startswith('op')] and 'pipeline' not in q; e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, timeout=120)


@pytest.mark.parametrize("name", ["rel_join_asof", "rel_prefix_sum", "knn_exact", "stream_dedup"])
def test_some_registered_queries_run(spark, name):
    assert registry.queries()[name](spark, "/root/testdata/sf0.001").count() > 0


def test_asof_directions_and_tolerance(spark):
    left = spark.createDataFrame([(1, 10), (1, 20), (1, 31), (2, 5)], "k long, s long").select("k", F.timestamp_seconds("s").alias("t"))
    right = spark.createDataFrame([(1, 8, "a"), (1, 20, "b"), (1, 40, "c")], "k long, s long, v string").select("k", F.timestamp_seconds("s").alias("t"), "v")
    pick = lambda **how: [r.v for r in joins.asof_join(left, right, ["k"], "t", ["v"], **how).orderBy("k", "t").collect()]
    assert pick() == ["a", "b", "b", None]
    assert pick(direction="forward") == ["b", "b", "c", None]
    assert pick(direction="nearest") == ["a", "b", "c", None]
    assert pick(tolerance=5) == ["a", "b", None, None]


def test_salted_and_range_joins_equal_plain_ones(spark):
    big = spark.range(400).select((F.col("id") % 3).alias("k"), "id")
    small = spark.createDataFrame([(0, "x"), (1, "y"), (1, "z")], "k long, v string")
    for how in ("inner", "left", "left_semi", "left_anti"):
        a, b = joins.salted_join(big, small, ["k"], 5, how), big.join(small, "k", how)
        assert sorted(map(tuple, a.select(*b.columns).collect()), key=repr) == sorted(map(tuple, b.collect()), key=repr)
    with pytest.raises(ValueError):
        joins.salted_join(big, small, ["k"], how="right")
    ranges = spark.createDataFrame([(-7, 3), (0, 0), (10, 47)], "lo long, hi long")
    points = spark.range(-20, 60).select(F.col("id").alias("p"))
    a = joins.range_join(points, ranges, "p", "lo", "hi", 10).select("p", "lo", "hi")
    b = points.join(ranges, F.col("p").between(F.col("lo"), F.col("hi"))).select("p", "lo", "hi")
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_late_rows_are_dropped(spark, tmp_path):
    """The second batch brings an hour that the watermark has closed."""
    src = str(tmp_path / "src")
    first = spark.createDataFrame([(1, 3600 * 10), (2, 3600 * 20)], "event_id long, s long")
    late = spark.createDataFrame([(3, 3600 * 5), (4, 3600 * 30), (5, 3600 * 40)], "event_id long, s long")
    shape = lambda df: df.select("event_id", F.timestamp_seconds("s").cast("timestamp_ntz").alias("ts"), F.lit("view").alias("event_type")).coalesce(1)
    (tmp_path / "src").mkdir()
    stream = pipelines.read_files(spark, src, shape(first).schema)
    for df in (first, late):
        shape(df).write.mode("append").parquet(src)
        pipelines.run_available(pipelines.event_windows(stream), str(tmp_path / "state"), path=str(tmp_path / "out"))
    hours = sorted(r.start.hour + 24 * (r.start.day - 1) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    assert 5 not in hours and hours[:2] == [10, 20]


def test_replayed_batches_change_nothing(spark, tmp_path):
    from nnvote.functions.hashing import make_base
    from nnvote.sources import vectors

    vecs = vectors.embeddings(spark, "/root/testdata/sf0.001").filter("vec_id < 40")
    vecs.repartition(2).write.parquet(str(tmp_path / "v"))
    base = make_base(64, 4, 3, 1000)
    for state in ("s1", "s2"):  # a lost checkpoint replays everything under the same batch numbers
        pipelines.ingest_postings(pipelines.read_files(spark, str(tmp_path / "v"), vecs.schema), base, str(tmp_path / "p"), str(tmp_path / state))
    assert spark.read.parquet(str(tmp_path / "p")).count() == 40 * 4


@pytest.mark.parametrize("name", ["delta_ranges_worked_example", "layout_plan", "level_ranges_worked_example", "params_table", "query_cost_model", "rel_cte_recursive"])
def test_worked_figures_come_from_given_tables(spark, tmp_path, name):
    """They fail where the tables are missing, and follow what the tables hold."""
    run = registry.queries()[name]
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist"):
        run(spark, str(tmp_path)).count()
    a, b = (run(spark, f"/root/testdata/{sf}") for sf in ("sf0.001", "sf0.01"))
    assert not b.exceptAll(a).isEmpty()


def test_the_single_tree_has_the_keys_of_its_sql(spark):
    """At a scale other than the one that the SQL was written at."""
    from nnvote.plans import votes

    key, _, _ = votes.z_sizes(votes.SQL_OBJECTS)
    forest, _, budget = votes._forest(spark, "/root/testdata/sf0.01", False)
    assert forest.k == key and budget == votes.z_sizes(votes.SQL_OBJECTS)[2]
    wide, _, _ = votes._forest(spark, "/root/testdata/sf0.01", True)
    assert wide.trees == votes.z_sizes(votes.sets(spark, "/root/testdata/sf0.01")[0].count())[1]
