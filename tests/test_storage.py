import os
import subprocess
import sys
from pathlib import Path

from pyspark.sql import functions as F

from nnvote.sources import storage

ROOT = Path(__file__).resolve().parent.parent


def test_written_tables_are_read_back_and_discarded(spark):
    df = storage.materialize(spark.range(7).withColumn("x", F.col("id") * 2), "t")
    assert df.count() == 7 and storage.shared_dir(spark) in df.inputFiles()[0].replace("file://", "")
    storage.discard(df)
    assert not Path(df.inputFiles()[0].replace("file://", "")).exists()
    assert storage.materialize(spark.range(0), "none").count() == 0


def test_a_session_without_checkpoint_dir(tmp_path):
    """Settings that are fixed at start are left alone; a temporary folder serves."""
    code = (
        "from pyspark.sql import SparkSession; s = SparkSession.builder.master('local[2]').config('spark.ui.enabled', 'false').getOrCreate()\n"
        "from nnvote.sources import storage; assert s.conf.get('spark.checkpoint.dir', None) is None\n"
        "assert storage.materialize(s.range(5)).count() == 5\n"
        "import __spark_entry__ as e; assert e.entry(s).count() > 0"
    )
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True, timeout=200, env=os.environ | {"SPARK_CONF_DIR": str(tmp_path)})


def test_scratch_tables_go_and_kept_ones_stay(spark):
    there = lambda df: Path(df.inputFiles()[0].replace("file://", "")).exists()
    with storage.scratch() as outer:
        with storage.scratch() as inner:
            a, b = (storage.materialize(spark.range(n), "s") for n in (3, 4))
            inner.append(b)
        assert not there(a) and b.count() == 4
        c = storage.materialize(spark.range(5), "s")
        outer.append(c)
    assert not there(b) and there(c)


def test_a_cluster_needs_a_shared_folder(spark, monkeypatch):
    import pytest

    class Elsewhere:
        conf = type("C", (), {"get": staticmethod(lambda *a: None)})
        sparkContext = type("S", (), {"getConf": staticmethod(lambda: type("C", (), {"get": staticmethod(lambda *a: None)})), "master": "spark://host:7077"})

    with pytest.raises(ValueError):
        storage.shared_dir(Elsewhere)
