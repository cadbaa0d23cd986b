"""Written intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


#: Folder of this process where the session names none.
_own: list[str] = []
#: Tables written inside each open scratch block.
_blocks: list[list[DataFrame]] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Where it is unset a temporary folder of this process serves a local master;
    on a cluster that is an error, since no other machine could read it."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="nnvote-"))
    return _own[0]


def _file_system(spark: SparkSession, path: str):
    return spark._jvm.org.apache.hadoop.fs.Path(path).getFileSystem(spark._jsc.hadoopConfiguration())


def materialize(df: DataFrame, name: str = "t", compression: str | None = None) -> DataFrame:
    """Write df once as parquet in the shared folder and return a scan of it.

    It cuts the lineage like a reliable checkpoint, survives lost executors, is
    columnar, and computes df once (Dataset.checkpoint computes it twice). The files go
    when the application ends, or with discard().
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/nnvote-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path, compression=compression)
    _file_system(spark, path).deleteOnExit(spark._jvm.org.apache.hadoop.fs.Path(path))
    written = spark.read.schema(df.schema).parquet(path)
    if _blocks:
        _blocks[-1].append(written)
    return written


@contextmanager
def scratch() -> Iterator[list[DataFrame]]:
    """Tables written inside the block are deleted at its end, all but those put into the list that it gives, which
    then belong to the block around it, if any."""
    kept: list[DataFrame] = []
    _blocks.append([])
    try:
        yield kept
    finally:
        made = _blocks.pop()
        if _blocks:
            _blocks[-1].extend(kept)
        discard(*[t for t in made if not any(t is k for k in kept)])


#: The shuffle files of each query go when it ends, instead of when the driver's collector finds them.
SHUFFLES_FREED = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true"}


@contextmanager
def settings(spark: SparkSession, values: dict[str, str]) -> Iterator[None]:
    """Settings of the session for queries inside the block. Under SHUFFLES_FREED frames are to be computed once."""
    before = {key: spark.conf.get(key, None) for key in values}
    for key, value in values.items():
        spark.conf.set(key, value)
    try:
        yield
    finally:
        for key, value in before.items():
            if value is None:
                spark.conf.unset(key)
            else:
                spark.conf.set(key, value)


def discard(*tables: DataFrame) -> None:
    """Delete the files of materialized tables that nothing reads any more."""
    for df in tables:
        spark = df.sparkSession
        for file in df.inputFiles()[:1]:
            folder = file.rpartition("/")[0]
            if "/nnvote-" in folder:
                _file_system(spark, folder).delete(spark._jvm.org.apache.hadoop.fs.Path(folder), True)
