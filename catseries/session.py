"""Session helpers: where shared intermediate tables go, and how they are written."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_OWN_FOLDER: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``.

    Only on a local master (tests) is a folder of our own made where that setting is
    absent, and removed when Python ends: elsewhere executors would not share it.
    """
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _OWN_FOLDER:
        _OWN_FOLDER.append(tempfile.mkdtemp(prefix="catseries-"))
        atexit.register(shutil.rmtree, _OWN_FOLDER[0], ignore_errors=True)
    return f"file://{_OWN_FOLDER[0]}"


def reachable(spark: SparkSession) -> None:
    """Lets Python workers that share this file system import the package, wherever the driver was started.

    Elsewhere the package comes with the job (``--py-files``) or is installed.
    """
    root, known = str(Path(__file__).resolve().parents[1]), spark.sparkContext.environment
    if root not in known.get("PYTHONPATH", "").split(os.pathsep):
        known["PYTHONPATH"] = os.pathsep.join(filter(None, [root, known.get("PYTHONPATH")]))


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back.

    Cuts the lineage: a lost executor costs its own tasks, not what went before.
    The reread table has a known size, so Spark sizes later joins by it.
    """
    spark = df.sparkSession
    reachable(spark)
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


_RECURSION = ("spark.sql.cteRecursionRowLimit", "spark.sql.cteRecursionLevelLimit")


def recursive(spark: SparkSession, sql: str, name: str) -> DataFrame:
    """The staged result of a recursive query that ends by itself, however many rows and levels it takes.

    Spark stops at a million rows and a hundred levels; both limits are lifted while the query runs.
    """
    before = {key: spark.conf.get(key) for key in _RECURSION}
    try:
        for key in _RECURSION:
            spark.conf.set(key, -1)
        return stage(spark.sql(sql), name)
    finally:
        for key, value in before.items():
            spark.conf.set(key, value)


def unstage(df: DataFrame) -> None:
    """Remove the files of a staged table that nothing will read again."""
    spark = df.sparkSession
    for file in df.inputFiles()[:1]:
        folder = spark._jvm.org.apache.hadoop.fs.Path(file.rsplit("/", 1)[0])
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    reachable(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


READ_ROWS, READ_BYTES = "spark.sql.parquet.columnarReaderBatchSize", 1 << 22


@contextmanager
def wide_rows(spark: SparkSession, numbers: int) -> Iterator[None]:
    """Lets Parquet be read in batches of at most READ_BYTES while it lasts, where a row holds up to so many numbers of eight bytes.

    Spark reads some thousand rows at once however long their arrays are. A session that already asks for less keeps its own.
    """
    before = spark.conf.get(READ_ROWS)
    spark.conf.set(READ_ROWS, str(max(1, min(int(before), READ_BYTES // (8 * max(1, numbers))))))
    try:
        yield
    finally:
        spark.conf.set(READ_ROWS, before)


def small_batches(df: DataFrame, size: str = "8m", rows: int = 2000) -> DataFrame:
    """``df``, after asking its session for small Arrow batches, which bounds what a Python worker holds of long texts.

    Both are runtime settings; a session that already asks for less keeps its own.
    """
    reachable(df.sparkSession)
    conf = df.sparkSession.conf
    if int(conf.get("spark.sql.execution.arrow.maxRecordsPerBatch", "10000")) > rows:
        conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
        conf.set("spark.sql.execution.arrow.maxBytesPerBatch", size)
    return df
