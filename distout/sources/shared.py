"""The folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession

_own: str | None = None
_made: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where that is unset (local sessions only), a temporary folder."""
    global _own
    conf = spark.sparkContext.getConf()
    base = conf.get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not conf.get("spark.master", "local").startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if _own is None:
        _own = tempfile.mkdtemp(prefix="distout-")
        atexit.register(shutil.rmtree, _own, True)
    return f"file://{_own}"


def fresh_path(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder. It is remembered until :func:`drop_made`."""
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    _made.append(path)
    return path


def made() -> int:
    """How many paths this process has made; a mark for :func:`drop_made`."""
    return len(_made)


def written(df: DataFrame, label: str) -> DataFrame:
    """``df`` written in the shared folder and read back: it is computed once, and no executor owns it."""
    path = fresh_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def latest() -> str:
    """The path made last."""
    return _made[-1]


def drop_path(spark: SparkSession, path: str) -> None:
    """Remove a file or folder through Hadoop's file system."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def drop_made(spark: SparkSession, since: int = 0, keep: Iterable[str] = ()) -> None:
    """Remove what was made in the shared folder since a mark, ``keep`` aside. Results that still read it are lost."""
    kept = set(keep)
    for path in _made[since:]:
        if path not in kept:
            drop_path(spark, path)
    _made[since:] = [x for x in _made[since:] if x in kept]


def path_exists(spark: SparkSession, path: str) -> bool:
    """Through Hadoop's file system, so any store Spark reads will do."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


def is_folder(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    status = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p)
    return status.isDirectory()
