"""Session helpers: tables cut from their lineage in the folder all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}
#: Folders of the scopes that are open, innermost last, and paths that were given out and not yet dropped.
_SCOPES: list[str] = []
_GIVEN: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder named by ``spark.checkpoint.dir``.

    Where it is unset a local master (tests) gets a temporary folder; any other is
    refused, as executors elsewhere could not read it.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        named = _OWN.get(spark.sparkContext.applicationId)
    if not named:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = "file://" + tempfile.mkdtemp(prefix="focusmatch-")
        spark.sparkContext.setCheckpointDir(named)
        _OWN[spark.sparkContext.applicationId] = named
    return named.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    path = f"{_SCOPES[-1] if _SCOPES else shared_dir(spark) + '/focusmatch'}/{name}-{uuid.uuid4().hex}"
    _GIVEN.append(path)
    return path


def materialise(df: DataFrame, name: str = "cut") -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and read it back.

    Later stages read files that outlive any executor, and the reread frame has
    no inherited partitioning, so a join on it gets exchanges AQE may split.
    """
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def _path(spark: SparkSession, path: str):
    """Hadoop path and its file system."""
    there = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return there, there.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def exists(spark: SparkSession, path: str) -> bool:
    there, store = _path(spark, path)
    return store.exists(there)


def delete(spark: SparkSession, path: str) -> None:
    there, store = _path(spark, path)
    store.delete(there, True)


def drop_table(df: DataFrame) -> None:
    """Delete the files of a frame made by :func:`materialise` that nothing reads any more."""
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        delete(df.sparkSession, folder)
        _GIVEN[:] = [p for p in _GIVEN if p.rsplit("/", 1)[-1] != folder.rsplit("/", 1)[-1]]


@contextmanager
def scratch(spark: SparkSession) -> Iterator[str]:
    """Delete at the end all that was cut within; frames made within must be written or collected before."""
    folder = f"{_SCOPES[-1] if _SCOPES else shared_dir(spark) + '/focusmatch'}/scope-{uuid.uuid4().hex}"
    _SCOPES.append(folder)
    try:
        yield folder
    finally:
        _SCOPES.remove(folder)
        _GIVEN[:] = [p for p in _GIVEN if not p.startswith(folder)]
        delete(spark, folder)


@contextmanager
def given_within() -> Iterator[list[str]]:
    """Paths that are given out within and not dropped before its end."""
    start, out = set(_GIVEN), []
    yield out
    out += [p for p in _GIVEN if p not in start]


def signature(spark: SparkSession, folder: str) -> tuple:
    """Name, size and time of change of all that lies in a folder and in its folders: another one where a table was rewritten."""
    there, store = _path(spark, folder)
    found = []
    for child in store.listStatus(there):
        found.append((child.getPath().getName(), child.getLen(), child.getModificationTime()))
        if child.isDirectory():
            found += [(child.getPath().getName(), x.getPath().getName(), x.getLen(), x.getModificationTime()) for x in store.listStatus(child.getPath())]
    return tuple(sorted(found, key=repr))
