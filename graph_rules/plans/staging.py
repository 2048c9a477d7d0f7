"""Written tables that cut lineage.

Iterative operators write each round as Parquet below the folder that the cluster
names in ``spark.checkpoint.dir``, so that a lost executor never costs more than the
running stage.  Where the setting is unset, a session on one machine uses a local folder; a session on a cluster is refused,
because its machines share no such folder.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_FALLBACK = "/tmp/graph-rules-checkpoints"


def shared_dir(spark: SparkSession) -> str:
    """The shared folder named by the session; a local one only where none is named and the session runs on one machine."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.conf.get("spark.master", "local").startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
    return (named or _FALLBACK).rstrip("/")


def _path(spark: SparkSession, text: str):
    path = spark._jvm.org.apache.hadoop.fs.Path(text)
    return path, path.getFileSystem(spark._jsc.hadoopConfiguration())


_scopes: list[list[Staged]] = []


@contextmanager
def scope() -> Iterator[None]:
    """Drops, at its end, every table that was staged inside and not taken out with ``keep``."""
    _scopes.append([])
    try:
        yield
    finally:
        for table in _scopes.pop():
            table.drop()


class Staged:
    """A written table: ``df`` reads it, ``drop()`` deletes it, session end deletes what is left."""

    def __init__(self, df: DataFrame, name: str, partition_by: tuple[str, ...] = ()):
        self.spark = df.sparkSession
        self.path = f"{shared_dir(self.spark)}/staged-{name}-{uuid.uuid4().hex}"
        path, fs = _path(self.spark, self.path)
        try:
            df.write.parquet(self.path, partitionBy=list(partition_by) or None)
        except Exception:  # a cancelled or failed job leaves nothing behind
            fs.delete(path, True)
            raise
        fs.deleteOnExit(path)  # takes only paths that exist
        self.df = self.spark.read.schema(df.schema).parquet(self.path)
        if _scopes:
            _scopes[-1].append(self)

    def keep(self) -> Staged:
        """Leaves the table to the next scope outwards."""
        for i, held in enumerate(_scopes):
            if self in held:
                held.remove(self)
                if i:
                    _scopes[i - 1].append(self)
        return self

    def bytes(self) -> int:
        path, fs = _path(self.spark, self.path)
        return fs.getContentSummary(path).getLength()

    def drop(self) -> None:
        for held in _scopes:
            if self in held:
                held.remove(self)
        path, fs = _path(self.spark, self.path)
        fs.delete(path, True)


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once and return a reader of the written rows."""
    return Staged(df, name).df
