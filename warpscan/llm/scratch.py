"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import re
import tempfile
import uuid
from contextlib import contextmanager

from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names; a temporary one where none is set, for one machine (tests) only."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="warpscan_")
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


#: What open scopes will clean up.
_scopes: list[list] = []


@contextmanager
def scope():
    """Drops the tables and broadcasts that are made inside, at its end: for callers that have written their result by then."""
    _scopes.append([])
    try:
        yield
    finally:
        for thing in _scopes.pop():
            thing.drop() if isinstance(thing, Scratch) else thing.destroy()


def share(spark: SparkSession, value) -> Broadcast:
    """A broadcast that ends with the scope."""
    out = spark.sparkContext.broadcast(value)
    if _scopes:
        _scopes[-1].append(out)
    return out


class Scratch:
    """Parquet tables under one folder of this run; each can be dropped as soon as it isn't needed."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.home = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
        self.paths: dict[str, str] = {}
        if _scopes:
            _scopes[-1].append(self)

    def keep(self, name: str, df: DataFrame) -> DataFrame:
        """Writes df and returns the table, so its lineage is cut and lost executors cost no more than one stage."""
        path = self.paths[name] = f"{self.home}/{name}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for name in names or list(self.paths):
            if path := self.paths.pop(name, None):
                where = jvm.org.apache.hadoop.fs.Path(path)
                where.getFileSystem(conf).delete(where, True)


class Shield:
    """Hides the columns that an operator doesn't know, so that none of them clashes with its own names."""

    def __init__(self, df: DataFrame, *known: str):
        self.columns = df.columns
        self.named = {c: c if c in known else f"_c{i}" for i, c in enumerate(df.columns)}
        self.inside = df.select(*[F.col(f"`{c}`").alias(n) for c, n in self.named.items()])

    def restore(self, df: DataFrame, *more: str) -> DataFrame:
        """The columns as they came, and those in ``more`` after them in place of any of the same name."""
        low = {m.lower() for m in more}
        return df.select(*[F.col(n).alias(c) for c, n in self.named.items() if c.lower() not in low], *more)
