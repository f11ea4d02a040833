"""Tables in the cluster's shared folder: they cut lineage, survive lost executors, and can be given back."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Paths made so far, innermost scope last.
_SCOPES: list[list[str]] = [[]]


def shared_path(spark: SparkSession, name: str) -> str:
    """A fresh path under spark.checkpoint.dir. Only a local master may do without one: it gets a temporary folder."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not base:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="groupdeal-")
        sc.setCheckpointDir(base)
    path = f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    _SCOPES[-1].append(path)
    return path


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to a table in the shared folder and read it back."""
    path = shared_path(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def delete(spark: SparkSession, path: str) -> None:
    """Remove a table of this session from whatever store holds it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Tables made inside are deleted at the end: what leaves the block must be stored outside of it."""
    _SCOPES.append([])
    try:
        yield
    finally:
        for path in _SCOPES.pop():
            delete(spark, path)


def stored(spark: SparkSession, name: str, make) -> DataFrame:
    """The table that ``make()`` gives, stored; the tables that its making needed are deleted."""
    path = shared_path(spark, name)
    with scratch(spark):
        df = make()
        df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def exists(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(at)


#: Tables that are made once a session: (application, what, input files, settings) to path and schema.
_ONCE: dict[tuple, tuple] = {}


def once(spark: SparkSession, inputs: DataFrame, what: tuple, make) -> DataFrame:
    """The table that ``make()`` gives, made the first time a session asks for it with these input files and settings.

    Clustering is a step before all experiments, and a search is run once for all policies. Inputs do not change
    while a session uses them; a stored table that is gone is made again.
    """
    key = (spark.sparkContext.applicationId, repr(what), tuple(sorted(inputs.inputFiles())))
    if key not in _ONCE or not exists(spark, _ONCE[key][0]):
        path = f"{shared_path(spark, what[0])}"
        _SCOPES[-1].remove(path)  # outlives the scope it is made in
        with scratch(spark):
            df = make()
            df.write.option("compression", "zstd").parquet(path)
        _ONCE[key] = (path, df.schema)
    path, schema = _ONCE[key]
    return spark.read.schema(schema).parquet(path)
