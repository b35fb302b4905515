"""Shared plumbing of the training-data operators.

Every operator selects the columns it names first, so further columns of the
input, whatever they are called, never reach its internals.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_OWN_DIR: dict[str, str] = {}
_OPEN: list[list[str]] = []


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share. A private one only where none is configured and all runs on one machine (tests)."""
    sc = spark.sparkContext
    there = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if there:
        return there.rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if sc.applicationId not in _OWN_DIR:
        _OWN_DIR[sc.applicationId] = "file://" + tempfile.mkdtemp(prefix="pagestruct-")
    return _OWN_DIR[sc.applicationId]


def _path(spark: SparkSession, path: str) -> tuple:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), target


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    # the step's shuffle files serve nothing once its table is written
    before, known = spark.conf.get(_CLEAN, None), spark.conf.isModifiable(_CLEAN)
    if known:
        spark.conf.set(_CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        if known and before is None:
            spark.conf.unset(_CLEAN)
        elif known:
            spark.conf.set(_CLEAN, before)
    fs, target = _path(spark, path)
    fs.deleteOnExit(target)
    spark.sparkContext._jvm.System.gc()  # and the cleaner drops what else is no longer referred to
    out = spark.read.schema(df.schema).parquet(path)
    out.__dict__["_scratch"] = path
    for own in _OPEN:
        own.append(path)
    return out


def release(*tables: DataFrame | None) -> None:
    """Delete tables that ``materialise`` wrote, once all that reads them is written itself."""
    for df in tables:
        path = df.__dict__.pop("_scratch", None) if df is not None else None
        if path:
            fs, target = _path(df.sparkSession, path)
            fs.delete(target, True)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[list[str]]:
    """Deletes on leaving whatever ``materialise`` wrote inside, but for paths taken out of the list."""
    own: list[str] = []
    _OPEN.append(own)
    try:
        yield own
    finally:
        _OPEN.remove(own)
        for path in own:
            fs, target = _path(spark, path)
            fs.delete(target, True)


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def free_name(base: str, taken: list[str]) -> str:
    """``base`` with as many leading underscores as keep it apart from ``taken`` (case-insensitively)."""
    low = {c.lower() for c in taken}
    while base.lower() in low:
        base = "_" + base
    return base
