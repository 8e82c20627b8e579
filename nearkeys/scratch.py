"""Intermediate tables in the folder that every executor shares.

A written table cuts lineage: a lost executor costs the tasks of one step, never a rerun of
everything before it.  Tables live under ``spark.checkpoint.dir`` of the session; only a session of
one machine (master ``local``) may leave that unset, and then uses a temporary folder.
"""

from __future__ import annotations

import atexit
import tempfile
import threading
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: A session setting: shuffle files of a query go when it ends, not when the driver's heap is next collected.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_live: dict[str, SparkSession] = {}
_fallback: list[str] = []
_open = threading.local()


def root(spark: SparkSession) -> str:
    """Shared folder of this session, without a trailing slash."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        java = spark.sparkContext._jsc.sc().getCheckpointDir()
        folder = java.get() if java.isDefined() else None
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        if not _fallback:
            _fallback.append("file://" + tempfile.mkdtemp(prefix="nearkeys-"))
        folder = _fallback[0]
    return folder.rstrip("/")


def folder(spark: SparkSession, label: str) -> str:
    """A new, empty path for ``label``; it goes with :func:`drop` or :func:`sweep`."""
    path = f"{root(spark)}/nearkeys/{label}-{uuid.uuid4().hex}"
    _live[path] = spark
    for made in getattr(_open, "scopes", []):
        made.append(path)
    return path


@contextmanager
def scope() -> Iterator[list[str]]:
    """Lists the paths that this thread makes inside the block, and no other thread's."""
    made: list[str] = []
    _open.scopes = [*getattr(_open, "scopes", []), made]
    try:
        yield made
    finally:
        _open.scopes = [s for s in _open.scopes if s is not made]


@contextmanager
def _cleaning(spark: SparkSession) -> Iterator[None]:
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP, before)


def table(df: DataFrame, label: str, *, compression: str = "zstd") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back; ``scratch_path`` holds the path.

    The shuffle files of the write go with it, so a chain of steps keeps its tables and one step's shuffles.
    """
    spark = df.sparkSession
    path = folder(spark, label)
    with _cleaning(spark):
        df.write.option("compression", compression).parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back.scratch_path = path
    return back


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def drop(*tables: DataFrame | str) -> None:
    """Delete scratch tables that no later step reads."""
    for t in tables:
        path = t if isinstance(t, str) else getattr(t, "scratch_path", None)
        spark = _live.pop(path, None)
        if spark is not None:
            _delete(spark, path)


def mark() -> set[str]:
    """Paths alive now; pass to :func:`sweep` to delete only what came later."""
    return set(_live)


def sweep(keep: set[str] = frozenset()) -> None:
    """Delete every scratch table of this process outside ``keep``; their readers must have ended."""
    for path in [p for p in _live if p not in keep]:
        drop(path)


@atexit.register
def _at_exit() -> None:
    for path in list(_live):
        try:
            drop(path)
        except Exception:  # the session may be gone; the folder is the cluster's to clean
            _live.pop(path, None)
