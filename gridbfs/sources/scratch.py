"""Intermediate tables that survive the loss of an executor.

Lineage is cut by writing Parquet to the shared folder that the cluster names
in ``spark.checkpoint.dir``.  A machine-local folder is used only where that
setting is absent and the session runs in one JVM (tests, local benches).
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, Row, SparkSession

_LOCAL_ROOT: list[str] = []

_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_clearing: dict[str, tuple[int, str]] = {}  # by session: actions under way and the setting before them
_lock = threading.Lock()
_scopes = threading.local()  # tables written so far in each open temporaries(), by path


def shared_root(spark: SparkSession) -> str:
    """Folder for intermediate tables, visible to the driver and all executors."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if not _LOCAL_ROOT:
        _LOCAL_ROOT.append(tempfile.mkdtemp(prefix="gridbfs-"))
        atexit.register(shutil.rmtree, _LOCAL_ROOT[0], ignore_errors=True)
    return "file://" + _LOCAL_ROOT[0]


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"


@contextmanager
def clearing(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of an action inside go when it ends; else they stay until the driver happens to collect its garbage."""
    session = spark._jsparkSession.sessionUUID()
    with _lock:
        n, before = _clearing.get(session, (0, None))
        if not n:
            before = spark.conf.get(_CLEANUP, "false")
            spark.conf.set(_CLEANUP, "true")
        _clearing[session] = n + 1, before
    try:
        yield
    finally:
        with _lock:
            n, before = _clearing.pop(session)
            if n > 1:
                _clearing[session] = n - 1, before
            else:
                spark.conf.set(_CLEANUP, before)


def first_row(df: DataFrame) -> Row | None:
    with clearing(df.sparkSession):
        return df.first()


def materialize(df: DataFrame, label: str = "table") -> DataFrame:
    """Write ``df`` once to the shared folder and return a scan of what was written."""
    spark = df.sparkSession
    path = new_path(spark, label)
    with clearing(spark):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path  # for release()
    if getattr(_scopes, "open", None):
        _scopes.open[-1][path] = out
    return out


@contextmanager
def temporaries() -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Tables written inside are deleted at the end, but for those passed to the function it yields; an outer scope has these then."""
    stack = _scopes.__dict__.setdefault("open", [])
    mine: dict[str, DataFrame] = {}
    kept: dict[str, DataFrame] = {}

    def keep(df: DataFrame) -> DataFrame:
        if df.scratch_path in mine:
            kept[df.scratch_path] = mine.pop(df.scratch_path)
        return df

    stack.append(mine)
    try:
        yield keep
    finally:
        stack.pop()
        release(*mine.values())
        if stack:
            stack[-1].update(kept)


def release(*tables: DataFrame) -> None:
    """Delete tables made by :func:`materialize`; callers know that nothing reads them any more."""
    for df in tables:
        path = getattr(df, "scratch_path", None)
        if path:
            jvm = df.sparkSession._jvm
            hadoop = df.sparkSession._jsc.hadoopConfiguration()
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(hadoop).delete(where, True)
