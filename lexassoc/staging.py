"""Tables written to the shared folder: they end a lineage, and results of one session can be used again."""

from __future__ import annotations

import contextlib
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

_KEPT: dict[tuple, DataFrame] = {}
_MOST_KEPT = 64
#: Folders that are still there, by application, in the order in which they were written.
_FOLDERS: dict[str, list[str]] = {}


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share; a single-JVM session without it gets its own folder."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    root = getattr(spark, "_lexassoc_tables", None)
    if root is None:
        root = spark._lexassoc_tables = "file://" + tempfile.mkdtemp(prefix="lexassoc-")
    return root


def new_folder(spark: SparkSession, name: str) -> str:
    """A path of the shared folder that nothing uses yet; clear() and scratch() remove what is written there."""
    path = f"{shared_root(spark)}/lexassoc-{name}-{uuid.uuid4().hex}"
    _FOLDERS.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


#: Spark removes the shuffle files of what is run while this holds as soon as it has ended.
_OWN_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def _shuffles_go(spark: SparkSession) -> Iterator[None]:
    before = spark.conf.get(_OWN_SHUFFLES, "false")
    spark.conf.set(_OWN_SHUFFLES, "true")
    try:
        yield
    finally:
        spark.conf.set(_OWN_SHUFFLES, before)


def staged(df: DataFrame, name: str, **options: object) -> DataFrame:
    """df written (with the writer's options) and read back with its own schema; a lost executor later costs a file read
    and no recomputation. The shuffle files of writing it go at once."""
    spark = df.sparkSession
    path = new_folder(spark, name)
    with _shuffles_go(spark):
        df.write.options(**options).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def _filesystem(spark: SparkSession, path: str) -> tuple:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()), at


def _removed(spark: SparkSession, paths: list[str]) -> None:
    known = _FOLDERS.get(spark.sparkContext.applicationId, [])
    for path in paths:
        if path in known:
            known.remove(path)
            fs, at = _filesystem(spark, path)
            fs.delete(at, True)


def discard(*tables: DataFrame) -> None:
    """Removes the files of staged tables; only for those that nothing unwritten depends on any more."""
    for t in tables:
        if path := getattr(t, "_staged_at", None):
            _removed(t.sparkSession, [path])


def drop_shuffles(spark: SparkSession) -> None:
    """Has the driver collect its garbage: Spark keeps the shuffle files of plans that are gone until it does."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


@contextlib.contextmanager
def scratch(spark: SparkSession, keep: list[DataFrame]) -> Iterator[None]:
    """Removes at its end what was staged inside, but for tables put into `keep`."""
    before = set(_FOLDERS.get(spark.sparkContext.applicationId, []))
    yield
    kept = before | {getattr(t, "_staged_at", None) for t in keep}
    _removed(spark, [p for p in _FOLDERS.get(spark.sparkContext.applicationId, []) if p not in kept])


def clear(spark: SparkSession) -> None:
    """Removes all that this application has staged and forgets its kept results."""
    own = spark.sparkContext.applicationId
    for key in [k for k in _KEPT if k[0] == own]:
        _KEPT.pop(key)
    _removed(spark, list(_FOLDERS.get(own, [])))


def listing(spark: SparkSession, root: str) -> tuple:
    """Name, length and time of each file of a folder of tables, so a table that is written anew is another one."""
    fs, at = _filesystem(spark, root)
    found = []
    for entry in fs.listStatus(at):
        inner = fs.listStatus(entry.getPath()) if entry.isDirectory() else [entry]
        found += [(f.getPath().toString(), f.getLen(), f.getModificationTime()) for f in inner]
    return tuple(sorted(found))


def once(spark: SparkSession, key: tuple, make: Callable[[], DataFrame], **options: object) -> DataFrame:
    """The staged result of make() (with the writer's options) for this session, key and state of the tables under key[1], the root.

    The oldest results are forgotten beyond a fixed number; their files stay until clear(), as plans may still read them.
    """
    full = (spark.sparkContext.applicationId, *key, listing(spark, key[1]))
    if full not in _KEPT:
        while len(_KEPT) >= _MOST_KEPT:
            _KEPT.pop(next(iter(_KEPT)))
        _KEPT[full] = staged(make(), str(key[0]), **options)
    return _KEPT[full]
