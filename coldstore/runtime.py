"""Session-level helpers: the shared folder, written intermediate tables, per-process caches."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or, on a local master only, one of our own where it is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="coldstore-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # the session may be gone at exit; a leftover folder in the shared scratch space is harmless
        pass


def scratch_path(spark: SparkSession, tag: str) -> str:
    """A fresh path in the shared folder, removed when the driver exits."""
    path = f"{shared_root(spark)}/coldstore/{tag}-{uuid.uuid4().hex}"
    atexit.register(_delete, spark, path)
    return path


def written(df: DataFrame, tag: str, by: str | None = None) -> DataFrame:
    """df written to the shared folder and read again: cuts lineage, survives lost executors. by: its last column, a folder for each value."""
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._coldstore_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the files of a frame made by written(), once nothing reads it any more."""
    path = getattr(df, "_coldstore_path", None)
    if path:
        _delete(df.sparkSession, path)


_ONCE: dict = {}


def once(spark: SparkSession, key: tuple, make):
    """What make() gave for a key in this application: archives and experiments that several queries read are built one time."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _ONCE:
        _ONCE[key] = make()
    return _ONCE[key]


#: Calls of side_by_side() at work at once: one's serial stage (a chain's picks) runs while the others' tasks do.
AT_ONCE = 4


def side_by_side(call, arguments) -> list:
    """call(*a) for each a in arguments, a few at once, each with jobs of its own; results in the order of arguments."""
    from concurrent.futures import ThreadPoolExecutor

    from pyspark import inheritable_thread_target

    session = SparkSession.getActiveSession()
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(session)(call) if session else call, *a) for a in arguments]]


def unused(columns: list[str], *wanted: str) -> list[str]:
    """The wanted names, each with underscores added until no column is called so."""
    taken, out = {c.lower() for c in columns}, []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Fewer rows per Arrow batch for this session: a row may hold a long text, and buffers exist on both sides."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key)) > rows or int(spark.conf.get(key)) <= 0:
        spark.conf.set(key, str(rows))


def process_cache() -> dict:
    """A dictionary that lives as long as the (driver or worker) process."""
    import sys
    import types

    return sys.modules.setdefault("_coldstore_process_cache", types.ModuleType("_coldstore_process_cache")).__dict__


@contextmanager
def kept_memory():
    """Freed memory stays with the process meanwhile: an encoder that takes tens of MiB for each call does not fault them in anew."""
    import ctypes

    trim, most = -1, -4  # M_TRIM_THRESHOLD, M_MMAP_MAX
    try:
        libc = ctypes.CDLL("libc.so.6")
        libc.mallopt(most, 0)
        libc.mallopt(trim, (1 << 31) - 1)
    except (OSError, AttributeError):  # another C library
        libc = None
    try:
        yield
    finally:
        if libc:
            libc.mallopt(most, 65536)
            libc.mallopt(trim, 128 << 10)
            libc.malloc_trim(0)


def tidy(run, keep: tuple[str, ...] = ()):
    """A batch function that gives memory back to the system when its task ends, as workers live on.

    Entries of the process cache that other operators left are dropped at its start; `keep` names its own.
    """

    def wrapped(batches):
        cache = process_cache()
        for key in [k for k in cache if isinstance(k, tuple) and k[0] not in keep]:
            del cache[key]
        yield from run(batches)
        import ctypes
        import gc

        import pyarrow as pa

        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):  # another C library
            pass

    return wrapped
