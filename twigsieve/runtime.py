"""Session helpers that every part of the library shares."""

from __future__ import annotations

import gc
import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Hashable, Iterator

from pyspark.sql import DataFrame, SparkSession

PACKAGE_ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def ship_package(spark: SparkSession) -> None:
    """Make this package importable in Python workers.

    Workers see the driver's PYTHONPATH; when the package isn't on it, a zip of the package is
    added to the job's files (once per context).
    """
    listed = {os.path.abspath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p}
    sc = spark.sparkContext
    if PACKAGE_ROOT in listed or getattr(sc, "_twigsieve_shipped", False):
        return
    folder = tempfile.mkdtemp()
    path = os.path.join(folder, "twigsieve_src.zip")
    with zipfile.ZipFile(path, "w") as z:
        for base, _, names in os.walk(os.path.join(PACKAGE_ROOT, "twigsieve")):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(base, n)
                    z.write(full, os.path.relpath(full, PACKAGE_ROOT))
    sc.addPyFile(path)
    sc._twigsieve_shipped = True


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir if set, else one made here (tests, one machine)."""
    sc = spark.sparkContext
    held = sc._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    named = sc.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        named = "file://" + os.path.join(tempfile.gettempdir(), "twigsieve-shared")
    sc.setCheckpointDir(named)
    return sc._jsc.sc().getCheckpointDir().get()


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: later steps re-read files in the shared folder instead of recomputing."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def on_disk(df: DataFrame, label: str, small: bool = False) -> DataFrame:
    """Write a table in the shared folder and read it again; columns can then be pruned per use.

    small: about four files a core at most, for tables of few bytes in many partitions. The folder goes with the
    session, or with release().
    """
    spark = df.sparkSession
    path = scratch_path(spark, label)
    (df.coalesce(4 * spark.sparkContext.defaultParallelism) if small else df).write.parquet(path)
    _written.append((spark, path))
    _folder(spark, path)[0].deleteOnExit(_folder(spark, path)[1])
    return spark.read.schema(df.schema).parquet(path)


def _folder(spark: SparkSession, path: str):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()), at


_kept: list[DataFrame] = []
_written: list[tuple[SparkSession, str]] = []


def kept(df: DataFrame) -> DataFrame:
    """A table that several steps read, held in the executors' block stores on disk. It keeps its lineage, so what is
    lost with an executor is made again. release() lets go of all of them."""
    from pyspark import StorageLevel

    _kept.append(df.persist(StorageLevel.DISK_ONLY))
    return _kept[-1]


def release(since: int = 0) -> None:
    """Let go of kept tables, and of the folders written after the first `since`; for results that have been written."""
    while _kept:
        _kept.pop().unpersist()
    while len(_written) > since:
        spark, path = _written.pop()
        fs, at = _folder(spark, path)
        fs.delete(at, True)


def written() -> int:
    return len(_written)


# In Python workers

_state: dict[Hashable, object] = {}


def worker_state(name: Hashable, make: Callable[[], object]):
    """The one thing that a Python worker keeps from task to task; a task that asks for another one lets go of it."""
    if name not in _state:
        _state.clear()
        trim()
        _state[name] = make()
    return _state[name]


def trim() -> None:
    """Give freed memory back to the system, which allocators keep otherwise."""
    import ctypes

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def tidied(run: Callable[[Iterator], Iterator], keeps: bool = False) -> Callable[[Iterator], Iterator]:
    """A task's function for mapInArrow that trims its worker at the end, so that what one operator took isn't held on
    to. One that keeps nothing from task to task also lets go of what another one kept."""

    def go(batches: Iterator) -> Iterator:
        if not keeps:
            _state.clear()
        yield from run(batches)
        trim()

    return go
