"""Helpers shared by the operators: whole tables in, bounded batches, shared files."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

#: Arrow batches handed to Python stop at this size; a single longer row still travels alone.
BATCH_BYTES = "2m"
#: What a task's cache of words may take, by estimate; it starts anew beyond that.
CACHE_BYTES = 32 << 20
#: Estimated bytes of a cache entry besides its word's characters and its values.
ENTRY_BYTES = 200
_local_dir: list[str] = []
#: The paths written within each open ``scratch``.
_scratch: list[list[str]] = []


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def bound_batches(spark: SparkSession) -> None:
    """Bound Arrow batches by bytes, as rows differ in length by orders of magnitude."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)


class WordCache(dict):
    """What is known of words, bounded by bytes: it starts anew once it holds some ``limit``."""

    def __init__(self, limit: int = CACHE_BYTES):
        super().__init__()
        self.limit, self.taken = limit, 0

    def put(self, word: str, value, values: int = 1) -> None:
        """Hold ``value`` of ``values`` numbers for ``word``; words of over a kilobyte are not held."""
        if len(word) > 1024:
            return
        if self.taken > self.limit:
            self.clear()
            self.taken = 0
        self[word] = value
        self.taken += ENTRY_BYTES + 2 * len(word) + 8 * values


Batches = Iterator[pa.RecordBatch]


def lean(run: Callable[[Batches], Batches]) -> Callable[[Batches], Batches]:
    """``run`` for mapInArrow, giving back to the system what its task held when it ends.

    Python workers are reused by later tasks, and their allocators keep what was freed: over a long
    session the idle memory of all operators would add up.
    """

    def task(batches: Batches) -> Batches:
        try:
            yield from run(batches)
        finally:
            give_back()

    return task


def give_back() -> None:
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library than glibc
        pass


def slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cut record batches so that each piece has about ``limit`` bytes in ``column``."""
    for batch in batches:
        if not batch.num_rows:
            continue
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False))
        at = 0
        while at < batch.num_rows:
            base = ends[at - 1] if at else 0
            stop = max(at + 1, int(np.searchsorted(ends, base + limit, side="right")))
            yield batch.slice(at, stop - at)
            at = stop


def free_name(columns: list[str], name: str) -> str:
    """``name``, or with underscores behind it where a column has that name, in whatever case."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's spark.checkpoint.dir.

    A local session without that setting gets a temporary folder; a cluster without it is an error.
    """
    sc = spark.sparkContext
    set_dir = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if set_dir:
        return set_dir.rstrip("/")
    if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _local_dir:
        _local_dir.append(tempfile.mkdtemp(prefix="tierfold-"))
    return f"file://{_local_dir[0]}"


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/tierfold-{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends, lost executors cost nothing."""
    spark, path = df.sparkSession, fresh_path(df.sparkSession, name)
    for paths in _scratch[-1:]:
        paths.append(path)
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._tierfold_path = path
    return back


@contextmanager
def scratch(spark: SparkSession, keep: Callable[[], DataFrame | None] = lambda: None) -> Iterator[None]:
    """Delete the tables written within, but the one that ``keep`` returns at the end: for results that are written whole."""
    _scratch.append([])
    try:
        yield
    finally:
        kept = getattr(keep(), "_tierfold_path", None)
        for path in _scratch.pop():
            if path != kept:
                remove_path(spark, path)


def discard(df: DataFrame) -> None:
    """Delete a table made by ``written`` once nothing reads it any more."""
    path = getattr(df, "_tierfold_path", None)
    if path:
        remove_path(df.sparkSession, path)


def settle(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of finished plans: it does so when the driver collects garbage,
    which a driver that only waits for jobs rarely does by itself. Costs a collection of the driver's
    heap, some 0.1 s, at four points of a join whose shuffles add up to several times its input."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def remove_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def join_spans(spans: list[tuple[int, int, int]], kinds: tuple[str, ...]) -> str:
    """(start, kind index, end) triples as kind:start:end, by start and then kind."""
    return ",".join(f"{kinds[k]}:{s}:{e}" for s, k, e in sorted(spans))
