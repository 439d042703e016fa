"""Tables, shared storage and small helpers used by every operator of this subpackage."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import uuid
import weakref
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows and bytes of text that a Python step turns over at a time; a batch larger than
#: this is processed in slices, so memory follows the slice and not the partition.
SLICE_ROWS, SLICE_BYTES = 2_000, 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder the cluster shares; a temporary one only where none is configured (tests)."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if not configured:
        context_dir = spark.sparkContext._jsc.sc().getCheckpointDir()
        if context_dir.isDefined():
            return context_dir.get().rstrip("/")
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that the cluster shares")
        local = os.path.join(tempfile.gettempdir(), "checkpoints", f"llm-{os.getpid()}")
        configured = f"file://{local}"
    return configured.rstrip("/")


_SCRATCH: dict[tuple[str, str], str] = {}


def scratch(spark: SparkSession) -> str:
    """This application's part of the shared folder; it goes when the application ends."""
    key = spark.sparkContext.applicationId, shared_dir(spark)
    if key not in _SCRATCH:
        _SCRATCH[key] = f"{key[1]}/llm-{key[0]}"
        path = spark._jvm.org.apache.hadoop.fs.Path(_SCRATCH[key])
        files = path.getFileSystem(spark._jsc.hadoopConfiguration())
        files.mkdirs(path)
        files.deleteOnExit(path)
    return _SCRATCH[key]


def stored(df: DataFrame, label: str, thin: int = 1) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage, so a lost
    executor costs a reread and never a recomputation of everything before. A table that is
    small against what it was shuffled from is written by one ``thin``-th of the tasks, for
    each file is a cost of its own."""
    spark = df.sparkSession
    path = f"{scratch(spark)}/{label}-{uuid.uuid4().hex}"
    (df if thin == 1 else df.coalesce(max(1, partitions(df) // thin))).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def partitions(df: DataFrame) -> int:
    return max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200")))


def small(df: DataFrame, bound: int) -> bool:
    """Whether ``df`` has at most ``bound`` rows; reads no more than that many."""
    return df.limit(bound + 1).count() <= bound


def broadcast_if_small(df: DataFrame, bound: int) -> DataFrame:
    """``df`` marked for broadcast behind a check of its rows; the shuffled join remains otherwise."""
    return F.broadcast(df) if small(df, bound) else df


def slices(batch: pa.RecordBatch, text: str = "text", most_bytes: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch by rows and by bytes of its text column."""
    i = batch.schema.get_field_index(text)
    sizes = pc.binary_length(batch.column(i)).to_pylist() if i >= 0 else [0] * batch.num_rows
    start = held = 0
    for k, n in enumerate(sizes):
        held += n or 0
        if k - start + 1 >= SLICE_ROWS or held >= most_bytes:
            yield batch.slice(start, k - start + 1)
            start, held = k + 1, 0
    if start < batch.num_rows:
        yield batch.slice(start)


def map_texts(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch], schema: str) -> DataFrame:
    """Apply ``fn`` to slices of Arrow batches of ``df``; ``schema`` is a DDL string."""

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                out = fn(part)
                if out.num_rows:
                    yield out

    return df.mapInArrow(run, schema)


_RECENT: list[weakref.ref] = []


def forget() -> None:
    """Empty what this worker remembers: workers outlive stages, and the next one needs other things.
    Freed memory goes back to the system, where the C library can do that."""
    for held in filter(None, (r() for r in _RECENT)):
        held.clear()
        held.older = {}
    gc.collect()
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


_STEP = ""


def settle(step: str) -> None:
    """To be called where a worker begins ``step``: after another one, it forgets what that needed."""
    global _STEP
    if step != _STEP:
        _STEP = step
        forget()


class Recent(dict):
    """A mapping filled by ``make`` and bounded in entries: when full, it becomes the
    older generation, from which entries still in use move back."""

    def __init__(self, make: Callable, entries: int = 500_000):
        super().__init__()
        self.make, self.entries, self.older = make, entries, {}
        _RECENT.append(weakref.ref(self))

    def __missing__(self, key):
        value = self.older.get(key)
        if value is None:
            value = self.make(key)
        if len(self) >= self.entries:
            self.older = dict(self)
            self.clear()
        self[key] = value
        return value
