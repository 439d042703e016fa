"""Tables and shared storage."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: The most rows of a frontier, registry or degree list that are broadcast.
BROADCAST_ROWS = 500_000
_SCRATCH: dict[tuple[str, str], str] = {}
_BUILT: dict[tuple, tuple] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share; a temporary one only where there is one machine (tests)."""
    if configured := spark.conf.get("spark.checkpoint.dir", None):
        return configured.rstrip("/")
    if (given := spark.sparkContext._jsc.sc().getCheckpointDir()).isDefined():
        return given.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir has to name a folder that the cluster shares")
    return f"file://{os.path.join(tempfile.gettempdir(), 'checkpoints', f'lineage-{os.getpid()}')}"


def _path(spark: SparkSession, path: str):
    """A path and its file system."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark._jsc.hadoopConfiguration())


def scratch(spark: SparkSession) -> str:
    """This application's part of the shared folder; it goes when the application ends."""
    key = spark.sparkContext.applicationId, shared_dir(spark)
    if key not in _SCRATCH:
        _SCRATCH[key] = f"{key[1]}/lineage-{key[0]}"
        path, files = _path(spark, _SCRATCH[key])
        files.mkdirs(path)
        files.deleteOnExit(path)
    return _SCRATCH[key]


def stored(df: DataFrame, label: str = "step") -> DataFrame:
    """Cut the lineage by a table in the folder all executors share."""
    path = f"{scratch(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def stored_counted(df: DataFrame, label: str = "step", path: str | None = None, changed: Column | None = None) -> tuple[DataFrame, int]:
    """``stored`` and its number of rows (or of those that are ``changed``), counted while it is written."""
    path, seen = path or f"{scratch(df.sparkSession)}/{label}-{uuid.uuid4().hex}", Observation()
    what = F.lit(True) if changed is None else changed
    df.observe(seen, F.count_if(what).alias("n")).write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    n = seen.get.get("n")
    return out, out.where(what).count() if n is None else n


def built(spark: SparkSession, sf_dir: str, label: str, inputs: tuple[str, ...], make: Callable[[], DataFrame], by: tuple[str, ...] = ()) -> DataFrame:
    """A table that many queries read, made once for an application and the present state of its
    ``inputs`` (length and time of change); ``by``: columns that part its files."""
    state = []
    for name in inputs:
        path, files = _path(spark, f"{sf_dir}/{name}.parquet")
        state.append((files.getContentSummary(path).getLength(), files.getFileStatus(path).getModificationTime()))
    key = (scratch(spark), sf_dir, label, *state)
    if key in _BUILT:
        at, schema = _BUILT[key]
        done, files = _path(spark, f"{at}/_SUCCESS")
        if files.exists(done):
            return spark.read.schema(schema).parquet(at)
    df, at = make(), f"{scratch(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.partitionBy(*by).parquet(at)
    _BUILT[key] = at, df.schema
    return spark.read.schema(df.schema).parquet(at)


def bounded(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` marked for broadcast if it has at most ``rows`` rows; otherwise as it is."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def rows(spark: SparkSession, values: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(values, schema)
