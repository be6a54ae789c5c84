"""Shared working tables: lineage is cut by writing Parquet where every executor can read it."""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"
FREE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_made: list[tuple[SparkSession, str]] = []
_own: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``, as a full URI. Where that is unset, a temporary one on a local master only."""
    configured = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not configured:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not _own:
            _own.append("file://" + tempfile.mkdtemp(prefix="lodecube-"))
        return _own[0]
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(configured)
    full = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).makeQualified(at).toString().rstrip("/")
    return re.sub(r"^file:/+", "file:///", full)


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path for one working table; it is removed when the driver ends."""
    path = f"{shared_dir(spark)}/lodecube-{name}-{uuid.uuid4().hex[:12]}"
    _made.append((spark, path))
    return path


def materialize(df: DataFrame, name: str, batch_rows: int | None = None) -> DataFrame:
    """Write once, read many times: survives lost executors, unlike cached blocks.

    ``batch_rows``: Arrow batches of at most so many rows for this write, where single rows are large. The write's own
    shuffle files go with its end; else they would stay until the driver collects its garbage.
    """
    path = new_path(df.sparkSession, name)
    conf = df.sparkSession.conf
    before = {k: conf.get(k) for k in (BATCH, FREE)}
    try:
        conf.set(FREE, "true")
        if batch_rows:
            conf.set(BATCH, str(batch_rows))
        df.write.parquet(path)
    finally:
        for k, v in before.items():
            conf.set(k, v)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def written(df: DataFrame) -> bool:
    """Whether ``df`` reads working tables only and shuffles nothing, so that it can as well be read again as be written."""
    files = [re.sub(r"^file:/+", "file:///", f) for f in df.inputFiles()]
    ours = tuple(f"{path}/" for _, path in _made)
    return bool(files) and all(f.startswith(ours) for f in files) and not shuffles(df)


def shuffles(df: DataFrame) -> bool:
    return bool(re.search(r"(?m)^[ :+|*()\d-]*Exchange ", df._jdf.queryExecution().executedPlan().toString()))


def spread(df: DataFrame) -> DataFrame:
    """``df`` dealt over all cores where its input has fewer splits than these; large inputs stay as they are.

    So do frames that shuffle: their partitions are known only once the shuffles have run, which would run them twice.
    """
    cores, plan = df.sparkSession.sparkContext.defaultParallelism, df._jdf.queryExecution()
    if shuffles(df):
        return df
    return df.repartition(cores) if plan.toRdd().getNumPartitions() < cores else df


@atexit.register
def _clean() -> None:
    for spark, path in _made:
        try:
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the JVM may be gone already
            return
