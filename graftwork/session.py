"""Session helpers: a local session for tests and benches, and tables in the shared folder for intermediate results."""

from __future__ import annotations

import os
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, Observation, SparkSession

#: Lets Spark remove a query's shuffle files when the query ends; what later steps need has then been written.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_OPEN: list[list[str]] = []
_LEAVING: set[str] = set()


def local_session(cores: str | int = 8, partitions: int = 8, app: str = "graftwork") -> SparkSession:
    """A session for tests and benches only; production code uses the session it is given."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(app)
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", os.environ.get("GRAFTWORK_DRIVER_MEMORY", "8g"))
        .getOrCreate()
    )


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, or in local mode one of our own.

    On a cluster a machine's own folder would be seen by that machine only, so an unset folder is an error there.
    """
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    made = tempfile.mkdtemp(prefix="graftwork-")
    spark.sparkContext.setCheckpointDir(made)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get().rstrip("/")


def _file(spark: SparkSession, path: str):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()), at


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage with a written table, which survives the loss of executors.

    A checkpoint would do as well, but its plan keeps the constraints of all rounds before it, and the optimizer's time
    then grows from round to round.
    """
    return stash(df, "cut")


def cut_counted(df: DataFrame, **aggregates: Column) -> tuple[DataFrame, dict]:
    """``cut`` with aggregates over the rows that are written, without another pass."""
    seen = Observation()
    out = stash(df.observe(seen, *[c.alias(k) for k, c in aggregates.items()]), "cut")
    return out, seen.get


def stash(df: DataFrame, name: str, partition_by: list[str] | None = None, compression: str | None = None) -> DataFrame:
    """Write ``df`` as Parquet under the shared folder and read it back (columnar, prunable, with size statistics).

    The table goes when ``discard`` names it, when the ``scratch`` block around ends, or else with the application.
    """
    spark = df.sparkSession
    base = f"{shared_dir(spark)}/graftwork-{spark.sparkContext.applicationId}"
    if base not in _LEAVING:
        fs, at = _file(spark, base)
        fs.mkdirs(at)
        fs.deleteOnExit(at)
        _LEAVING.add(base)
    path = f"{base}/{name}-{uuid.uuid4().hex}"
    writer = df.write.option("compression", compression or ("snappy" if partition_by is None else "zstd"))
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    finally:
        spark.conf.set(CLEANUP, before) if before is not None else spark.conf.unset(CLEANUP)
    out = spark.read.schema(df.schema).parquet(path)
    out._graftwork_path = path
    if _OPEN:
        _OPEN[-1].append(path)
    return out


def discard(*frames: DataFrame | None) -> None:
    """Delete the written tables of frames that nothing will read again; other frames are left alone."""
    for df in frames:
        path = getattr(df, "_graftwork_path", None) if df is not None else None
        if path:
            fs, at = _file(df.sparkSession, path)
            fs.delete(at, True)


@contextmanager
def scratch(spark: SparkSession):
    """Every table written inside the block is deleted at its end, so results must be written or collected before."""
    paths: list[str] = []
    _OPEN.append(paths)
    try:
        yield paths
    finally:
        _OPEN.remove(paths)
        for path in paths:
            fs, at = _file(spark, path)
            fs.delete(at, True)
