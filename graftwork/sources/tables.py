"""Reading tables and edge lists, writing labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from graftwork.model import EDGES, LABELS


def load_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = "\t") -> DataFrame:
    """An edge list in a fixed schema; text and csv files hold two integers a line, with ``#`` comment lines."""
    if fmt in ("text", "csv"):
        return spark.read.schema(EDGES).option("sep", sep).option("comment", "#").csv(path)
    if fmt not in ("json", "orc", "parquet"):
        raise ValueError(f"unknown format {fmt!r}")
    return spark.read.schema(EDGES).format(fmt).load(path)


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet", sep: str = "\t", compression: str | None = None) -> None:
    """An edge list as (u, v); text can be compressed (gzip), which ``read_edges`` tells by the files' names."""
    w = edges.select("u", "v").write.mode("overwrite")
    w = w.option("compression", compression) if compression else w
    w.option("sep", sep).csv(path) if fmt in ("text", "csv") else w.format(fmt).save(path)


def write_labels(labels: DataFrame, path: str, partitions: int | None = None) -> None:
    """Labels clustered by id, so that range predicates on ids prune row groups."""
    out = labels.repartitionByRange(partitions, "id") if partitions else labels
    out.sortWithinPartitions("id").write.mode("overwrite").parquet(path)


def save_bucketed(labels: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """A bucketed label table: later lookups by id join it without a shuffle of the labels. ``path`` keeps it out of the warehouse."""
    w = labels.write.mode("overwrite").bucketBy(buckets, "id").sortBy("id")
    (w.option("path", path) if path else w).saveAsTable(table)


def read_labels(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(LABELS).parquet(path)


def densify_ids(df: DataFrame, key: str) -> DataFrame:
    """(key, id): dense longs from 0 in key order for string or composite keys."""
    from graftwork.plans.primitives import positions

    keys = df.select(F.col(key).alias("key")).where(F.col("key").isNotNull()).distinct()
    return positions(keys, F.col("key"), []).select("key", F.col("pos").alias("id"))
