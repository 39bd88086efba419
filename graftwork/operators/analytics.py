"""What users of component labels ask next: sizes, members, differences, representatives."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F


def component_sizes(labels: DataFrame) -> DataFrame:
    return labels.groupBy("comp").agg(F.count(F.lit(1)).alias("n"))


def size_histogram(labels: DataFrame) -> DataFrame:
    return component_sizes(labels).groupBy("n").agg(F.count(F.lit(1)).alias("components"))


def top_components(labels: DataFrame, k: int) -> DataFrame:
    return component_sizes(labels).orderBy(F.desc("n"), "comp").limit(k)


def ranked_components(labels: DataFrame, k: int) -> DataFrame:
    """The k largest components with rank and running share; the window runs over the k rows alone."""
    top = top_components(labels, k)
    w = Window.orderBy(F.desc("n"), "comp")
    return top.select("comp", "n", F.rank().over(Window.orderBy(F.desc("n"))).alias("rank"), F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("long").alias("running"), F.lag("n").over(w).alias("previous"))


def members_of(labels: DataFrame, seeds: DataFrame) -> DataFrame:
    """All ids in the components that hold one of the seed ids."""
    wanted = labels.join(seeds.select("id"), "id", "left_semi").select("comp").distinct()
    return labels.join(wanted, "comp", "left_semi").select("id", "comp")


def is_connected(labels: DataFrame, a: int, b: int) -> bool:
    return labels.where(F.col("id").isin(a, b)).select("comp").distinct().count() == 1


def label_diff(before: DataFrame, after: DataFrame) -> DataFrame:
    """Ids whose component changed, came or went between two versions."""
    j = before.withColumnRenamed("comp", "old").join(after.withColumnRenamed("comp", "new"), "id", "full_outer")
    return j.where(~F.col("old").eqNullSafe(F.col("new")))


def component_graph(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges between components of a given partition, with their counts."""
    a = labels.select(F.col("id").alias("u"), F.col("comp").alias("cu"))
    b = labels.select(F.col("id").alias("v"), F.col("comp").alias("cv"))
    j = edges.join(a, "u").join(b, "v").where("cu <> cv")
    return j.groupBy(F.least("cu", "cv").alias("u"), F.greatest("cu", "cv").alias("v")).agg(F.count(F.lit(1)).alias("edges"))


def spread(labels: DataFrame, flags: DataFrame, id_col: str) -> DataFrame:
    """Per component: flagged rows and rates of 0/1 flags."""
    j = labels.join(flags.withColumnRenamed(id_col, "id"), "id")
    names = [c for c in flags.columns if c != id_col]
    return j.groupBy("comp").agg(F.count(F.lit(1)).alias("n"), *[F.sum(c).cast("long").alias(c) for c in names])
