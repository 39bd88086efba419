"""Synthetic graphs: hash-portable random and scale-free graphs over given keys, tori, stars, paths and pure range forms."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

#: Scale-free quadrant thresholds .45, .60 and .75 of 65536.
RMAT_THRESHOLDS = (29491, 39321, 49152)
#: Levels whose draws are columns of one projection.
RMAT_STEP = 6


def lineitem_key() -> Column:
    return F.concat_ws("|", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")


def _hex(c: Column) -> Column:
    return F.conv(c, 16, 10).cast("long")


def random_graph(keys: DataFrame, key: Column, n: int) -> DataFrame:
    """One edge per key with both ends drawn from 0..n-1 by the key's hash; loops and duplicates are left to ``canonical_edges``."""
    h = keys.select(F.md5(key).alias("h"))
    return h.select(F.pmod(_hex(F.substring("h", 1, 12)), F.lit(n)).alias("u"), F.pmod(_hex(F.substring("h", 13, 12)), F.lit(n)).alias("v"))


def rmat_levels(n: int) -> int:
    return max(1, math.ceil(math.log2(max(n, 2))))


def rmat_graph(keys: DataFrame, key: Column, levels: int) -> DataFrame:
    """Recursive-matrix edges with probabilities .45, .15, .15, .25: one draw per level sets a bit of each end.

    A draw is the first four hex digits of a hash, compared as text. A few levels at a time are plain columns, which Spark compiles;
    a lambda over an array of levels would be interpreted draw by draw.
    """
    a, b, c = (f"{t:04x}" for t in RMAT_THRESHOLDS)
    none = F.lit(0).cast("long")
    out = keys.select(key.alias("key"), none.alias("u"), none.alias("v"))
    for first in range(0, levels, RMAT_STEP):
        some = range(first, min(first + RMAT_STEP, levels))
        out = out.select("key", "u", "v", *[F.md5(F.concat("key", F.lit(f":{i}"))).alias(f"x{i}") for i in some])
        u, v = F.col("u"), F.col("v")
        for i in some:
            x, bit = F.col(f"x{i}"), F.lit(1 << i).cast("long")
            u += F.when(x >= b, bit).otherwise(none)
            v += F.when(((x >= a) & (x < b)) | (x >= c), bit).otherwise(none)
        out = out.select("key", u.alias("u"), v.alias("v"))
    return out.select("u", "v")


def torus(spark: SparkSession, side: int, layout: str = "rowmajor", seed: int = 42) -> DataFrame:
    """Right and down neighbours with wrap-around; ``shuffled`` renames ids by an affine permutation."""
    n = side * side
    r, c = F.floor(F.col("id") / side), F.col("id") % side
    step = next(s for s in range(seed * 2654435761 % n | 1, 3 * n + 3) if math.gcd(s, n) == 1)
    name = (lambda x: F.pmod(x * step + seed, F.lit(n))) if layout == "shuffled" else (lambda x: x)
    ends = F.explode(F.array(r * side + (c + 1) % side, ((r + 1) % side) * side + c))
    return spark.range(n).select(F.col("id"), ends.alias("v")).select(name(F.col("id")).cast("long").alias("u"), name(F.col("v")).cast("long").alias("v"))


def star(spark: SparkSession, n: int, centre: str = "min") -> DataFrame:
    hub = 0 if centre == "min" else n - 1
    return spark.range(n).where(F.col("id") != hub).select(F.lit(hub).cast("long").alias("u"), F.col("id").alias("v"))


def path(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n - 1).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))


def zigzag(spark: SparkSession, n: int) -> DataFrame:
    """A path that alternates between the low and the high half of the ids."""
    at = lambda i: F.floor(i / 2) + (i % 2) * (n // 2)
    return spark.range(n - 1).select(at(F.col("id")).cast("long").alias("u"), at(F.col("id") + 1).cast("long").alias("v"))


def random_range(spark: SparkSession, n: int, m: int, seed: int = 42) -> DataFrame:
    """Random edges for scale runs, without an input table."""
    return spark.range(m).select(*[F.pmod(F.xxhash64(F.lit(seed), F.lit(k), "id"), F.lit(n)).alias(k) for k in ("u", "v")])


def placed(keys: DataFrame, key: str) -> DataFrame:
    """(id, pos): a table's distinct keys with their places from 0 in key order."""
    from graftwork.sources.tables import densify_ids

    return densify_ids(keys, key).select(F.col("key").cast("long").alias("id"), F.col("id").alias("pos"))


def _walk(steps: DataFrame) -> DataFrame:
    """Edges between ids at consecutive places of a walk (id, at)."""
    nxt = steps.select(F.col("id").alias("v"), (F.col("at") - 1).alias("at"))
    return steps.select(F.col("id").alias("u"), "at").join(nxt, "at").select("u", "v")


def path_of(keys: DataFrame, key: str) -> DataFrame:
    """A path through all keys of a table in their order."""
    return _walk(placed(keys, key).select("id", F.col("pos").alias("at")))


def zigzag_of(keys: DataFrame, key: str) -> DataFrame:
    """A path that alternates between the low and the high half of a table's keys; the low half has the odd one."""
    at = placed(keys, key)
    half = F.lit((at.count() + 1) // 2)
    return _walk(at.select("id", F.when(F.col("pos") < half, 2 * F.col("pos")).otherwise(2 * (F.col("pos") - half) + 1).alias("at")))


def star_of(keys: DataFrame, key: str) -> DataFrame:
    """The largest key of a table as the centre of all others."""
    ids = keys.select(F.col(key).cast("long").alias("v")).where("v IS NOT NULL").distinct()
    return ids.crossJoin(F.broadcast(ids.agg(F.max("v").alias("u")))).where("u <> v").select("u", "v")


def torus_of(keys: DataFrame, key: str, width: int) -> DataFrame:
    """A torus of a table's keys, laid in rows of ``width`` in key order: right and down neighbours, each wrapping in its row or column.

    A last row that is short wraps at its own end, and so do the columns that it does not reach.
    """
    at = placed(keys, key)
    n, pos = F.lit(at.count()), F.col("pos")
    return named_places(at.select(pos.alias("u"), F.explode(F.array(*torus_steps(pos, n, width))).alias("v")), at)


def torus_steps(pos: Column, n: Column, width: int) -> tuple[Column, Column]:
    """The places right of and below a place among ``n`` in rows of ``width``."""
    r, c = F.floor(pos / width), pos % width
    right = r * width + (c + 1) % F.least(F.lit(width), n - r * width)
    down = ((r + 1) % F.floor((n - c + (width - 1)) / width)) * width + c
    return right, down


def named_places(edges: DataFrame, at: DataFrame) -> DataFrame:
    """Edges between places as edges between the ids that stand there."""
    for end in ("u", "v"):
        edges = edges.join(at.select(F.col("pos").alias(end), F.col("id").alias(f"_{end}")), end)
    return edges.select(F.col("_u").alias("u"), F.col("_v").alias("v"))
