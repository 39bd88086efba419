"""SQL-callable functions: the giant fraction, transactions of a request list, and table functions for forests and synthetic edges."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from graftwork.functions.theory import giant_fraction_expected
from graftwork.plans.primitives import canonical_edges, local_forest, lookup
from graftwork.session import cut


def _giant(c: pd.Series) -> pd.Series:
    return c.map(giant_fraction_expected).astype(float)


def _transactions(pos: pd.Series, key: pd.Series) -> int:
    """Transactions of requests at positions ``pos`` to cells ``key``, 32 requests a warp and 32 cells a block."""
    return int(len(np.unique(np.stack([pos.to_numpy() // 32, key.to_numpy() // 32]), axis=1).T)) if len(pos) else 0


class ForestEdges:
    """A spanning forest of each partition of an edge table."""

    def __init__(self):
        self.u, self.v = [], []

    def eval(self, row):
        self.u.append(row["u"])
        self.v.append(row["v"])

    def terminate(self):
        _, _, fu, fv = local_forest((np.array(self.u, np.int64), np.array(self.v, np.int64)))
        yield from zip(fu.tolist(), fv.tolist(), strict=True)


class RmatEdges:
    """``m`` recursive-matrix edges over 2**levels ids from a seed; quadrants with probability .45, .15, .15 and .25."""

    def eval(self, levels: int, m: int, seed: int):
        rng = np.random.default_rng(seed)
        for _ in range(0, m, 4096):
            n = min(4096, m)
            draw = rng.random((n, levels))
            bit = 1 << np.arange(levels, dtype=np.int64)
            u, v = (draw >= 0.6) @ bit, (((draw >= 0.45) & (draw < 0.6)) | (draw >= 0.75)) @ bit
            yield from zip(u.tolist(), v.tolist(), strict=True)
            m -= n


def register_all(spark: SparkSession) -> None:
    """giant_fraction(c), warp_transactions(pos, key), component_edges(TABLE(...) PARTITION BY ...), rmat_edges(levels, m, seed)."""
    spark.udf.register("giant_fraction", F.pandas_udf(_giant, "double"))
    spark.udf.register("warp_transactions", F.pandas_udf(_transactions, "long", F.PandasUDFType.GROUPED_AGG))
    spark.udtf.register("component_edges", F.udtf(ForestEdges, returnType="u: bigint, v: bigint"))
    spark.udtf.register("rmat_edges", F.udtf(RmatEdges, returnType="u: bigint, v: bigint"))


def components_recursive_sql(spark: SparkSession, edges: DataFrame, levels: int = 12) -> DataFrame:
    """Components of a tiny graph by a recursive query: every id reached within ``levels`` steps, then the smallest.

    Spark's recursion only has UNION ALL, so the rows grow with the paths; the level cap and the size of the graph must be small.
    A graph that is deeper than the cap is an error.
    """
    edges.createOrReplaceTempView("_recursive_edges")
    labels = spark.sql(f"""
        WITH RECURSIVE both AS (SELECT u, v FROM _recursive_edges UNION ALL SELECT v, u FROM _recursive_edges),
        reach(id, seen, step) AS (SELECT DISTINCT u, u, 0 FROM both UNION ALL SELECT b.v, r.seen, r.step + 1 FROM reach r JOIN both b ON b.u = r.id WHERE r.step < {int(levels)} AND r.seen < b.v)
        SELECT id, min(seen) AS comp FROM reach GROUP BY id""")
    labels = cut(labels)
    if lookup(canonical_edges(edges), labels).where("cu <> cv").limit(1).count():
        raise ValueError(f"components are deeper than {levels} levels")
    return labels
