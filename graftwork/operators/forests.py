"""Spanning forests, and solvers that run on each component apart."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from graftwork.model import LoopPolicy
from graftwork.plans import primitives as P
from graftwork.session import cut, cut_counted, discard


def spanning_forest(edges: DataFrame, loop: LoopPolicy = LoopPolicy()) -> DataFrame:
    """(u, v): edges that join the same components without a cycle.

    Live edges carry the edge that they stand for. Each round every root that has a smaller neighbour goes under the smallest one and
    hands out the edge behind that; a root moves once, so there are as many edges as vertices less components.
    """
    given = P.canonical_edges(edges)
    live, seen = cut_counted(given.select("u", "v", F.col("u").alias("a"), F.col("v").alias("b")), n=F.count(F.lit(1)))
    found = given.limit(0)
    for k in range(loop.max_rounds):
        if not seen["n"]:
            return found
        best = live.groupBy("v").agg(F.min(F.struct("u", "a", "b")).alias("m"))
        hooks, moved = cut_counted(best.select(F.col("v").alias("root"), F.col("m.u").alias("parent"), "m.a", "m.b"), n=F.count(F.lit(1)))
        chosen = hooks.select(F.col("a").alias("u"), F.col("b").alias("v"))
        found = chosen if not k else found.unionByName(chosen)
        up = P.shortcut_full(hooks.select("root", "parent"), rows=moved["n"], policy=loop)
        m = up.select(F.col("root").alias("_k"), F.col("parent").alias("_t"))
        hot = {end: P.hot_keys(live, end, seen["n"], loop) for end in ("u", "v")}
        nxt = live
        for end in ("u", "v"):
            nxt = P.join_map(nxt, end, m, "_k", hot[end]).select(F.coalesce("_t", end).alias(end), *[c for c in ("u", "v", "a", "b") if c != end])
        nxt = nxt.where("u <> v").groupBy(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).agg(F.min(F.struct("a", "b")).alias("e"))
        old = live
        live, seen = cut_counted(nxt.select("u", "v", "e.a", "e.b"), n=F.count(F.lit(1)))
        discard(old, up)
    raise RuntimeError(f"edges are left after {loop.max_rounds} rounds")


def per_component(labels: DataFrame, edges: DataFrame, solver: Callable[[int, pd.DataFrame], pd.DataFrame], schema: str, max_rows: int = 1_000_000) -> tuple[DataFrame, DataFrame]:
    """(results, rest): ``solver(comp, its edges u, v)`` for every component of at most ``max_rows`` edges, each in one task.

    ``rest`` is (comp, u, v) of the larger components, which no task could hold; they need a method that works in rounds.
    """
    own = labels.select(F.col("id").alias("_i"), "comp")
    placed = P.canonical_edges(edges).join(own, F.col("u") == F.col("_i")).select("comp", "u", "v")
    large = placed.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > max_rows).select(F.col("comp").alias("_c"))
    large = cut(large)  # at most one row for each max_rows edges
    on = F.col("comp") == F.col("_c")
    small = placed.join(large, on, "left_anti").groupBy("comp")
    return small.applyInPandas(lambda key, pdf: solver(int(key[0]), pdf), schema), placed.join(large, on, "left_semi")


def _depth(comp: int, pdf: pd.DataFrame) -> pd.DataFrame:
    ids, code = np.unique(np.concatenate([pdf["u"].to_numpy(), pdf["v"].to_numpy()]), return_inverse=True)
    u, v = code[: len(pdf)], code[len(pdf) :]
    seen = ids == comp
    depth = 0
    while True:
        fresh = np.concatenate([v[seen[u] & ~seen[v]], u[seen[v] & ~seen[u]]])
        if not len(fresh):
            return pd.DataFrame({"comp": [comp], "depth": [depth]})
        seen[fresh] = True
        depth += 1


def root_depths(labels: DataFrame, edges: DataFrame, max_rows: int = 1_000_000, max_levels: int = 1000) -> DataFrame:
    """(comp, depth): how far the farthest vertex of a component is from its smallest id; components without edges have no row.

    This is the number of rounds that label propagation needs. Larger components than a task may hold are walked level by level, where
    a vertex's neighbours lie in its own level, the one before or the next; a deeper one than ``max_levels`` is an error.
    """
    small, rest = per_component(labels, edges, _depth, "comp long, depth int", max_rows)
    rest, seen = cut_counted(rest, n=F.count(F.lit(1)))
    if not seen["n"]:
        return small
    both = cut(rest.select("comp", "u", "v").unionByName(rest.select("comp", F.col("v").alias("u"), F.col("u").alias("v"))))
    level = cut(rest.select("comp", F.col("comp").alias("id")).distinct())
    before, reached = None, level.select("comp", F.lit(0).alias("depth"))
    for k in range(1, max_levels + 1):
        step = both.join(level.select(F.col("id").alias("u")), "u", "left_semi").select("comp", F.col("v").alias("id")).distinct()
        for known in (level, before):
            step = step if known is None else step.join(known.select("id"), "id", "left_anti")
        step, seen = cut_counted(step.select("comp", "id"), n=F.count(F.lit(1)))
        if not seen["n"]:
            far = cut(reached.groupBy("comp").agg(F.max("depth").alias("depth")))
            discard(rest, both)
            return small.unionByName(far)
        reached = reached.unionByName(step.select("comp", F.lit(k).alias("depth")).distinct())
        before, level = level, step
    raise RuntimeError(f"a component is deeper than {max_levels} levels")
