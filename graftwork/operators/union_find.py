"""Partitioned union-find: a spanning forest per partition, merged by a tree of tasks, then verified against all edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from graftwork.model import LoopPolicy, Result, RunReport
from graftwork.operators.components import run, solve_relabeling
from graftwork.plans import primitives as P
from graftwork.session import cut, cut_counted, discard


def solve_union_find(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, partitions: int | None = None, fan_in: int = 8, verify: bool = True, max_rows_per_task: int = 4_000_000) -> DataFrame:
    """Union-find in tasks, which hold at most ``max_rows_per_task`` rows at any time.

    The first level has as many tasks as that bound asks for, and deals edges by both ends, so that a hub is no burden. A merge
    level that would go beyond it goes to the relabelling method instead, and so do edges that fail verification in such number.
    """
    if fan_in < 2:
        raise ValueError("fan_in must be 2 or more")
    edges, m = P.settled(edges)
    p = partitions or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    p = max(1, p, -(-m // max_rows_per_task))
    moves, forest, rows = None, edges.repartition(p, "u", "v"), m
    while moves is None:
        old = forest
        forest, seen = cut_counted(P.forest_partitions(forest, max_rows_per_task), n=F.count(F.lit(1)))
        discard(old)
        report.add_round(rows, 0, kind="merge")
        rows = seen["n"]
        p = -(-p // fan_in)
        if rows > p * max_rows_per_task:
            report.notes["handed_over"] = rows
            moves = solve_relabeling(forest, loop, report)
        elif rows <= max_rows_per_task:
            moves = cut(P.solve_tail(forest))
        else:
            path, forest = forest._graftwork_path, forest.repartition(p, "u", "v")
            forest._graftwork_path = path
    discard(forest)
    while verify:
        left, seen = cut_counted(P.relabel(edges, moves, "loops", rows=m, policy=loop), n=F.count(F.lit(1)))
        report.verify_rounds += 1
        if not seen["n"]:
            discard(left)
            break
        again = cut(P.solve_tail(left)) if seen["n"] <= max_rows_per_task else solve_relabeling(left, loop, report)
        moves = cut(P.compose([moves, again]))
    return moves


def components_union_find(edges, vertices=None, *, partitions=None, fan_in=8, verify=True, max_rows_per_task=4_000_000, loop=LoopPolicy()) -> Result:
    return run("union_find", lambda e, p, r: solve_union_find(e, p, r, partitions=partitions, fan_in=fan_in, verify=verify, max_rows_per_task=max_rows_per_task), edges, vertices, loop)


def components_local(edges: list[tuple[int, int]], vertices: list[int] = ()) -> dict[int, int]:
    """The exact answer for a small edge list on one machine, for tests."""
    ids, roots, _, _ = P.local_forest([(a, b) for a, b in edges if a is not None and b is not None])
    return {v: v for v in vertices} | dict(zip(ids.tolist(), roots.tolist(), strict=True))


def is_exact(labels: DataFrame, edges: DataFrame) -> bool:
    """Whether every edge is internal."""
    return not P.lookup(P.canonical_edges(edges), labels).where(F.col("cu") != F.col("cv")).limit(1).count()
