"""The staged meta-method: random edge groups go one after another through any solver, each relabelled by what is known so far."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, functions as F

from graftwork.functions.theory import giant_fraction_expected
from graftwork.model import LoopPolicy, Result, RunReport
from graftwork.operators import components as C
from graftwork.operators.union_find import solve_union_find
from graftwork.plans import primitives as P
from graftwork.session import cut, discard, stash

INNER = {
    "graft_shortcut": C.solve_base,
    "relabeling": C.solve_relabeling,
    "star_hooking": C.solve_star_hooking,
    "star_hooking_relabel": lambda e, p, r: C.solve_star_hooking(e, p, r, relabel=True),
    "routed": C.solve_routed,
    "sorted_access": C.solve_sorted,
    "union_find": solve_union_find,
}


def solve_staged(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, n: int | None = None, q: float = 1.0, inner: str = "graft_shortcut", permute: bool = True, seed: int = 42, group_mode: str = "exact", schedule: str = "uniform", giant_filter: bool = False) -> DataFrame:
    """Groups of q*n edges; ``n`` defaults to the number of endpoints. Each edge is read once, from its group's folder.

    giant_filter: the update joins only the labels outside of the largest component.
    """
    if q <= 0.5:
        raise ValueError(f"q must be above 1/2, not {q}")
    if inner not in INNER:
        raise ValueError(f"unknown inner method {inner!r}; one of {sorted(INNER)}")
    solver = INNER[inner]
    edges, m = P.settled(edges)
    n = P.endpoints(edges).count() if n is None else n
    size = max(1, math.floor(q * n))
    if group_count(m, size, schedule) == 1:
        report.notes["groups"] = 1
        return solver(edges, loop, report)
    with report.phase("group"):
        slots = P.assign_groups(edges, size, group_mode, seed, schedule, permute, m)
        grouped = stash(slots.select("u", "v", "grp"), "groups", ["grp"])
    groups = range(group_count(m, size, schedule))
    report.notes["groups"] = len(groups)
    ids = cut(P.endpoints(edges)) if giant_filter else None
    compact = "loops" if inner == "graft_shortcut" else "distinct"
    moves: DataFrame | None = None
    for g in groups:
        live = grouped.where(F.col("grp") == g).select("u", "v")
        with report.phase("update"):
            if moves is not None:
                live = P.relabel_beside_giant(live, ids, moves, compact) if giant_filter else P.relabel(live, moves, compact, rows=m, policy=loop)
            live, left = P.settled(live)
        if not left:
            continue
        part = RunReport(report.method)
        new = solver(live, loop, part)
        for r in part.per_round:
            report.add_round(r["live_edges"], r["hooks"], g, r["roots"], r["kind"])
        for k, v in part.phase_seconds.items():
            report.phase_seconds[k] = report.phase_seconds.get(k, 0.0) + v
        if moves is None:
            moves = new
        else:
            old, moves = moves, cut(P.compose([moves, new]))
            discard(old, new)
        discard(live)
    discard(grouped)
    return moves if moves is not None else edges.select(F.col("v").alias("root"), F.col("u").alias("parent")).limit(0)


def group_count(m: int, size: int, schedule: str) -> int:
    """How many groups a schedule makes of m edges (hash mode may leave some of them empty)."""
    even = max(1, -(-m // size))
    return {"uniform": even, "geometric": even.bit_length(), "two_phase": min(even, 2)}[schedule]


def components_staged(edges, vertices=None, *, q=1.0, inner="graft_shortcut", permute=True, seed=42, group_mode="exact", schedule="uniform", giant_filter=False, loop=LoopPolicy()) -> Result:
    n = None if vertices is None else vertices.count()
    return C.run(f"staged_{inner}", lambda e, p, r: solve_staged(e, p, r, n=n, q=q, inner=inner, permute=permute, seed=seed, group_mode=group_mode, schedule=schedule, giant_filter=giant_filter), edges, vertices, loop)


#: Seconds of a barrier, and rows that one core moves through a shuffle in a second; both measured on small runs.
BARRIER, ROWS_PER_CORE = 0.3, 400_000


def plan_seconds(n: int, m: int, cores: int) -> dict[str, float]:
    """Estimated seconds of relabelling and of staging in two groups: shuffled rows over cores, and barriers.

    Relabelling moves most edges in two rounds. Staging moves the first group so, the others once in the update, and then only
    what is outside of the giant component. The factors are row counts of runs on random graphs, per edge and per vertex.
    """
    q = min(1.0, m / max(n, 1))
    f = giant_fraction_expected(q)
    first, rest, rate = q * n, max(0.0, m - q * n), ROWS_PER_CORE * max(cores, 1)
    plain = (5.5 * m + n) / rate + 9 * BARRIER
    staged = (5.5 * first + 2 * rest + 2 * (1 - f * f) * rest + 4 * n) / rate + 17 * BARRIER
    return {"relabeling": plain, "staged": staged}


def choose_plan(n: int, m: int, cores: int = 8) -> dict:
    """Production options for a graph's size: the method with the smaller estimate; small rests end in one task."""
    loop = LoopPolicy(tail_rows=200_000)
    cost = plan_seconds(n, m, cores)
    if cost["relabeling"] <= cost["staged"]:
        return {"method": "relabeling", "loop": loop}
    return {"method": "staged", "q": 1.0, "inner": "relabeling", "schedule": "two_phase", "group_mode": "hash", "loop": loop}


def components_auto(edges, vertices=None) -> Result:
    """Components by the plan that ``choose_plan`` picks for the measured size."""
    e, m = (edges, edges._graftwork_rows) if getattr(edges, "_graftwork_canonical", False) else P.settled(P.canonical_edges(edges))
    e._graftwork_canonical = True
    n = vertices.count() if vertices is not None else m
    plan = choose_plan(n, m, edges.sparkSession.sparkContext.defaultParallelism)
    if plan.pop("method") == "relabeling":
        return C.components_relabeling(e, vertices, loop=plan["loop"])
    return components_staged(e, vertices, **plan)
