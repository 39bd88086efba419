"""The experiments: each function runs methods on graphs and returns one row per run or measure."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from graftwork.functions import theory as T
from graftwork.model import AccessModel, LoopPolicy, Result
from graftwork.operators import components as C, metrics as M, staged as S, union_find as U
from graftwork.plans import primitives as P
from graftwork.session import local_session, scratch
from graftwork.sources import generators as G, graphs as R

Runner = Callable[[DataFrame, DataFrame | None], Result]
TAIL = LoopPolicy(tail_rows=200_000)
#: A tail that only takes over what rounds have left over, so that the rounds of a small run still count.
SHORT = LoopPolicy(tail_rows=50_000)
TORUS_SIDE = 300

RUNNERS: dict[str, Runner] = {
    "base": C.components_graft_shortcut,
    "relabel": C.components_relabeling,
    "relabel_loops": lambda e, v=None: C.components_relabeling(e, v, compact="loops"),
    "relabel_none": lambda e, v=None: C.components_relabeling(e, v, compact="none"),
    "staged_base": lambda e, v=None: S.components_staged(e, v),
    "staged_relabel": lambda e, v=None: S.components_staged(e, v, inner="relabeling"),
    "staged_two_phase": lambda e, v=None: S.components_staged(e, v, inner="relabeling", schedule="two_phase", group_mode="hash"),
    "staged_uniform": lambda e, v=None: S.components_staged(e, v, inner="relabeling", group_mode="hash"),
    "relabel_tail": lambda e, v=None: C.components_relabeling(e, v, loop=SHORT),
    "staged_tail": lambda e, v=None: S.components_staged(e, v, inner="relabeling", schedule="two_phase", group_mode="hash", loop=SHORT),
    "staged_union_find": lambda e, v=None: S.components_staged(e, v, inner="union_find", schedule="two_phase"),
    "star_hook": C.components_star_hooking,
    "star_hook_relabel": lambda e, v=None: C.components_star_hooking(e, v, relabel=True),
    "staged_star_hook": lambda e, v=None: S.components_staged(e, v, inner="star_hooking"),
    "staged_star_hook_relabel": lambda e, v=None: S.components_staged(e, v, inner="star_hooking_relabel"),
    "routed": C.components_routed,
    "staged_routed": lambda e, v=None: S.components_staged(e, v, inner="routed"),
    "sorted_access": C.components_sorted_access,
    "sorted_block": lambda e, v=None: C.components_sorted_access(e, v, key="block"),
    "lookup_broadcast": lambda e, v=None: C.components_graft_shortcut(e, v, lookup="broadcast"),
    "union_find": U.components_union_find,
    "auto": S.components_auto,
}


def run(spark: SparkSession, d: str, graph: str, method: str, repeats: int = 1) -> dict:
    """One row of the result table: median seconds over ``repeats`` runs, labels written to a sink that keeps nothing, and
    what Spark shuffled and spilled in the last of them. Intermediate tables are deleted after each run."""
    edges, ids = load(spark, d, graph)
    took, result, traffic = [], None, M.Traffic(spark)
    for _ in range(repeats):
        with scratch(spark), traffic:
            result = RUNNERS[method](edges, ids)
            result.labels.write.format("noop").mode("overwrite").save()
        took.append(traffic.seconds)
    report = result.report
    row = {"graph": graph, "method": method, "seconds": statistics.median(took), "rounds": report.rounds, "random_accesses": report.random_accesses(), "verify_rounds": report.verify_rounds}
    return row | traffic.counts | {"phase_seconds": {k: round(v, 3) for k, v in report.phase_seconds.items()}}


_LOADED: dict[tuple, tuple[DataFrame, DataFrame | None]] = {}


def load(spark: SparkSession, d: str, graph: str) -> tuple[DataFrame, DataFrame | None]:
    """A graph's canonical edges, written once per session: making a graph is not part of any measured run.

    torus and torus_shuffled have side ``TORUS_SIDE``, torus_sideK has side K; a name that ends in _xK is a random graph of K edges a row.
    """
    key = (spark.sparkContext.applicationId, d, graph)
    if key not in _LOADED:
        if graph in ("torus", "torus_shuffled"):
            edges, ids = G.torus(spark, TORUS_SIDE, "shuffled" if graph == "torus_shuffled" else "rowmajor"), None
        elif graph.startswith("torus_side"):
            edges, ids = G.torus(spark, int(graph.removeprefix("torus_side"))), None
        elif "_x" in graph:
            edges, ids = R.scaled_random(spark, d, *graph.split("_x"))
        else:
            edges, ids = R.graph(spark, d, graph)
        e = P.settled(P.canonical_edges(edges))[0]
        e._graftwork_canonical = True
        _LOADED[key] = (e, ids)
    return _LOADED[key]


def compare(spark: SparkSession, d: str, graphs, methods, base: str = "base", repeats: int = 1) -> list[dict]:
    """Runs plus each one's speed-up over ``base`` on the same graph."""
    rows = []
    for g in graphs:
        own = [run(spark, d, g, m, repeats) for m in methods]
        ref = next((r["seconds"] for r in own if r["method"] == base), None)
        for place, r in enumerate(sorted(own, key=lambda r: r["seconds"]), 1):
            r |= {"speedup": round(ref / r["seconds"], 3) if ref else None, "rank": place}
        rows += own
    return rows


THREE = ("random_4n", "random_2n", "rmat_10n")


def exp_relabel_gain(spark, d, repeats=1):
    return compare(spark, d, ("rmat_10n", "random_4n", "random_2n"), ("base", "relabel", "relabel_loops", "relabel_none"), repeats=repeats)


def exp_staged_gain(spark, d, repeats=1):
    return compare(spark, d, THREE, ("base", "staged_base", "staged_relabel", "staged_uniform", "staged_two_phase", "routed"), repeats=repeats)


def exp_meta_gain(spark, d, repeats=1):
    """Each inner method alone and inside the staged method."""
    return [r for inner in ("star_hook", "star_hook_relabel", "routed") for r in compare(spark, d, ("random_4n", "rmat_10n"), (inner, f"staged_{inner}"), base=inner, repeats=repeats)]


def exp_rank(spark, d, graph, repeats=1):
    """The four methods on one graph; the staged one with equal groups of n edges, as published, and in two groups."""
    return compare(spark, d, (graph,), ("base", "relabel", "staged_relabel", "staged_two_phase", "union_find"), repeats=repeats)


def exp_best_two(spark, d, repeats=1):
    graphs = (*THREE, "torus", "torus_shuffled", "torus_side1000", "shared_lines", "page_links")
    return compare(spark, d, graphs, ("staged_relabel", "staged_two_phase", "staged_tail", "union_find"), base="union_find", repeats=repeats)


def exp_sorted_access(spark, d, repeats=1):
    rows = compare(spark, d, ("random_4n",), ("base", "sorted_access", "sorted_block"), repeats=repeats)
    model = {"graph": "200M vertices", "method": "model", "sort_cost_passes": T.sort_access_cost(200e6, 32), "breakeven_closed": T.coalescing_breakeven_closed(200e6), "breakeven_solved": T.coalescing_breakeven_solved(200e6), "breakeven_printed": T.BREAKEVEN_AS_PRINTED}
    return [*rows, model]


def exp_lookup_modes(spark, d, repeats=1):
    return compare(spark, d, ("random_4n",), ("base", "lookup_broadcast", "sorted_access", "routed"), repeats=repeats)


def exp_phase_share(spark, d):
    row = run(spark, d, "random_4n", "base")
    total = sum(row["phase_seconds"].values())
    return [{"graph": row["graph"], "phase": k, "share": round(v / total, 3)} for k, v in row["phase_seconds"].items()]


def exp_access_counts(spark, d, model: AccessModel = AccessModel()):
    """Counted accesses and transactions of base, relabelling and the staged method, with the bounds of the latter."""
    rows = []
    for g in THREE:
        e, ids = load(spark, d, g)
        n, m = (ids if ids is not None else P.endpoints(e)).count(), e._graftwork_rows
        base = M.access_rounds(e, "base", model)
        staged = M.staged_access_rounds(e, n, 1.0, model)
        for method, rounds in (("base", base), ("relabel", M.access_rounds(e, "relabel", model)), ("staged", staged)):
            rows.append({"graph": g, "method": method, "rounds": len(rounds), "transactions": sum(r["transactions"] for r in rounds), "accesses": sum(r["accesses"] for r in rounds), "model_accesses": sum(r["model_accesses"] for r in rounds)})
        rows.append({"graph": g, "method": "lemma", **M.lemma_report(base, staged, n, m)})
        rows += [{"graph": g, "method": "group", **r} for r in M.group_internal_report(staged, n)]
    return rows


def exp_scale(spark, d, graph="random_4n_x10"):
    """Ten times the edges: where rows weigh more than barriers."""
    return compare(spark, d, (graph,), ("base", "relabel", "staged_two_phase", "staged_tail", "union_find", "auto"))


def exp_q_sweep(spark, d, graph="random_4n", values=(0.6, 1.0, 2.0, 1e6)):
    rows = []
    edges, ids = load(spark, d, graph)
    for q in values:
        began = time.perf_counter()
        r = S.components_staged(edges, ids, q=q, inner="relabeling")
        r.labels.write.format("noop").mode("overwrite").save()
        rows.append({"graph": graph, "q": q, "groups": r.report.notes["groups"], "rounds": r.report.rounds, "random_accesses": r.report.random_accesses(), "seconds": time.perf_counter() - began})
    return rows


def exp_giant_threshold(spark, d):
    """Measured giant fraction against the fixed point for m = c n."""
    rows = []
    for name, c in (("random_half", 0.5), ("random_1n", 1.0), ("random_2n", 2.0), ("random_4n", 4.0)):
        e, ids = load(spark, d, name)
        got = M.giant_fraction(C.components_relabeling(e, ids, loop=TAIL).labels).first()["giant_fraction"]
        rows.append({"graph": name, "c": c, "measured": got, "expected": T.giant_fraction_expected(c)})
    return rows


def exp_base_scaling(spark, d, cores=(1, 2, 4, 8)):
    """The base method on three graphs for several core counts; each count gets a session of its own, so the given one ends."""
    rows = []
    for k in cores:
        spark.stop()
        spark = local_session(k, app=f"cores-{k}")
        rows += [run(spark, d, g, "base") | {"cores": k} for g in THREE]
    return rows


def exp_ranking(spark, d, repeats=1):
    return compare(spark, d, (*THREE, "shared_lines", "page_links"), ("base", "relabel", "staged_relabel", "staged_two_phase", "union_find", "routed", "star_hook"), repeats=repeats)


EXPERIMENTS = {
    "relabel_gain": exp_relabel_gain, "staged_gain": exp_staged_gain, "meta_gain": exp_meta_gain, "rank_random": lambda s, d: exp_rank(s, d, "random_4n"), "rank_scale_free": lambda s, d: exp_rank(s, d, "rmat_10n"),
    "best_two": exp_best_two, "sorted_access": exp_sorted_access, "lookup_modes": exp_lookup_modes, "phase_share": exp_phase_share, "access_counts": exp_access_counts, "q_sweep": exp_q_sweep, "giant_threshold": exp_giant_threshold, "ranking": exp_ranking, "scale": exp_scale, "base_scaling": exp_base_scaling,
}
