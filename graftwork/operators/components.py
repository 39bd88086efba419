"""The component methods that graft and shortcut: base, relabelling, routed, sort-ordered, star hooking and label propagation.

Every method is a solver: canonical edges in, a flat map (root, parent) of the ids that move out. Staging, streaming and the
tail solver only rely on that.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F

from graftwork.model import LoopPolicy, Result, RunReport
from graftwork.plans import primitives as P
from graftwork.session import cut, cut_counted, discard

Solver = Callable[[DataFrame, LoopPolicy, RunReport], DataFrame]


def moves_of(labels: DataFrame) -> DataFrame:
    return labels.where(F.col("id") != F.col("comp")).select(F.col("id").alias("root"), F.col("comp").alias("parent"))


def solve_base(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, lookup: str = "hash", hook_rule: str = "min", symmetric: bool = False, seed: int = 42, block: int = 65536, w: int = 32) -> DataFrame:
    """Graft and shortcut on the original endpoints: both labels of each edge are fetched anew in every round."""
    if symmetric:
        edges = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    edges, m = P.settled(edges)
    labels, seen = cut_counted(P.init_labels(P.endpoints(edges)), n=F.count(F.lit(1)))
    ids, roots = seen["n"], seen["n"]
    for k in range(loop.max_rounds):
        with report.phase("graft"):
            pairs = P.lookup(edges, labels, lookup, block=block, w=w, label_rows=ids)
            if lookup in ("sorted", "sorted_block"):
                pairs = P.ordered_writes(pairs, w=1 if lookup == "sorted" else w)
            hooks, seen = cut_counted(P.graft(pairs, hook_rule=hook_rule, seed=seed, round_no=k), n=F.count(F.lit(1)))
            n = seen["n"]
        report.add_round(m, n, roots=roots)
        if not n:
            discard(hooks)
            return moves_of(labels)
        with report.phase("shortcut"):
            flat = P.shortcut_full(hooks, rows=n, policy=loop)
            old, labels = labels, cut(P.move_labels(labels, flat, P.hot_keys(labels, "comp", ids, loop) if k else []))
            discard(old, hooks, flat)
        roots -= n
    raise RuntimeError(f"no end within {loop.max_rounds} rounds")


def solve_relabeling(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, compact: str = "distinct", label_mode: str = "chain", hook_rule: str = "min", seed: int = 42) -> DataFrame:
    """Graft and shortcut on edges that are overwritten by their labels, so that no round needs a label lookup to graft.

    chain keeps each round's map of roots and composes them once at the end; full rewrites the labels of all ids each round.
    """
    if label_mode not in ("chain", "full"):
        raise ValueError(f"unknown label_mode {label_mode!r}")
    maps: list[DataFrame] = []
    live, m = P.settled(edges)
    labels = cut(P.init_labels(P.endpoints(live))) if label_mode == "full" else None
    for k in range(loop.max_rounds):
        tail = 0 < m <= loop.tail_rows
        with report.phase("tail" if tail else "graft"):
            step = P.solve_tail(live.where("u <> v")) if tail else P.graft(live, "u", "v", hook_rule, seed, k)
            hooks, seen = cut_counted(step, n=F.count(F.lit(1))) if m else (None, {"n": 0})
            n = seen["n"]
        report.add_round(m, n, kind="tail" if tail else "graft")
        if not n:
            break
        if not tail:
            with report.phase("shortcut"):
                hooked, hooks = hooks, P.shortcut_full(hooks, rows=n, policy=loop)
                discard(hooked)
        maps.append(hooks)
        if labels is not None:
            old, labels = labels, cut(P.move_labels(labels, hooks))
            discard(old)
        if tail:
            break
        with report.phase("relabel"):
            old = live
            live, seen = cut_counted(P.relabel(live, hooks, compact, rows=m, policy=loop), n=F.count(F.lit(1)))
            m = seen["n"]
            discard(old if k else None)
    else:
        raise RuntimeError(f"no end within {loop.max_rounds} rounds")
    if labels is not None:
        return moves_of(labels)
    return _composed(edges, maps)


def _composed(edges: DataFrame, maps: list[DataFrame]) -> DataFrame:
    if not maps:
        return edges.select(F.col("v").alias("root"), F.col("u").alias("parent")).limit(0)
    return maps[0] if len(maps) == 1 else cut(P.compose(maps))


def solve_star_hooking(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, relabel: bool = False) -> DataFrame:
    """Classic hooking: conditional hooks to smaller labels, then stagnant stars hook to any neighbour, one jump before and after.

    A star is stagnant if no hook of the round left or met it. A hook that met a star and left it one met its root, so the targets
    of the hooks tell which stars have changed; nothing has to climb. Edges whose ends have one parent lie in one tree for good, so
    later rounds do not read them.
    """
    live, m = P.settled(edges)
    forest, seen = cut_counted(P.endpoints(live).select("id", F.col("id").alias("parent")), n=F.count(F.lit(1)))
    n_ids, ids = seen["n"], forest.select("id")
    kept = forest
    for k in range(loop.max_rounds):
        hot = P.hot_keys(forest, "parent", n_ids, loop) if k else []
        snap = P.shortcut_once(forest, "id", "parent", hot).select("id", "parent") if k else forest
        with report.phase("graft"):
            if k:
                met, seen = cut_counted(P.lookup(live, snap.select("id", F.col("parent").alias("comp"))).where("cu <> cv"), n=F.count(F.lit(1)))
                discard(live if k > 1 else None)
                live, m = met.select("u", "v"), seen["n"]
                live._graftwork_path = met._graftwork_path
            else:
                met = live.select("u", "v", F.col("u").alias("cu"), F.col("v").alias("cv"))
            both = _both_ways(met)
            tops = snap.where("id = parent").select(F.col("id").alias("cu"))
            hook1, seen = cut_counted(both.where("cv < cu").join(tops, "cu", "left_semi").groupBy("cu").agg(F.min("cv").alias("cv")), n=F.count(F.lit(1)))
            n = seen["n"]
            mid = cut(_apply(snap, hook1))
            stars = P.mark_stars(mid).where("is_star").select(F.col("root").alias("cu"))
            if n:
                stars = stars.join(hook1.select(F.explode(F.array("cu", "cv")).alias("cu")).distinct(), "cu", "left_anti")
            both = _both_ways(P.lookup(live, mid.select("id", F.col("parent").alias("comp"))))
            hook2, seen = cut_counted(both.join(stars, "cu", "left_semi").groupBy("cu").agg(F.min("cv").alias("cv")), n=F.count(F.lit(1)))
            n += seen["n"]
        with report.phase("jump"):
            old = forest.select("id", F.col("parent").alias("_old"))
            nxt = P.shortcut_once(_apply(mid, hook2), "id", "parent", hot).select("id", "parent").join(old, "id")
            last = forest
            forest, seen = cut_counted(nxt, moved=F.count_if(F.col("parent") != F.col("_old")), roots=F.count_if(F.col("parent") == F.col("id")))
            moved = seen["moved"]
            discard(hook1, hook2, mid, last if last is not kept else None)
        report.add_round(m, n, roots=seen["roots"])
        path, forest = forest._graftwork_path, forest.select("id", "parent")
        forest._graftwork_path = path
        if not moved:
            break
        if relabel:
            with report.phase("relabel"):
                old = live
                live, seen = cut_counted(P.relabel(live, forest, "distinct", "id", "parent", rows=m, policy=loop), n=F.count(F.lit(1)))
                m = seen["n"]
                discard(old if k else None)
    else:
        raise RuntimeError(f"no end within {loop.max_rounds} rounds")
    flat = P.shortcut_full(forest, "id", "parent", rows=n_ids, policy=loop)
    named = P.canonical(ids.join(flat, "id").select("id", F.col("parent").alias("comp")))
    return moves_of(cut(named))


def _both_ways(pairs: DataFrame) -> DataFrame:
    """Pairs of different labels in both directions, by one expansion of each row."""
    ends = F.explode(F.array(F.struct(F.col("cu").alias("a"), F.col("cv").alias("b")), F.struct(F.col("cv").alias("a"), F.col("cu").alias("b"))))
    return pairs.where("cu <> cv").select(ends.alias("p")).select(F.col("p.a").alias("cu"), F.col("p.b").alias("cv"))


def _apply(forest: DataFrame, hooks: DataFrame) -> DataFrame:
    h = hooks.select(F.col("cu").alias("_r"), F.col("cv").alias("_p"))
    return forest.join(h, F.col("id") == F.col("_r"), "left").select("id", F.coalesce("_p", "parent").alias("parent"))


def solve_label_propagation(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, hops: int = 8, few: int = 20) -> DataFrame:
    """Each id takes the smallest label among its neighbours until none changes.

    Once less than one id in ``few`` has moved in a round, or after ``hops`` rounds, the labels' own labels are followed to their ends
    and the edges are overwritten by them, so a region that has one label goes on as one id. The rounds do not grow with the diameter,
    and later ones read the edges between regions only.
    """
    maps: list[DataFrame] = []
    live, m = P.settled(edges)
    while m:
        both = _both_ways(live.select(F.col("u").alias("cu"), F.col("v").alias("cv")))
        hot = P.hot_keys(both, "cu", 2 * m, loop)
        labels, seen = cut_counted(P.init_labels(P.endpoints(live)), n=F.count(F.lit(1)))
        ids = seen["n"]
        for _ in range(hops):
            if report.rounds >= loop.max_rounds:
                raise RuntimeError(f"labels still move after {loop.max_rounds} rounds")
            best = P.join_map(both, "cu", labels, "id", hot).groupBy("cv").agg(F.min("comp").alias("best"))
            nxt, seen = cut_counted(labels.join(best, F.col("id") == F.col("cv"), "left").select("id", F.least("comp", "best").alias("comp"), F.coalesce(F.col("best") < F.col("comp"), F.lit(False)).alias("moved")), n=F.count_if(F.col("moved")))
            n = seen["n"]
            report.add_round(m, n)
            discard(labels)
            path, labels = nxt._graftwork_path, nxt.select("id", "comp")
            labels._graftwork_path = path
            if n * few < ids:
                break
        moves, seen = cut_counted(moves_of(labels), n=F.count(F.lit(1)))
        discard(labels)
        if not n:
            maps.append(moves)
            break
        maps.append(P.shortcut_full(moves, rows=seen["n"], policy=loop))
        old = live
        live, seen = cut_counted(P.relabel(live, maps[-1], "distinct", rows=m, policy=loop), n=F.count(F.lit(1)))
        m = seen["n"]
        discard(moves, old if len(maps) > 1 else None)
    return _composed(edges, maps)


def solve_routed(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, block: int = 65536) -> DataFrame:
    """Base method whose label requests are made once per distinct endpoint, sent to the owner of its block and answered back."""
    return solve_base(edges, loop, report, lookup="routed", block=block)


def solve_sorted(edges: DataFrame, loop: LoopPolicy, report: RunReport, *, key: str = "vertex", w: int = 32) -> DataFrame:
    """Base method whose accesses are ordered: the edges are sorted by one endpoint and then by the other, and the hooks by root.

    With the key ``block`` the order is that of blocks of ``w`` ids, which is all that coalescing needs.
    """
    return solve_base(edges, loop, report, lookup="sorted" if key == "vertex" else "sorted_block", w=w)


def run(name: str, solver: Solver, edges: DataFrame, vertices: DataFrame | None, loop: LoopPolicy, count_nulls: bool = False) -> Result:
    report = RunReport(name)
    began = time.perf_counter()
    if count_nulls:
        P.note_nulls(report, edges)
    if not getattr(edges, "_graftwork_canonical", False):
        given, seen = cut_counted(P.distinct_pairs(edges), n=F.count_if(F.col("u") != F.col("v")))
        ids, edges = P.vertex_set(given, vertices), given.where("u <> v")
        edges._graftwork_rows = seen["n"]
    else:
        ids = P.vertex_set(edges, vertices)
    moves = solver(edges, loop, report)
    report.seconds = time.perf_counter() - began
    return Result(P.label_vertices(ids, moves), report)


def components_graft_shortcut(edges, vertices=None, *, hook_rule="min", lookup="hash", symmetric=False, loop=LoopPolicy(), count_nulls=False) -> Result:
    return run("base", lambda e, p, r: solve_base(e, p, r, lookup=lookup, hook_rule=hook_rule, symmetric=symmetric), edges, vertices, loop, count_nulls)


def components_relabeling(edges, vertices=None, *, compact="distinct", label_mode="chain", hook_rule="min", loop=LoopPolicy(), count_nulls=False) -> Result:
    return run("relabel", lambda e, p, r: solve_relabeling(e, p, r, compact=compact, label_mode=label_mode, hook_rule=hook_rule), edges, vertices, loop, count_nulls)


def components_star_hooking(edges, vertices=None, *, relabel=False, loop=LoopPolicy()) -> Result:
    return run("star_hook_relabel" if relabel else "star_hook", lambda e, p, r: solve_star_hooking(e, p, r, relabel=relabel), edges, vertices, loop)


def components_routed(edges, vertices=None, *, block=65536, loop=LoopPolicy()) -> Result:
    return run("routed", lambda e, p, r: solve_routed(e, p, r, block=block), edges, vertices, loop)


def components_sorted_access(edges, vertices=None, *, key="vertex", w=32, loop=LoopPolicy()) -> Result:
    if key not in ("vertex", "block"):
        raise ValueError(f"unknown key {key!r}")
    return run("sorted_access", lambda e, p, r: solve_sorted(e, p, r, key=key, w=w), edges, vertices, loop)


def components_label_propagation(edges, vertices=None, *, loop=LoopPolicy(max_rounds=1_000_000)) -> Result:
    return run("label_propagation", solve_label_propagation, edges, vertices, loop)
