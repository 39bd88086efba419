import hashlib
import random

import pytest
from pyspark.sql import functions as F

from graftwork.model import LoopPolicy, RunReport
from graftwork.operators import components as C, forests as O, staged as S, union_find as U
from graftwork.plans import primitives as P
from graftwork.registry import METHODS
from graftwork.session import cut
from graftwork.sources import generators as G

HAND = {
    "empty": ([], [1, 2, 3], {1: 1, 2: 2, 3: 3}),
    "loop": ([(4, 4)], [], {4: 4}),
    "double": ([(1, 2), (2, 1), (1, 2)], [], {1: 1, 2: 1}),
    "triangles": ([(1, 2), (2, 3), (1, 3), (7, 8), (8, 9), (7, 9)], [], {1: 1, 2: 1, 3: 1, 7: 7, 8: 7, 9: 7}),
    "low_star": ([(1, k) for k in range(2, 7)], [], dict.fromkeys(range(1, 7), 1)),
    "high_star": ([(6, k) for k in range(1, 6)], [], dict.fromkeys(range(1, 7), 1)),
    "trace": ([(3, 5), (3, 4), (1, 4), (1, 2), (6, 7)], list(range(1, 9)), {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 6, 7: 6, 8: 8}),
    "wide_ids": ([(-5, 3), (3, 2**40)], [], {-5: -5, 3: -5, 2**40: -5}),
    "nulls": ([(None, 1), (1, 2)], [], {1: 1, 2: 1}),
}


def frames(spark, edges, ids):
    e = spark.createDataFrame(edges, "u long, v long")
    return e, spark.createDataFrame([(i,) for i in ids], "id long") if ids else None


def labels(result):
    return {r["id"]: r["comp"] for r in result.labels.collect()}


@pytest.mark.parametrize("name", HAND)
@pytest.mark.parametrize("method", ["base", "relabel", "star", "unionfind", "staged_relabel"])
def test_hand_graphs(spark, name, method):
    edges, ids, expected = HAND[name]
    assert labels(METHODS[method](*frames(spark, edges, ids))) == expected


@pytest.mark.parametrize("method", METHODS)
def test_every_method_agrees_with_union_find(spark, method):
    rng = random.Random(method)
    edges = [(rng.randrange(90), rng.randrange(90)) for _ in range(70)]
    assert labels(METHODS[method](*frames(spark, edges, list(range(90))))) == U.components_local(edges, list(range(90)))


def test_nulls_are_counted(spark):
    r = C.components_graft_shortcut(*frames(spark, [(None, 1), (1, 2)], []), count_nulls=True)
    assert r.report.notes["null_rows"] == 1


def test_trace_of_relabelling_rounds(spark):
    e = P.canonical_edges(frames(spark, *HAND["trace"][:2])[0])
    report = RunReport("relabel")
    C.solve_relabeling(e, LoopPolicy(), report)
    assert [(r["live_edges"], r["hooks"]) for r in report.per_round] == [(5, 4), (1, 1), (0, 0)]


def test_high_star_does_not_halve(spark):
    e = P.canonical_edges(frames(spark, *HAND["high_star"][:2])[0])
    report = RunReport("base")
    C.solve_base(e, LoopPolicy(), report)
    assert [r["hooks"] for r in report.per_round] == [1, 4, 0]


def test_path_takes_ten_doublings(spark):
    passes = []
    P.shortcut_full(cut(P.graft(P.canonical_edges(G.path(spark, 1000)), "u", "v")), passes=passes)
    assert len(passes) == 10


def test_zigzag_takes_two_productive_rounds(spark):
    r = C.components_relabeling(G.zigzag(spark, 1000))
    assert r.report.rounds == 3 and {x["comp"] for x in r.labels.select("comp").distinct().collect()} == {0}


def test_group_sizes(spark):
    e = cut(P.canonical_edges(G.random_range(spark, 400, 900)))
    m = e.count()
    sizes = P.exact_group_sizes(P.assign_groups(e, 100))
    assert sizes == [100] * (m // 100) + ([m % 100] if m % 100 else [])
    geometric = P.exact_group_sizes(P.assign_groups(e, 100, schedule="geometric"))
    assert geometric[:3] == [100, 200, 400] and sum(geometric) == m
    assert P.exact_group_sizes(P.assign_groups(e, 100, schedule="two_phase")) == [100, m - 100]


def test_staged_rejects_small_groups(spark):
    with pytest.raises(ValueError, match="above 1/2"):
        S.components_staged(G.path(spark, 5), q=0.5)


def test_staged_with_one_group_equals_its_inner_method(spark):
    e = G.random_range(spark, 200, 300)
    one = S.components_staged(e, q=1e6, inner="relabeling")
    assert one.report.rounds == C.components_relabeling(e).report.rounds


def test_verification_finds_nothing(spark):
    e = G.random_range(spark, 200, 300)
    r = U.components_union_find(e, partitions=4, fan_in=2)
    assert r.report.verify_rounds == 1 and U.is_exact(r.labels, e)


def test_positions_are_ranks(spark):
    e = P.canonical_edges(G.random_range(spark, 100, 500))
    got = sorted(r["pos"] for r in P.positions(e, P.permute_key(), ["u", "v"]).collect())
    assert got == list(range(len(got)))


def test_schema_errors(spark):
    with pytest.raises(ValueError, match="column 'v'"):
        C.components_relabeling(spark.range(3).withColumnRenamed("id", "u"))


def test_relabelled_graft_has_no_join(spark):
    plan = P.graft(P.canonical_edges(G.path(spark, 9)), "u", "v")._jdf.queryExecution().toString()
    assert "Join" not in plan


@pytest.mark.parametrize("method", ["star", "star_relabel"])
def test_star_hooking_on_deep_graphs(spark, method):
    for edges in (G.path(spark, 1000), G.zigzag(spark, 200)):
        r = METHODS[method](edges)
        assert r.report.rounds <= 10 and {x["comp"] for x in r.labels.select("comp").distinct().collect()} == {0}


def test_label_propagation_obeys_its_round_limit(spark):
    with pytest.raises(RuntimeError, match="after 5 rounds"):
        C.components_label_propagation(G.path(spark, 40), loop=LoopPolicy(max_rounds=5))


def test_label_propagation_needs_few_rounds_on_deep_graphs(spark):
    for edges in (G.path(spark, 1000), G.zigzag(spark, 400)):
        r = C.components_label_propagation(edges)
        assert r.report.rounds <= 20 and {x["comp"] for x in r.labels.select("comp").distinct().collect()} == {0}


def test_star_hooking_stops_reading_edges_inside_a_tree(spark):
    edges = spark.createDataFrame([(i, j) for i in range(12) for j in range(i)] + [(20 + i, 21 + i) for i in range(30)], "u long, v long")
    r = C.components_star_hooking(edges)
    live = [x["live_edges"] for x in r.report.per_round]
    assert live[0] == 96 and live[-1] == 0 and live == sorted(live, reverse=True)
    assert {x["comp"] for x in r.labels.select("comp").distinct().collect()} == {0, 20}


def test_one_group_is_not_written_again(spark):
    r = S.components_staged(G.path(spark, 50), inner="star_hooking")
    assert r.report.notes["groups"] == 1 and "group" not in r.report.phase_seconds
    assert {x["comp"] for x in r.labels.select("comp").distinct().collect()} == {0}


def test_a_method_derives_its_edges_once(spark):
    seen = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            seen.add(len(b))
            yield b

    edges = spark.createDataFrame([(3, 1), (1, 3), (5, 5), (7, 3)], "u long, v long").mapInPandas(counted, "u long, v long")
    labels = C.components_relabeling(edges).labels.collect()
    assert sorted(map(tuple, labels)) == [(1, 1), (3, 1), (5, 5), (7, 1)] and seen.value == 4


def test_scale_free_draws_are_compiled(spark):
    keys = spark.createDataFrame([(str(i),) for i in range(50)], "k string")
    graph = G.rmat_graph(keys, keys["k"], 14)
    assert "lambda" not in graph._jdf.queryExecution().toString()
    x = [[int(hashlib.md5(f"{k}:{i}".encode()).hexdigest()[:4], 16) for i in range(14)] for k in range(50)]
    a, b, c = G.RMAT_THRESHOLDS
    want = [(sum((d >= b) << i for i, d in enumerate(r)), sum(((a <= d < b) or d >= c) << i for i, d in enumerate(r))) for r in x]
    assert sorted(map(tuple, graph.collect())) == sorted(want)


def hub(spark, n=4000):
    """One hub that holds two thirds of all edges, and pairs hanging from its leaves."""
    a = spark.range(1, n).selectExpr("0L as u", "id as v")
    return a.unionByName(spark.range(n // 2).selectExpr("id + 1 as u", f"id + {n} as v"))


@pytest.mark.parametrize("method", [C.components_graft_shortcut, C.components_relabeling, C.components_star_hooking, S.components_staged, U.components_union_find])
def test_hot_keys_are_joined_apart(spark, method):
    r = method(hub(spark), loop=LoopPolicy(skew_rows=0, local_rows=0))
    assert {x["comp"] for x in r.labels.select("comp").distinct().collect()} == {0} and r.labels.count() == 6000


def test_hot_keys_go_by_broadcast_and_the_rest_by_shuffle(spark):
    e, m = P.settled(P.canonical_edges(hub(spark)))
    hot = P.hot_keys(e, "u", m, LoopPolicy(skew_rows=0))
    assert hot == [0] and P.hot_keys(e, "v", m, LoopPolicy(skew_rows=0)) == [] and P.hot_keys(e, "u", m) == []
    moves = spark.createDataFrame([(0, -1), (5, 0)], "root long, parent long").hint("merge")
    out = P.relabel(e, moves, "none", rows=m, policy=LoopPolicy(skew_rows=0))
    plan = out._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" in plan
    assert sorted(map(tuple, out.collect())) == sorted(map(tuple, P.relabel(e, moves, "none").collect()))


def test_union_find_tasks_stay_within_their_bound(spark, monkeypatch):
    seen = spark.sparkContext.accumulator(0)
    real = P.local_forest

    def watched(edges):
        if len(edges[0]) > 400 + 10_000 // 4:  # a full room and one Arrow batch
            seen.add(1)
        return real(edges)

    monkeypatch.setattr(P, "local_forest", watched)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "200")
    try:
        e = G.random_range(spark, 3000, 9000)
        r = U.components_union_find(e, partitions=4, max_rows_per_task=400)
        assert r.report.notes["handed_over"] > 400
        assert {x["id"]: x["comp"] for x in r.labels.collect()} == {x["id"]: x["comp"] for x in C.components_relabeling(e).labels.collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert seen.value == 0


def test_forest_of_a_hub_and_a_path():
    rng = random.Random(3)
    for _ in range(50):
        edges = [(rng.randrange(40), rng.randrange(40)) for _ in range(rng.randrange(60))] + [(0, k) for k in range(40, 60)] + [(k, k + 1) for k in range(60, 90)]
        rng.shuffle(edges)
        ids, roots, fu, fv = P.local_forest(edges)
        near = {}
        for a, b in edges:
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
        want = {}
        for s in sorted(near):
            todo = [s] if s not in want else []
            while todo:
                x = todo.pop()
                if x not in want:
                    want[x] = s
                    todo += near[x]
        assert dict(zip(ids.tolist(), roots.tolist(), strict=True)) == want
        assert len(fu) == len(ids) - len(set(want.values())) and all(want[a] == want[b] for a, b in zip(fu.tolist(), fv.tolist(), strict=True))


def test_broadcast_lookup_is_checked(spark, monkeypatch):
    e, labels = P.canonical_edges(G.path(spark, 50)), P.init_labels(spark.range(50))
    plan = lambda: P.lookup(e, labels.hint("merge"), "broadcast")._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in plan()
    monkeypatch.setattr(P, "BROADCAST_ROWS", 10)
    assert "BroadcastHashJoin" not in plan()


def test_written_tables_go(spark):
    import os

    from graftwork.session import discard, scratch, stash

    t = stash(spark.range(5), "gone")
    assert t.count() == 5
    discard(t, None, spark.range(3))
    with scratch(spark) as paths:
        C.components_relabeling(G.path(spark, 20)).labels.collect()
    assert paths and not any(os.path.exists(p.removeprefix("file:")) for p in [t._graftwork_path, *paths])


def test_auto_picks_the_smaller_estimate():
    assert S.choose_plan(150_000, 600_000)["method"] == "relabeling"
    assert S.choose_plan(10**9, 10**10)["method"] == "staged"


def test_spanning_forest(spark):
    for e in (G.zigzag(spark, 200), G.torus(spark, 7), G.star(spark, 50, "max"), G.random_range(spark, 300, 260), G.path(spark, 2).limit(0)):
        forest = [tuple(r) for r in O.spanning_forest(e).collect()]
        given = {tuple(r) for r in P.canonical_edges(e).collect()}
        want = U.components_local(list(given))
        assert set(forest) <= given and len(forest) == len(want) - len(set(want.values()))
        assert U.components_local(forest) == want


def test_components_are_solved_apart_or_by_levels(spark):
    e = G.path(spark, 30).unionByName(G.star(spark, 20, "max").select((F.col("u") + 100).alias("u"), (F.col("v") + 100).alias("v")))
    labels = C.components_relabeling(e).labels
    for most in (1000, 25, 5):  # both components in tasks, the path by levels, both by levels
        assert sorted(map(tuple, O.root_depths(labels, e, max_rows=most).collect())) == [(0, 29), (100, 2)]
    with pytest.raises(RuntimeError, match="deeper than 9"):
        O.root_depths(labels, e, max_rows=5, max_levels=9).collect()
