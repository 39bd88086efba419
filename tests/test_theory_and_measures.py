import pytest
from pyspark.sql import functions as F

from graftwork.functions import theory as T
from graftwork.operators import analytics as A, components as C, metrics as M
from graftwork.plans import primitives as P
from graftwork.sources import generators as G


@pytest.mark.parametrize(("c", "f"), [(0.5, 0.0), (0.75, 0.582812), (1, 0.796812), (2, 0.980173), (4, 0.999664)])
def test_giant_component(c, f):
    assert T.giant_fraction_expected(c) == pytest.approx(f, abs=1e-6)
    if c > 0.5:
        assert T.giant_fraction_series(c, 400) == pytest.approx(f, abs=1e-5)


def test_breakeven():
    assert T.coalescing_breakeven_closed(200e6) == pytest.approx(41.6594, abs=1e-3)
    assert T.coalescing_breakeven_solved(200e6) == pytest.approx(35.0064, abs=1e-3)
    assert not T.sort_beats_direct(200e6, 32)


def test_sort_cost_is_least_at_log_w():
    for w in (8, 16, 32, 64):
        assert min(range(1, 12), key=lambda b: T.sort_access_cost(200e6, w, b)) == w.bit_length() - 1
    assert T.sort_access_cost(200e6, 32) == pytest.approx(36.1207, abs=1e-3)


def test_access_bounds():
    n, m = 50e6, 200e6
    assert T.base_access_bound(n, m) == pytest.approx(1.023e10, rel=1e-3)
    assert T.staged_access_bound(n, m, 1) == pytest.approx(3.494e9, rel=1e-3)
    assert T.staged_access_bound(n, m, 1, "simplified") == pytest.approx(5.107e9, rel=1e-3)
    assert T.lemma1_derived(n, m, 1) == pytest.approx(5.123e9, rel=1e-3)
    assert T.lemma1_as_printed(n, m, 1) == pytest.approx(7.673e9, rel=1e-3)
    assert T.relabel_cost_bound(n, m, 1) == 3e8


def test_measured_giant_follows_theory(spark):
    for c in (1, 2):
        n = 4000
        labels = C.components_relabeling(G.random_range(spark, n, c * n), spark.range(n)).labels
        assert M.giant_fraction(labels).first()["giant_fraction"] == pytest.approx(T.giant_fraction_expected(c), abs=0.05)


def test_relabelling_saves_accesses(spark):
    n = 1000
    e = P.canonical_edges(G.random_range(spark, n, 3 * n))
    base, new = M.access_rounds(e, "base"), M.access_rounds(e, "relabel")
    assert len(base) == len(new)
    assert sum(r["model_accesses"] for r in new) < sum(r["accesses"] for r in base)
    assert M.accesses_saved(base, new)[-1]["average"] >= n / 2
    assert sum(r["transactions"] for r in new) < sum(r["transactions"] for r in base)


def test_transactions_of_sequential_reads(spark):
    e = spark.range(64).selectExpr("id as pos", "id as u", "id as v")
    row = M.coalesced_transactions(e, ["u", "v"]).first()
    assert (row["accesses"], row["transactions"]) == (128, 4)


def test_partitions_compare(spark):
    a = spark.createDataFrame([(1, 1), (2, 1), (3, 3)], "id long, comp long")
    b = spark.createDataFrame([(1, 9), (2, 9), (3, 4)], "id long, comp long")
    c = spark.createDataFrame([(1, 1), (2, 2), (3, 3)], "id long, comp long")
    assert M.same_partition(a, b) and not M.same_partition(a, c)
    assert M.rand_index(a, b).first()[0] == 1.0
    assert M.monotone(c, a) == 0 and M.monotone(a, c) == 1
    assert A.label_diff(a, c).count() == 1 and A.is_connected(a, 1, 2)


def test_staged_groups_follow_the_giant_component(spark):
    e = P.canonical_edges(G.random_range(spark, 4000, 16000))
    rows = M.staged_access_rounds(e, 4000)
    groups = M.group_internal_report(rows, 4000)
    assert [g["grp"] for g in groups] == [0, 1, 2, 3] and all(abs(g["fraction"] - g["expected"]) < 0.03 for g in groups)
    lemma = M.lemma_report(M.access_rounds(e, "base"), rows, 4000, e.count())
    assert lemma["staged"] < lemma["staged_bound"] and lemma["base"] < lemma["base_bound"] and lemma["saved"] > lemma["update"]


def test_labels_never_grow(spark):
    rows = M.monotone_rounds(G.random_range(spark, 300, 400))
    assert rows and all(r["grew"] == 0 and r["fell"] > 0 for r in rows)


def test_traffic_counts_shuffled_rows(spark):
    with M.Traffic(spark) as t:
        spark.range(1000).repartition(7, "id").write.format("noop").mode("overwrite").save()
    assert t.counts["shuffle_rows"] == 1000 and t.counts["shuffle_bytes"] > 0 and t.counts["stages"] >= 2
    assert M.exchanges(spark.range(9).groupBy((F.col("id") % 3).alias("k")).count()) == 1


def test_speedup_ranks(spark):
    runs = spark.createDataFrame([("g", "base", 4.0), ("g", "x", 2.0)], "graph string, method string, seconds double")
    assert {r["method"]: (r["speedup"], r["rank"]) for r in M.speedup(runs, "base").collect()} == {"base": (1.0, 2), "x": (2.0, 1)}


def test_costs_and_choice_of_q():
    assert T.pram_cost("staged", 1e6, 1e6, 8) == pytest.approx(T.pram_cost("base", 1e6, 1e6, 8))
    assert T.choose_q(10**6, 4 * 10**6, barrier=1e12) == 4.0
