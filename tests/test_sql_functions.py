import pytest

from graftwork.functions import sqlfuncs as Q
from graftwork.functions.theory import giant_fraction_expected
from graftwork.operators import components as C, metrics as M, union_find as U
from graftwork.plans import primitives as P
from graftwork.sources import generators as G
from graftwork.sources.datasource import SyntheticGraph


@pytest.fixture(scope="module")
def sql(spark):
    Q.register_all(spark)
    return spark


def test_scalar_and_aggregate(sql):
    assert sql.sql("SELECT giant_fraction(2.0D)").first()[0] == pytest.approx(giant_fraction_expected(2))
    e = P.positions(G.random_range(sql, 500, 300), P.permute_key(), ["u", "v"])
    e.createOrReplaceTempView("requests")
    want = M.coalesced_transactions(e, ["u"]).first()["transactions"]
    assert sql.sql("SELECT warp_transactions(pos, u) FROM requests").first()[0] == want


def test_table_functions(sql):
    e = P.canonical_edges(G.random_range(sql, 60, 90))
    e.createOrReplaceTempView("some_edges")
    forest = sql.sql("SELECT u, v FROM component_edges(TABLE(some_edges) PARTITION BY u % 3)")
    want = U.components_local([tuple(r) for r in e.collect()])
    assert {r["id"]: r["comp"] for r in C.components_relabeling(forest).labels.collect()} == want
    assert forest.count() < e.count()
    assert sql.sql("SELECT * FROM rmat_edges(6, 5000, 1)").where("u < 64 AND v < 64").count() == 5000


def test_recursive_sql(sql):
    e = sql.createDataFrame([(1, 2), (2, 3), (7, 8)], "u long, v long")
    assert sorted(map(tuple, Q.components_recursive_sql(sql, e, 4).collect())) == [(1, 1), (2, 1), (3, 1), (7, 7), (8, 7)]


def test_synthetic_source(sql):
    sql.dataSource.register(SyntheticGraph)
    read = lambda **o: sql.read.format("synthetic_graph").options(**o).load()
    assert read(kind="random", n=50, m=1234).where("u BETWEEN 0 AND 49").count() == 1234
    torus = read(kind="torus", n=12)
    assert P.canonical_edges(torus).exceptAll(P.canonical_edges(G.torus(sql, 12))).count() == 0 and torus.count() == 288
    assert C.components_relabeling(read(kind="star", n=20)).labels.select("comp").distinct().count() == 1


def test_recursive_components_refuse_deeper_graphs(spark):
    with pytest.raises(ValueError, match="deeper than 3"):
        Q.components_recursive_sql(spark, G.path(spark, 9), 3)
    assert {r["comp"] for r in Q.components_recursive_sql(spark, G.path(spark, 4), 3).collect()} == {0}
