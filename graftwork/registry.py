"""All queries of the engine by name, with SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from graftwork.functions import sqlfuncs as Q, theory as T
from graftwork.model import LoopPolicy
from graftwork.operators import analytics as A, components as C, forests as O, metrics as M, staged as S, union_find as U
from graftwork.plans import primitives as P
from graftwork.registry_surroundings import QUERIES as SURROUNDINGS
from graftwork.session import cut, shared_dir
from graftwork.sources import generators as G, graphs as R
from graftwork.sources.datasource import SyntheticGraph
from graftwork.sources.tables import load_table
from graftwork.streaming.incremental import IncrementalLabels, window_edges

Query = Callable[[SparkSession, str], DataFrame]
TAIL = LoopPolicy(tail_rows=200_000)

METHODS = {
    "base": C.components_graft_shortcut,
    "base_seeded": lambda e, v=None: C.components_graft_shortcut(e, v, hook_rule="seeded"),
    "base_directed_twice": lambda e, v=None: C.components_graft_shortcut(e, v, symmetric=True),
    "base_broadcast_lookup": lambda e, v=None: C.components_graft_shortcut(e, v, lookup="broadcast"),
    "relabel": C.components_relabeling,
    "relabel_loops": lambda e, v=None: C.components_relabeling(e, v, compact="loops"),
    "relabel_none": lambda e, v=None: C.components_relabeling(e, v, compact="none"),
    "relabel_full": lambda e, v=None: C.components_relabeling(e, v, label_mode="full"),
    "relabel_tail": lambda e, v=None: C.components_relabeling(e, v, loop=TAIL),
    "staged_base": S.components_staged,
    "staged_relabel": lambda e, v=None: S.components_staged(e, v, inner="relabeling"),
    "staged_star": lambda e, v=None: S.components_staged(e, v, inner="star_hooking"),
    "staged_star_relabel": lambda e, v=None: S.components_staged(e, v, inner="star_hooking_relabel"),
    "staged_routed": lambda e, v=None: S.components_staged(e, v, inner="routed"),
    "staged_sorted": lambda e, v=None: S.components_staged(e, v, inner="sorted_access"),
    "staged_unionfind": lambda e, v=None: S.components_staged(e, v, inner="union_find"),
    "staged_q_06": lambda e, v=None: S.components_staged(e, v, q=0.6, inner="relabeling"),
    "staged_q_max": lambda e, v=None: S.components_staged(e, v, q=1e6, inner="relabeling"),
    "staged_hash_groups": lambda e, v=None: S.components_staged(e, v, q=0.6, inner="relabeling", group_mode="hash"),
    "staged_geometric": lambda e, v=None: S.components_staged(e, v, q=0.6, inner="relabeling", schedule="geometric"),
    "staged_two_phase": lambda e, v=None: S.components_staged(e, v, q=0.6, inner="relabeling", schedule="two_phase"),
    "staged_unpermuted": lambda e, v=None: S.components_staged(e, v, q=0.6, inner="relabeling", permute=False),
    "staged_giant_filter": lambda e, v=None: S.components_staged(e, v, q=0.6, inner="relabeling", giant_filter=True),
    "star": C.components_star_hooking,
    "star_relabel": lambda e, v=None: C.components_star_hooking(e, v, relabel=True),
    "routed": C.components_routed,
    "sorted": C.components_sorted_access,
    "sorted_block": lambda e, v=None: C.components_sorted_access(e, v, key="block"),
    "unionfind": U.components_union_find,
    "labelprop": C.components_label_propagation,
    "auto": S.components_auto,
}
WIDE = ("base", "relabel", "staged_base", "staged_relabel", "unionfind")
WIDE_GRAPHS = ("random_4n", "random_2n", "rmat_10n", "torus40", "order_customer", "shared_lines", "page_links", "vector_near")
#: Graphs with long diameters, where methods that climb or jump once a round need many rounds.
DEEP = ("star", "star_relabel", "staged_star", "staged_star_relabel", "routed", "sorted")
DEEP_GRAPHS = ("path1000", "zigzag1000", "torus40", "torus40_shuffled")
APPLICATIONS = ("dialogue_texts", "page_hosts", "user_sessions", "purchase", "order_part", "supply", "geo", "exact_dups", "benchmark_overlap", "user_minutes", "user_hours", "user_k", "dialogue", "random_1n", "rmat_4n")


def _cc(method: str, name: str) -> Query:
    def query(spark: SparkSession, d: str) -> DataFrame:
        edges, ids = R.graph(spark, d, name)
        return METHODS[method](edges, ids).labels

    return query


def _labels(spark: SparkSession, d: str, name: str) -> DataFrame:
    edges, ids = R.graph(spark, d, name)
    return C.components_relabeling(edges, ids, loop=TAIL).labels


def _edges(spark: SparkSession, d: str, name: str) -> DataFrame:
    return P.canonical_edges(R.graph(spark, d, name)[0])


def _positioned(spark, d, name):
    return P.positions(_edges(spark, d, name), F.md5(F.concat_ws("|", F.lit("42"), "u", "v")), ["u", "v"])


def _incremental(spark: SparkSession, d: str) -> DataFrame:
    """Four micro-batches of the shipment edges, in hash order, through the streaming path's batch step."""
    import uuid

    edges = cut(_edges(spark, d, "shipment").withColumn("b", F.pmod(P.permute_key(), F.lit(4))))
    state = IncrementalLabels(spark, f"{shared_dir(spark)}/incremental-{uuid.uuid4().hex}", TAIL)
    for b in range(4):
        state.add_batch(edges.where(F.col("b") == b).select("u", "v"), b)
    return state.read()


def _asof(spark, d):
    """For every event, the user's last purchase event at or before it."""
    e = load_table(spark, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w).alias("last_purchase"))


def _range_edges(spark, d):
    """Pairs of events of one user at most 60 seconds apart: an interval join on buckets of that length."""
    e = load_table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    a = e.withColumn("b", F.explode(F.array(F.floor(F.col("t") / 60000000), F.floor(F.col("t") / 60000000) + 1)))
    b = e.select(F.col("event_id").alias("v"), "user_id", F.col("t").alias("t2"), F.floor(F.col("t") / 60000000).alias("b"))
    return a.join(b, ["user_id", "b"]).where("t2 >= t AND t2 - t <= 60000000 AND event_id <> v AND (t2 > t OR v > event_id)").select(F.col("event_id").alias("u"), "v")


def _geo_classes(spark, d):
    """Customers by region and nation with the size class of their component."""
    c = load_table(spark, d, "customer").select("c_custkey", "c_nationkey")
    n = load_table(spark, d, "nation").join(F.broadcast(load_table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).select("r_name", "n_name", "c_custkey")


def _label_spread(spark, d):
    flags = load_table(spark, d, "labels").select("doc_id", "quality", "toxic")
    return A.spread(_labels(spark, d, "shared_lines"), flags, "doc_id")


def _by_month(spark: SparkSession, d: str, schema: str, form: Callable[[int, int], list[tuple]]) -> DataFrame:
    """Rows of a closed form for each month's graph: its n vertices are the customers that order, its m edges the orders."""
    o = load_table(spark, d, "orders").where("o_orderdate IS NOT NULL AND o_custkey IS NOT NULL")
    month = (F.year("o_orderdate") * 100 + F.month("o_orderdate")).cast("int").alias("month")
    sizes = o.groupBy(month).agg(F.countDistinct("o_custkey").alias("n"), F.count(F.lit(1)).alias("m"))
    names = ["month", *(field.split()[0] for field in schema.split(","))]

    def run(batches):
        for pdf in batches:
            rows = [(at, *row) for at, n, m in pdf[["month", "n", "m"]].itertuples(index=False) for row in form(int(n), int(m))]
            yield pd.DataFrame(rows, columns=names)

    return sizes.mapInPandas(run, f"month int, {schema}")


def _series(n: int, m: int) -> list[tuple]:
    c = m / n
    return [(c, round(T.giant_fraction_expected(c), 6), round(T.giant_fraction_series(c, 400), 6))]


def _period(spark, d, year):
    li = load_table(spark, d, "lineitem").where(F.year("l_shipdate") == year)
    return R.edges_from_pairs(li, "l_partkey", "l_suppkey").distinct()


def _regions(spark, d):
    """Nations and regions: small enough for a recursive query."""
    n = load_table(spark, d, "nation")
    return Q.components_recursive_sql(spark, R.edges_from_pairs(n, "n_nationkey", "n_regionkey"), 4)


def _synthetic_torus(spark, d):
    """The source's torus over the places of the order keys, named by them."""
    spark.dataSource.register(SyntheticGraph)
    at = cut(G.placed(load_table(spark, d, "orders"), "o_orderkey"))
    edges = spark.read.format("synthetic_graph").options(kind="torus", n=R.TORUS_SIDE, vertices=at.count(), partitions=spark.sparkContext.defaultParallelism).load()
    return P.canonical_edges(G.named_places(edges, at))


def _forest_labels(spark, d):
    """Components of the spanning forests that a table function leaves of each slice of the edges."""
    Q.register_all(spark)
    _edges(spark, d, "page_links").createOrReplaceTempView("_page_edges")
    return C.components_relabeling(spark.sql("SELECT u, v FROM component_edges(TABLE(_page_edges) PARTITION BY u % 7)"), load_vertices(spark, d, "page_links"), loop=TAIL).labels


def load_vertices(spark, d, name):
    return P.endpoints(R.graph(spark, d, name)[0])


def _warp_aggregate(spark, d):
    Q.register_all(spark)
    _positioned(spark, d, "order_customer").createOrReplaceTempView("_requests")
    return spark.sql("SELECT v % 10 AS part, warp_transactions(pos, u) AS transactions FROM _requests GROUP BY v % 10")


def _day_edges(spark, d):
    events = load_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return window_edges(events, "1 day").select("u", "v")


def _threshold(spark, d):
    from graftwork.experiments import exp_giant_threshold

    return spark.createDataFrame(exp_giant_threshold(spark, d))


def _size_quantiles(spark, d):
    sizes = A.component_sizes(_labels(spark, d, "shipment"))
    return sizes.agg(F.percentile("n", 0.5).alias("median"), F.percentile("n", 0.99).alias("p99"), F.max("n").alias("largest"), F.count(F.lit(1)).alias("components"))


#: The giant fraction f(c) by a fixed number of steps of its fixed point, as a table f(c, x).
_FIXED = "f AS (SELECT c, x FROM (WITH RECURSIVE g AS (SELECT c, 1.0::DOUBLE AS x, 0 AS i FROM (VALUES {}) t(c) UNION ALL SELECT c, 1 - exp(-2 * c * x), i + 1 FROM g WHERE i < 400) SELECT c, x FROM g WHERE i = 400))"
#: Each month's graph (month, n, m), and its giant fraction by the same steps.
_MONTHS = """p AS MATERIALIZED (SELECT (year(o_orderdate) * 100 + month(o_orderdate))::INTEGER AS month, count(DISTINCT o_custkey)::DOUBLE AS n, count(*)::DOUBLE AS m
FROM orders WHERE o_orderdate IS NOT NULL AND o_custkey IS NOT NULL GROUP BY 1)"""
_MONTHS_FIXED = "SELECT month, x FROM (WITH RECURSIVE g AS (SELECT month, {c} AS c, 1.0::DOUBLE AS x, 0 AS i FROM p UNION ALL SELECT month, c, 1 - exp(-2 * c * x), i + 1 FROM g WHERE i < 400) SELECT month, x FROM g WHERE i = 400)"
SERIES_SQL = f"""WITH {_MONTHS}, f AS ({_MONTHS_FIXED.format(c='m / n')})
SELECT month, c, round(x, 6) AS expected, round(1 - sum(exp((k - 1) * ln(k) - lgamma(k + 1) + k * (ln(2 * c) - 2 * c))) / (2 * c), 6) AS series
FROM (SELECT month, m / n AS c FROM p) JOIN f USING (month), range(1, 401) t(k) GROUP BY month, c, x"""
LEMMA_SQL = f"""WITH {_MONTHS}, f AS ({_MONTHS_FIXED.format(c='1.0::DOUBLE')})
SELECT month, round(2 * m * log2(n))::BIGINT AS base, round(2 * m - 2 * n)::BIGINT AS update_cost,
round(2 * m * log2(n) - 2 * n * (log2(n) + (m / n - 1) * (1 - x * x) * log2((1 - x) * n + 1)))::BIGINT AS derived,
round((2 * m - 2 * n - m / n * (1 - x * x)) * log2(n))::BIGINT AS printed FROM p JOIN f USING (month)"""
STAGED_BOUND_SQL = f"""WITH {_FIXED.format('(1.0::DOUBLE), (2), (3)')}, g AS (SELECT 0 AS k, 0.0::DOUBLE AS x UNION ALL SELECT c::INTEGER, x FROM f)
SELECT k::INTEGER AS grp, round((1 - x * x) * 2 * 50e6 * log2((1 - x) * 50e6 + 1) / 1e6)::BIGINT AS bound_m FROM g"""
#: Components of the edges before each group, all groups in one recursion over (group, id).
GROUP_INTERNAL_SQL = f"""WITH RECURSIVE e AS MATERIALIZED (SELECT u, v, ((row_number() OVER (ORDER BY md5('42|' || u || '|' || v), u, v) - 1) // (SELECT count(*) // 4 FROM lineitem))::INTEGER AS grp FROM ({R.edges_sql('random_4n')})),
b AS MATERIALIZED (SELECT g.grp, u, v FROM (SELECT DISTINCT grp FROM e) g JOIN e ON e.grp < g.grp UNION ALL SELECT g.grp, v, u FROM (SELECT DISTINCT grp FROM e) g JOIN e ON e.grp < g.grp),
cc(grp, id, comp) USING KEY (grp, id) AS (SELECT DISTINCT grp, u, u FROM b UNION SELECT b.grp, b.v, min(cc.comp) FROM cc JOIN b ON b.grp = cc.grp AND b.u = cc.id JOIN recurring.cc AS now ON now.grp = b.grp AND now.id = b.v WHERE cc.comp < now.comp GROUP BY b.grp, b.v)
SELECT e.grp, count(*) AS edges, count(*) FILTER (x.comp = y.comp) AS internal FROM e LEFT JOIN cc x ON x.grp = e.grp AND x.id = e.u LEFT JOIN cc y ON y.grp = e.grp AND y.id = e.v GROUP BY e.grp"""
ROOTS_SQL = f"SELECT r::INTEGER AS round, CASE r WHEN 1 THEN n ELSE n - hooked END AS roots FROM (SELECT count(*) // 4 AS n FROM lineitem), (SELECT count(DISTINCT v) AS hooked FROM ({R.edges_sql('random_4n')})), (VALUES (1), (2)) t(r)"
GIANT_C_SQL = " UNION ALL ".join(f"SELECT '{g}' AS graph, round(max(k)::DOUBLE / sum(k), 9) AS measured FROM (SELECT count(*) AS k FROM ({R.labels_sql(g)}) GROUP BY comp)" for g in ("random_half", "random_1n", "random_2n", "random_4n"))


def _lemma_bounds(n: int, m: int) -> list[tuple]:
    return [(round(T.base_access_bound(n, m)), round(T.relabel_cost_bound(n, m, 1)), round(T.lemma1_derived(n, m, 1)), round(T.lemma1_as_printed(n, m, 1)))]


def _staged_bounds(spark, d):
    """The bound of each group's accesses, in millions, for 50M vertices in groups of as many edges."""
    parts = [T.staged_access_bound(50e6, 50e6 * (k + 1), 1.0) for k in range(4)]
    return spark.createDataFrame([(k, round((p - (parts[k - 1] if k else 0)) / 1e6)) for k, p in enumerate(parts)], "grp int, bound_m long")


def _staged_rounds(spark, d) -> list[dict]:
    return M.staged_access_rounds(_edges(spark, d, "random_4n"), R.vertex_count(spark, d, 4))


def _group_internal(spark, d):
    rows = M.group_internal_report(_staged_rounds(spark, d), R.vertex_count(spark, d, 4))
    return spark.createDataFrame([(r["grp"], r["edges"], r["internal"]) for r in rows], "grp int, edges long, internal long")


def _lemma_measured(spark, d):
    """Counted accesses of the base and the staged method beside their bounds."""
    e, m = P.settled(_edges(spark, d, "random_4n"))
    n = R.vertex_count(spark, d, 4)
    return spark.createDataFrame([M.lemma_report(M.access_rounds(e, "base"), M.staged_access_rounds(e, n), n, m)])


def _saved(spark, d):
    e, _ = P.settled(_edges(spark, d, "random_4n"))
    return spark.createDataFrame(M.accesses_saved(M.access_rounds(e, "base"), M.access_rounds(e, "relabel")))


def _first_roots(spark, d):
    """Live roots before the first and the second round of the base method."""
    edges, ids = R.graph(spark, d, "random_4n")
    rows = M.roots_per_round(C.components_graft_shortcut(edges, ids).report, R.vertex_count(spark, d, 4))
    return spark.createDataFrame([(r["round"], r["roots"]) for r in rows[:2]], "round int, roots long")


def _giant_by_density(spark, d):
    return _threshold(spark, d).select("graph", F.round("measured", 9).alias("measured"))


def _forest_sizes(spark, d):
    """Vertices and forest edges of each component, as the forest itself joins them."""
    forest = cut(O.spanning_forest(_edges(spark, d, "shipment")))
    labels = cut(C.components_relabeling(forest, loop=TAIL).labels)
    trees = forest.join(labels, F.col("u") == F.col("id")).groupBy("comp").agg(F.count(F.lit(1)).alias("edges"))
    return A.component_sizes(labels).join(trees, "comp").select("comp", F.col("n").alias("vertices"), "edges")


def _sort_beats(n: int, m: int) -> list[tuple]:
    return [(w, T.sort_beats_direct(n, w)) for w in (4.0, 16.0, 32.0, 36.0, 64.0, 128.0)]


def _pram(n: int, m: int) -> list[tuple]:
    """Steps of 128 processors."""
    return [(k, round(T.pram_cost(k, n, m, 128), 3)) for k in ("base", "staged", "update")]


DEPTHS_SQL = f"""WITH RECURSIVE g AS MATERIALIZED ({R.edges_sql('shared_lines')}), e AS MATERIALIZED (SELECT u, v FROM g UNION ALL SELECT v, u FROM g),
r AS MATERIALIZED (SELECT DISTINCT comp FROM ({R.labels_sql('shared_lines')}) WHERE comp IN (SELECT u FROM e)),
b(id, comp, d) USING KEY (id) AS (SELECT comp, comp, 0 FROM r
    UNION SELECT e.v, min(b.comp), min(b.d) + 1 FROM b JOIN e ON e.u = b.id LEFT JOIN recurring.b AS now ON now.id = e.v WHERE now.id IS NULL GROUP BY e.v)
SELECT comp, max(d)::INTEGER AS depth FROM b GROUP BY comp"""
COMPONENT_GRAPH_SQL = f"""WITH c AS ({R.labels_sql('page_hosts')}), e AS ({R.edges_sql('page_links')})
SELECT least(x.comp, y.comp) AS u, greatest(x.comp, y.comp) AS v, count(*) AS edges
FROM e JOIN c x ON x.id = e.u JOIN c y ON y.id = e.v WHERE x.comp <> y.comp GROUP BY 1, 2"""
LABEL_DIFF_SQL = f"""SELECT id, a.comp AS old, b.comp AS new
FROM ({R.labels_sql('page_hosts')}) a FULL JOIN ({R.labels_sql('page_links')}) b USING (id) WHERE a.comp IS DISTINCT FROM b.comp"""
PRAM_SQL = f"""WITH {_MONTHS}, q AS (SELECT month, n, m, 128 AS p, log2(n) AS l FROM p)
SELECT month, 'base' AS method, round((m + n) / p * l * l, 3) AS steps FROM q
UNION ALL SELECT month, 'staged', round(m / (p * n) * (n + n) * l * l, 3) FROM q
UNION ALL SELECT month, 'update', round(m / p * l, 3) FROM q"""
#: Distinct order keys with their places in key order and their number.
_KEYS = "k AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY id) - 1 AS pos, count(*) OVER () AS n FROM (SELECT DISTINCT o_orderkey AS id FROM orders WHERE o_orderkey IS NOT NULL))"
TORUS_SQL = f"""WITH {_KEYS}, s AS (SELECT id, pos // {R.TORUS_SIDE} AS r, pos % {R.TORUS_SIDE} AS c, n FROM k),
e AS (SELECT id, unnest([r * {R.TORUS_SIDE} + (c + 1) % least({R.TORUS_SIDE}, n - r * {R.TORUS_SIDE}), (r + 1) % ((n - c + {R.TORUS_SIDE - 1}) // {R.TORUS_SIDE}) * {R.TORUS_SIDE} + c]) AS pos FROM s)
SELECT DISTINCT least(e.id, k.id) AS u, greatest(e.id, k.id) AS v FROM e JOIN k USING (pos) WHERE e.id <> k.id"""


OTHERS: dict[str, tuple[Query, str | None]] = {
    "spanning_forest_shipment": (
        _forest_sizes,
        f"SELECT comp, count(*) AS vertices, count(*) - 1 AS edges FROM ({R.labels_sql('shipment')}) GROUP BY comp",
    ),
    "root_depths_shared_lines": (
        lambda s, d: O.root_depths(_labels(s, d, "shared_lines"), _edges(s, d, "shared_lines"), max_rows=100),
        DEPTHS_SQL,
    ),
    "component_graph_pages": (
        lambda s, d: A.component_graph(_labels(s, d, "page_hosts"), _edges(s, d, "page_links")),
        COMPONENT_GRAPH_SQL,
    ),
    "label_diff_pages": (
        lambda s, d: A.label_diff(_labels(s, d, "page_hosts"), _labels(s, d, "page_links")),
        LABEL_DIFF_SQL,
    ),
    "theory_sort_beats": (
        lambda s, d: _by_month(s, d, "w double, beats boolean", _sort_beats),
        f"WITH {_MONTHS} SELECT month, w, 8 * (log2(n) - log2(w)) / log2(w) < w AS beats FROM p, (VALUES (4.0::DOUBLE), (16), (32), (36), (64), (128)) t(w)",
    ),
    "theory_pram_cost": (lambda s, d: _by_month(s, d, "method string, steps double", _pram), PRAM_SQL),
    "gen_star": (lambda s, d: P.canonical_edges(G.star_of(load_table(s, d, "orders"), "o_orderkey")), f"WITH {_KEYS} SELECT id AS u, (SELECT max(id) FROM k) AS v FROM k WHERE id < (SELECT max(id) FROM k)"),
    "gen_path": (lambda s, d: P.canonical_edges(G.path_of(load_table(s, d, "orders"), "o_orderkey")), f"WITH {_KEYS} SELECT a.id AS u, b.id AS v FROM k a JOIN k b ON b.pos = a.pos + 1"),
    "gen_torus40": (lambda s, d: P.canonical_edges(G.torus_of(load_table(s, d, "orders"), "o_orderkey", R.TORUS_SIDE)), TORUS_SQL),
    "gen_zigzag": (
        lambda s, d: P.canonical_edges(G.zigzag_of(load_table(s, d, "orders"), "o_orderkey")),
        f"WITH {_KEYS}, w AS (SELECT id, CASE WHEN pos < (n + 1) // 2 THEN 2 * pos ELSE 2 * (pos - (n + 1) // 2) + 1 END AS i FROM k) SELECT least(a.id, b.id) AS u, greatest(a.id, b.id) AS v FROM w a JOIN w b ON b.i = a.i + 1",
    ),
    "step_graft_round1": (lambda s, d: P.graft(_edges(s, d, "shipment"), "u", "v"), f"SELECT v AS root, min(u) AS parent FROM ({R.edges_sql('shipment')}) GROUP BY v"),
    "step_shortcut": (lambda s, d: P.shortcut_full(cut(P.graft(_edges(s, d, "random_4n"), "u", "v"))), f"WITH RECURSIVE h AS MATERIALIZED (SELECT v AS root, min(u) AS parent FROM ({R.edges_sql('random_4n')}) GROUP BY v), f(root, parent) USING KEY (root) AS (SELECT root, parent FROM h UNION SELECT f.root, h.parent FROM f JOIN h ON h.root = f.parent) SELECT root, parent FROM f"),
    "step_relabel_round1": (
        lambda s, d: P.relabel(_edges(s, d, "shipment"), cut(P.graft(_edges(s, d, "shipment"), "u", "v")), "distinct"),
        f"WITH e AS MATERIALIZED ({R.edges_sql('shipment')}), h AS (SELECT v AS root, min(u) AS parent FROM e GROUP BY v), r AS (SELECT coalesce(a.parent, e.u) AS x, coalesce(b.parent, e.v) AS y FROM e LEFT JOIN h a ON a.root = e.u LEFT JOIN h b ON b.root = e.v) SELECT DISTINCT least(x, y) AS u, greatest(x, y) AS v FROM r WHERE x <> y",
    ),
    "step_hooks_seeded": (lambda s, d: P.graft(_edges(s, d, "shipment"), "u", "v", "seeded"), None),
    "step_groups": (lambda s, d: P.assign_groups(_edges(s, d, "random_4n"), 15_000, "exact").groupBy("grp").agg(F.count(F.lit(1)).alias("n")), f"SELECT i::INTEGER AS grp, least(15000, m - i * 15000)::BIGINT AS n FROM (SELECT count(*) AS m FROM ({R.edges_sql('random_4n')})), range(1000) t(i) WHERE i * 15000 < m"),
    "live_edges_round1": (
        lambda s, d: P.relabel(_edges(s, d, "random_2n"), P.shortcut_full(cut(P.graft(_edges(s, d, "random_2n"), "u", "v"))), "distinct").agg(F.count(F.lit(1)).alias("n")),
        f"WITH RECURSIVE e AS MATERIALIZED ({R.edges_sql('random_2n')}), h AS MATERIALIZED (SELECT v AS root, min(u) AS parent FROM e GROUP BY v), f(root, parent) USING KEY (root) AS (SELECT root, parent FROM h UNION SELECT f.root, h.parent FROM f JOIN h ON h.root = f.parent), r AS (SELECT coalesce(a.parent, e.u) AS x, coalesce(b.parent, e.v) AS y FROM e LEFT JOIN f a ON a.root = e.u LEFT JOIN f b ON b.root = e.v) SELECT count(*) AS n FROM (SELECT DISTINCT least(x, y), greatest(x, y) FROM r WHERE x <> y)",
    ),
    "transactions_w32_round1": (
        lambda s, d: M.coalesced_transactions(_positioned(s, d, "random_4n"), ["u", "v"]),
        f"WITH p AS (SELECT u, v, row_number() OVER (ORDER BY md5('42|' || u || '|' || v), u, v) - 1 AS pos FROM ({R.edges_sql('random_4n')})) SELECT (2 * count(*))::BIGINT AS accesses, (count(DISTINCT (pos // 32, u // 32)) + count(DISTINCT (pos // 32, v // 32)))::BIGINT AS transactions FROM p",
    ),
    "internal_fraction": (lambda s, d: M.internal_fraction(R.random_cn(s, d, 4)).select(F.round("internal_fraction", 9).alias("internal_fraction")), f"SELECT round(avg(CASE WHEN u = v THEN 1.0::DOUBLE ELSE 0 END), 9) AS internal_fraction FROM ({R.GRAPH_SQL['random_4n']})"),
    "giant_fraction_random_2n": (lambda s, d: M.giant_fraction(_labels(s, d, "random_2n")).select(F.round("giant_fraction", 9).alias("giant_fraction"), "n"), f"SELECT round(max(k)::DOUBLE / sum(k), 9) AS giant_fraction, sum(k)::BIGINT AS n FROM (SELECT count(*) AS k FROM ({R.labels_sql('random_2n')}) GROUP BY comp)"),
    "component_sizes": (lambda s, d: A.component_sizes(_labels(s, d, "shipment")), f"SELECT comp, count(*) AS n FROM ({R.labels_sql('shipment')}) GROUP BY comp"),
    "size_histogram": (lambda s, d: A.size_histogram(_labels(s, d, "shared_lines")), f"SELECT n, count(*) AS components FROM (SELECT count(*) AS n FROM ({R.labels_sql('shared_lines')}) GROUP BY comp) GROUP BY n"),
    "topk_components": (lambda s, d: A.top_components(_labels(s, d, "shipment"), 20), f"SELECT comp, count(*) AS n FROM ({R.labels_sql('shipment')}) GROUP BY comp ORDER BY n DESC, comp LIMIT 20"),
    "win_ranked_components": (lambda s, d: A.ranked_components(_labels(s, d, "page_links"), 10), f"SELECT comp, n, rank() OVER (ORDER BY n DESC)::INTEGER AS rank, (sum(n) OVER (ORDER BY n DESC, comp ROWS UNBOUNDED PRECEDING))::BIGINT AS running, lag(n) OVER (ORDER BY n DESC, comp) AS previous FROM (SELECT comp, count(*) AS n FROM ({R.labels_sql('page_links')}) GROUP BY comp ORDER BY n DESC, comp LIMIT 10)"),
    "accesses_base_random_4n": (lambda s, d: s.createDataFrame(M.access_rounds(_edges(s, d, "random_4n"), "base")), None),
    "accesses_relabel_random_4n": (lambda s, d: s.createDataFrame(M.access_rounds(_edges(s, d, "random_4n"), "relabel")), None),
    "accesses_saved_random_4n": (_saved, None),
    "theory_breakeven": (
        lambda s, d: _by_month(s, d, "n long, closed double, printed double", lambda n, m: [(n, round(T.coalescing_breakeven_closed(n), 6), T.BREAKEVEN_AS_PRINTED)]),
        f"WITH {_MONTHS} SELECT month, n::BIGINT AS n, round(pow(2.0, 8.0 / 41 * log2(n)), 6)::DOUBLE AS closed, 73.01::DOUBLE AS printed FROM p",
    ),
    "theory_sort_cost": (
        lambda s, d: _by_month(s, d, "n long, cost double", lambda n, m: [(n, round(T.sort_access_cost(n, 32), 6))]),
        f"WITH {_MONTHS} SELECT month, n::BIGINT AS n, round(8 * (log2(n) - 5) / 5, 6)::DOUBLE AS cost FROM p",
    ),
    "theory_giant_series": (lambda s, d: _by_month(s, d, "c double, expected double, series double", _series), SERIES_SQL),
    "theory_lemma_bounds": (lambda s, d: _by_month(s, d, "base long, update_cost long, derived long, printed long", _lemma_bounds), LEMMA_SQL),
    "theory_staged_bound": (_staged_bounds, STAGED_BOUND_SQL),
    "group_internal_random_4n": (_group_internal, GROUP_INTERNAL_SQL),
    "lemma_measured_random_4n": (_lemma_measured, None),
    "accesses_staged_random_4n": (lambda s, d: s.createDataFrame(_staged_rounds(s, d)), None),
    "roots_per_round_random_4n": (_first_roots, ROOTS_SQL),
    "monotone_random_2n": (lambda s, d: s.createDataFrame(M.monotone_rounds(_edges(s, d, "random_2n"))).agg(F.sum("grew").alias("grew")), "SELECT 0::BIGINT AS grew"),
    "giant_fraction_c": (_giant_by_density, GIANT_C_SQL),
    "theory_relabel_bound": (
        lambda s, d: _by_month(s, d, "round long, saved double", lambda n, m: list(enumerate(T.relabel_saving_lower_bound(n, 6)))),
        f"WITH {_MONTHS} SELECT month, i AS round, (n * (1 - pow(0.5, i)))::DOUBLE AS saved FROM p, range(6) t(i)",
    ),
    "label_spread": (_label_spread, f"SELECT comp, count(*) AS n, sum(quality)::BIGINT AS quality, sum(toxic)::BIGINT AS toxic FROM ({R.labels_sql('shared_lines')}) c JOIN labels l ON l.doc_id = c.id GROUP BY comp"),
    "join_semi_seed_members": (lambda s, d: A.members_of(_labels(s, d, "shipment"), s.range(1, 11).select((F.col("id") * 2).alias("id"))), f"WITH c AS ({R.labels_sql('shipment')}) SELECT id, comp FROM c WHERE comp IN (SELECT comp FROM c WHERE id IN (2, 4, 6, 8, 10, 12, 14, 16, 18, 20))"),
    "join_anti_isolated": (lambda s, d: s.range(R.vertex_count(s, d, 2)).join(P.endpoints(_edges(s, d, "random_2n")), "id", "left_anti"), f"SELECT i AS id FROM range({R.VERTEX_SQL['random_2n']}) t(i) WHERE i NOT IN (SELECT unnest([u, v]) FROM ({R.edges_sql('random_2n')}))"),
    "join_asof_purchase": (_asof, "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS last_purchase FROM events"),
    "join_range_events": (_range_edges, "SELECT a.event_id AS u, b.event_id AS v FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 SECOND AND a.event_id <> b.event_id AND (b.ts > a.ts OR b.event_id > a.event_id)"),
    "agg_rollup_geo": (lambda s, d: _geo_classes(s, d).rollup("r_name", "n_name").agg(F.count("c_custkey").alias("n")), "SELECT r_name, n_name, count(c_custkey) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)"),
    "agg_cube_geo": (lambda s, d: _geo_classes(s, d).cube("r_name", "n_name").agg(F.count("c_custkey").alias("n")), "SELECT r_name, n_name, count(c_custkey) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, n_name)"),
    "set_intersect_periods": (lambda s, d: _period(s, d, 1995).intersect(_period(s, d, 1996)), "SELECT 2 * l_partkey AS u, 2 * l_suppkey + 1 AS v FROM lineitem WHERE year(l_shipdate) = 1995 INTERSECT SELECT 2 * l_partkey, 2 * l_suppkey + 1 FROM lineitem WHERE year(l_shipdate) = 1996"),
    "set_except_periods": (lambda s, d: _period(s, d, 1995).exceptAll(_period(s, d, 1996)), "SELECT 2 * l_partkey AS u, 2 * l_suppkey + 1 AS v FROM lineitem WHERE year(l_shipdate) = 1995 EXCEPT SELECT 2 * l_partkey, 2 * l_suppkey + 1 FROM lineitem WHERE year(l_shipdate) = 1996"),
    "degrees": (lambda s, d: _edges(s, d, "rmat_10n").select(F.explode(F.array("u", "v")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("degree")), f"SELECT id, count(*) AS degree FROM (SELECT unnest([u, v]) AS id FROM ({R.edges_sql('rmat_10n')})) GROUP BY id"),
    "cc_recursive_sql_regions": (_regions, "SELECT DISTINCT unnest([a, b]) AS id, least(low, b) AS comp FROM (SELECT 2 * n_nationkey::BIGINT AS a, 2 * n_regionkey::BIGINT + 1 AS b, min(2 * n_nationkey::BIGINT) OVER (PARTITION BY n_regionkey) AS low FROM nation)"),
    "source_synthetic_torus": (_synthetic_torus, TORUS_SQL),
    "udtf_forest_labels": (_forest_labels, R.labels_sql("page_links")),
    "udaf_warp_transactions": (_warp_aggregate, f"WITH p AS (SELECT u, v, row_number() OVER (ORDER BY md5('42|' || u || '|' || v), u, v) - 1 AS pos FROM ({R.edges_sql('order_customer')})) SELECT v % 10 AS part, count(DISTINCT (pos // 32, u // 32)) AS transactions FROM p GROUP BY v % 10"),
    "udf_giant_fraction": (lambda s, d: (Q.register_all(s), s.sql("SELECT c, round(giant_fraction(c), 6) AS f FROM VALUES (0.5D), (1D), (2D) AS t(c)"))[1], "SELECT * FROM (VALUES (0.5::DOUBLE, 0::DOUBLE), (1, 0.796812), (2, 0.980173)) t(c, f)"),
    "stream_day_edges": (_day_edges, "SELECT DISTINCT 2 * user_id AS u, 2 * epoch(date_trunc('day', ts))::BIGINT + 1 AS v FROM events"),
    "exp_giant_threshold": (_threshold, None),
    "agg_size_quantiles": (_size_quantiles, f"SELECT quantile_cont(n, 0.5)::DOUBLE AS median, quantile_cont(n, 0.99)::DOUBLE AS p99, max(n) AS largest, count(*) AS components FROM (SELECT count(*) AS n FROM ({R.labels_sql('shipment')}) GROUP BY comp)"),
    "stream_incremental_labels": (_incremental, R.labels_sql("shipment")),
}


def queries() -> dict[str, Query]:
    out = {f"cc_{m}_shipment": _cc(m, "shipment") for m in METHODS}
    out |= {f"cc_{m}_{g}": _cc(m, g) for g in WIDE_GRAPHS for m in WIDE}
    out |= {f"cc_{m}_{g}": _cc(m, g) for g in DEEP_GRAPHS for m in DEEP}
    out |= {f"cc_labelprop_{g}": _cc("labelprop", g) for g in ("torus40", "shared_lines")}
    out |= {f"app_{g}": _cc("relabel_tail", g) for g in APPLICATIONS}
    out |= {f"gen_{g}": (lambda s, d, g=g: _edges(s, d, g)) for g in ("random_4n", "random_2n", "random_1n", "random_half", "rmat_10n", "rmat_4n")}
    return out | {k: q for k, (q, _) in (OTHERS | SURROUNDINGS).items()}


def _deep_sql(name: str) -> str:
    """Labels of a graph; one whose diameter is long has a single component from 0 on."""
    sizes = {"path1000": 1000, "zigzag1000": 1000, "torus40": R.TORUS_SIDE**2, "torus40_shuffled": R.TORUS_SIDE**2}
    return f"SELECT i AS id, 0::BIGINT AS comp FROM range({sizes[name]}) t(i)" if name in sizes else R.labels_sql(name)


def oracle_sql() -> dict[str, str]:
    out = {f"cc_{m}_shipment": R.labels_sql("shipment") for m in METHODS}
    for g in WIDE_GRAPHS:
        out |= {f"cc_{m}_{g}": _deep_sql(g) for m in WIDE}
    out |= {f"cc_{m}_{g}": _deep_sql(g) for g in DEEP_GRAPHS for m in DEEP}
    out |= {f"cc_labelprop_{g}": _deep_sql(g) for g in ("torus40", "shared_lines")}
    out |= {f"app_{g}": R.labels_sql(g) for g in APPLICATIONS}
    out |= {f"gen_{g}": R.edges_sql(g) for g in ("random_4n", "random_2n", "random_1n", "random_half", "rmat_10n", "rmat_4n")}
    return out | {k: sql for k, (_, sql) in (OTHERS | SURROUNDINGS).items() if sql}


def flagship(spark: SparkSession, d: str) -> DataFrame:
    edges, ids = R.graph(spark, d, "shipment")
    return S.components_staged(edges, ids, inner="relabeling").labels
