"""Graphs derived from tables: each has a DataFrame form and the SQL that gives the same edges."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from graftwork.sources import generators as G
from graftwork.sources.tables import load_table

TORUS_SIDE, COSINE = 40, 0.4
_KEY = "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber)"


def edges_from_pairs(df: DataFrame, left: str | Column, right: str | Column, bipartite: bool = True) -> DataFrame:
    """Edges between two keys; bipartite keeps their id spaces apart as even and odd numbers."""
    a, b = (F.col(x) if isinstance(x, str) else x for x in (left, right))
    a, b = a.cast("long"), b.cast("long")
    return df.select((2 * a).alias("u"), (2 * b + 1).alias("v")) if bipartite else df.select(a.alias("u"), b.alias("v"))


def edges_from_shared_key(df: DataFrame, id_col: str, key: str) -> DataFrame:
    """A star per key to its smallest id, instead of all pairs."""
    rows = df.select(F.col(id_col).cast("long").alias("v"), F.col(key).alias("_key")).where(F.col("_key").isNotNull())
    least = rows.groupBy("_key").agg(F.min("v").alias("u"))
    return rows.join(least, "_key").select("u", "v")


def random_cn(spark: SparkSession, d: str, rows_per_vertex: float) -> DataFrame:
    li = load_table(spark, d, "lineitem")
    return G.random_graph(li, G.lineitem_key(), vertex_count(spark, d, rows_per_vertex))


def scaled_random(spark: SparkSession, d: str, name: str, copies: str) -> tuple[DataFrame, DataFrame]:
    """A random graph of the same density with ``copies`` times the edges: each row gives one edge per copy number."""
    k, per = int(copies), VERTEX_ROWS[name]
    rows = load_table(spark, d, "lineitem").withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(k))))
    n = vertex_count(spark, d, per) * k
    return G.random_graph(rows, F.concat_ws("|", G.lineitem_key(), "copy"), n), spark.range(n)


def vertex_count(spark: SparkSession, d: str, rows_per_vertex: float) -> int:
    return int(load_table(spark, d, "lineitem").count() // rows_per_vertex)


def _rmat(spark, d, per):
    li = load_table(spark, d, "lineitem")
    return G.rmat_graph(li, G.lineitem_key(), G.rmat_levels(int(li.count() // per)))


def _shipment(spark, d):
    day = F.datediff(F.to_date("l_shipdate"), F.lit("1990-01-01").cast("date"))
    return edges_from_pairs(load_table(spark, d, "lineitem"), F.col("l_orderkey"), F.col("l_suppkey") * 100000 + day)


def _purchase(spark, d):
    o = load_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    li = load_table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    return edges_from_pairs(li.join(o, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", "l_partkey")


def _geo(spark, d):
    c = load_table(spark, d, "customer").select((F.col("c_custkey") * 4).alias("u"), (F.col("c_nationkey") * 4 + 1).cast("long").alias("v"))
    s = load_table(spark, d, "supplier").select((F.col("s_suppkey") * 4 + 2).alias("u"), (F.col("s_nationkey") * 4 + 1).cast("long").alias("v"))
    n = load_table(spark, d, "nation").select((F.col("n_nationkey") * 4 + 1).cast("long").alias("u"), (F.col("n_regionkey") * 4 + 3).cast("long").alias("v"))
    return c.unionByName(s).unionByName(n)


def _shared_lines(spark, d):
    docs = load_table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return edges_from_shared_key(docs.select("doc_id", F.trim("line").alias("line")).where("length(line) >= 20").distinct(), "doc_id", "line")


def _overlap(spark, d, most_short: int = 1000):
    """Documents that contain a passage. A passage's longest inner word (which no cut can have changed) leads to candidates."""
    docs, items = load_table(spark, d, "documents").select("doc_id", "text"), load_table(spark, d, "benchmark").withColumnRenamed("text", "passage")
    words = F.split("passage", " ", -1)
    inner = F.transform(F.slice(words, F.lit(2), F.greatest(F.size(words) - 2, F.lit(0))), lambda w: F.struct(F.length(w).alias("n"), w.alias("w")))
    keyed = items.withColumn("anchor", F.get(F.sort_array(inner, asc=False), F.lit(0))["w"])
    own = docs.select("doc_id", F.explode(F.array_distinct(F.split("text", " ", -1))).alias("anchor"))
    pairs = own.join(keyed.where("anchor IS NOT NULL").select("anchor", "item_id"), "anchor").select("doc_id", "item_id").distinct()
    found = pairs.join(docs, "doc_id").join(items, "item_id").where(F.col("text").contains(F.col("passage"))).select("doc_id", "item_id")
    short = keyed.where("anchor IS NULL AND passage IS NOT NULL").select("item_id", "passage")
    if (n := short.count()) > most_short:
        raise ValueError(f"{n} passages of fewer than three words; at most {most_short} are compared with every document")
    if n:
        found = found.unionByName(docs.join(F.broadcast(short), F.col("text").contains(F.col("passage"))).select("doc_id", "item_id"))
    return edges_from_pairs(found, "doc_id", "item_id")


def _page_links(spark, d):
    p = load_table(spark, d, "pages").select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1))).alias("href"))
    first = p.groupBy("href").agg(F.min("page_id").alias("low"))
    return p.join(first, "href").select(F.col("page_id").alias("u"), F.col("low").alias("v"))


def _page_hosts(spark, d):
    host = F.lower(F.regexp_extract("url", "://([^/?#]*)", 1))
    return edges_from_shared_key(load_table(spark, d, "pages").select("page_id", F.nullif(host, F.lit("")).alias("host")), "page_id", "host")


def _turns(spark, d, key: str):
    return edges_from_shared_key(load_table(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), key), "id", key)


def vector_near(spark: SparkSession, d: str, least: float = COSINE, block_rows: int = 2048) -> DataFrame:
    """Pairs of vectors with cosine >= ``least``: every pair of blocks meets once, as one matrix product.

    There are as many blocks as ``block_rows`` asks for, so a task holds two blocks' vectors and one product of theirs.
    """
    blocks = max(2, -(-load_table(spark, d, "embeddings").count() // block_rows))
    e = load_table(spark, d, "embeddings").select("vec_id", "embedding").withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    others = F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda j: F.struct(F.least("b", j).alias("i"), F.greatest("b", j).alias("j")))
    grid = e.withColumn("cell", F.explode(others)).select("vec_id", "embedding", "b", "cell.i", "cell.j")

    def near(key, pdf: pd.DataFrame) -> pd.DataFrame:
        x = np.array(pdf["embedding"].tolist(), dtype=np.float64)
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        ids, own = pdf["vec_id"].to_numpy(), pdf["b"].to_numpy()
        a, b = np.nonzero(x @ x.T >= least)
        ok = (ids[a] < ids[b]) & ((own[a] != own[b]) | (key[0] == key[1]))
        return pd.DataFrame({"u": ids[a[ok]], "v": ids[b[ok]]})

    return grid.groupBy("i", "j").applyInPandas(near, "u long, v long")


def _epoch(ts: str) -> Column:
    return F.unix_timestamp(F.col(ts).cast("timestamp"))


def _user(spark, d, key):
    return edges_from_pairs(load_table(spark, d, "events"), F.col("user_id"), key)


def _sessions(spark, d):
    from graftwork.streaming.incremental import session_edges

    return session_edges(load_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")))


GRAPHS = {
    "shipment": _shipment,
    "random_4n": lambda s, d: random_cn(s, d, 4),
    "random_2n": lambda s, d: random_cn(s, d, 2),
    "random_1n": lambda s, d: random_cn(s, d, 1),
    "random_half": lambda s, d: random_cn(s, d, 0.5),
    "rmat_10n": lambda s, d: _rmat(s, d, 10),
    "rmat_4n": lambda s, d: _rmat(s, d, 4),
    "torus40": lambda s, d: G.torus(s, TORUS_SIDE),
    "purchase": _purchase,
    "order_part": lambda s, d: edges_from_pairs(load_table(s, d, "lineitem"), "l_orderkey", "l_partkey"),
    "order_customer": lambda s, d: edges_from_pairs(load_table(s, d, "orders"), "o_orderkey", "o_custkey"),
    "supply": lambda s, d: edges_from_pairs(load_table(s, d, "lineitem"), "l_partkey", "l_suppkey"),
    "geo": _geo,
    "exact_dups": lambda s, d: edges_from_shared_key(load_table(s, d, "documents").select("doc_id", F.sha2("text", 256).alias("key")), "doc_id", "key"),
    "shared_lines": _shared_lines,
    "benchmark_overlap": _overlap,
    "vector_near": vector_near,
    "page_links": _page_links,
    "user_minutes": lambda s, d: _user(s, d, F.floor(_epoch("ts") / 60)),
    "user_hours": lambda s, d: _user(s, d, F.floor(_epoch("ts") / 3600)),
    "user_k": lambda s, d: _user(s, d, F.get_json_object("props", "$.k").cast("long")),
    "dialogue": lambda s, d: _turns(s, d, "conv_id"),
    "dialogue_texts": lambda s, d: _turns(s, d, "conv_id").unionByName(_turns(s, d, "text")),
    "page_hosts": _page_hosts,
    "user_sessions": _sessions,
    "path1000": lambda s, d: G.path(s, 1000),
    "zigzag1000": lambda s, d: G.zigzag(s, 1000),
    "torus40_shuffled": lambda s, d: G.torus(s, TORUS_SIDE, "shuffled"),
}


def _hash_sql(n: str) -> str:
    return f"SELECT (('0x' || substr(h, 1, 12))::BIGINT) % {n} AS u, (('0x' || substr(h, 13, 12))::BIGINT) % {n} AS v FROM (SELECT md5({_KEY}) AS h FROM lineitem)"


def _rmat_sql(per: int) -> str:
    a, b, c = G.RMAT_THRESHOLDS
    return f"""SELECT sum(CASE WHEN x >= {b} THEN 1::BIGINT << i ELSE 0 END)::BIGINT AS u, sum(CASE WHEN (x >= {a} AND x < {b}) OR x >= {c} THEN 1::BIGINT << i ELSE 0 END)::BIGINT AS v
    FROM (SELECT rid, i, ('0x' || substr(md5(key || ':' || i), 1, 4))::BIGINT AS x FROM (SELECT row_number() OVER () AS rid, {_KEY} AS key FROM lineitem) k,
    (SELECT unnest(range(ceil(log2((SELECT count(*) FROM lineitem) // {per}))::BIGINT)) AS i) l) GROUP BY rid"""


def _star_sql(rows: str) -> str:
    return f"SELECT min(v) OVER (PARTITION BY k) AS u, v FROM ({rows})"


GRAPH_SQL = {
    "shipment": "SELECT 2 * l_orderkey AS u, 2 * (l_suppkey * 100000 + date_diff('day', DATE '1990-01-01', l_shipdate::DATE)) + 1 AS v FROM lineitem",
    "random_4n": _hash_sql("((SELECT count(*) FROM lineitem) // 4)"),
    "random_2n": _hash_sql("((SELECT count(*) FROM lineitem) // 2)"),
    "random_1n": _hash_sql("(SELECT count(*) FROM lineitem)"),
    "random_half": _hash_sql("((SELECT count(*) FROM lineitem) * 2)"),
    "rmat_10n": _rmat_sql(10),
    "rmat_4n": _rmat_sql(4),
    "torus40": f"SELECT i AS u, unnest([i // {TORUS_SIDE} * {TORUS_SIDE} + (i + 1) % {TORUS_SIDE}, (i + {TORUS_SIDE}) % {TORUS_SIDE**2}]) AS v FROM range({TORUS_SIDE**2}) t(i)",
    "purchase": "SELECT 2 * o_custkey AS u, 2 * l_partkey + 1 AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "order_part": "SELECT 2 * l_orderkey AS u, 2 * l_partkey + 1 AS v FROM lineitem",
    "order_customer": "SELECT 2 * o_orderkey AS u, 2 * o_custkey + 1 AS v FROM orders",
    "supply": "SELECT 2 * l_partkey AS u, 2 * l_suppkey + 1 AS v FROM lineitem",
    "geo": "SELECT c_custkey * 4 AS u, c_nationkey::BIGINT * 4 + 1 AS v FROM customer UNION ALL SELECT s_suppkey * 4 + 2, s_nationkey::BIGINT * 4 + 1 FROM supplier UNION ALL SELECT n_nationkey::BIGINT * 4 + 1, n_regionkey::BIGINT * 4 + 3 FROM nation",
    "exact_dups": _star_sql("SELECT doc_id AS v, text AS k FROM documents"),
    "shared_lines": _star_sql("SELECT DISTINCT v, k FROM (SELECT doc_id AS v, trim(unnest(string_split(text, chr(10)))) AS k FROM documents) WHERE length(k) >= 20"),
    "benchmark_overlap": "SELECT 2 * doc_id AS u, 2 * item_id + 1 AS v FROM documents d JOIN benchmark b ON contains(d.text, b.text)",
    "vector_near": f"SELECT a.vec_id AS u, b.vec_id AS v FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id AND list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) >= {COSINE}",
    "page_links": _star_sql("SELECT DISTINCT page_id AS v, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS k FROM pages"),
    "user_minutes": "SELECT 2 * user_id AS u, 2 * (epoch_ms(ts) // 60000) + 1 AS v FROM events",
    "user_hours": "SELECT 2 * user_id AS u, 2 * (epoch_ms(ts) // 3600000) + 1 AS v FROM events",
    "user_k": "SELECT 2 * user_id AS u, 2 * (props->>'$.k')::BIGINT + 1 AS v FROM events",
    "dialogue": _star_sql("SELECT conv_id * 1000 + turn AS v, conv_id AS k FROM conversations"),
    "dialogue_texts": _star_sql("SELECT conv_id * 1000 + turn AS v, conv_id::VARCHAR AS k FROM conversations UNION ALL SELECT conv_id * 1000 + turn, 't' || text FROM conversations"),
    "page_hosts": _star_sql("SELECT page_id AS v, lower(regexp_extract(url, '://([^/?#]*)', 1)) AS k FROM pages WHERE regexp_extract(url, '://([^/?#]*)', 1) <> ''"),
    "user_sessions": """SELECT 2 * user_id AS u, 2 * floor(epoch(min(ts)))::BIGINT + 1 AS v FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s
    FROM (SELECT user_id, ts, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY user_id, s""",
    "path1000": "SELECT i AS u, i + 1 AS v FROM range(999) t(i)",
    "zigzag1000": "SELECT i // 2 + i % 2 * 500 AS u, (i + 1) // 2 + (i + 1) % 2 * 500 AS v FROM range(999) t(i)",
}

#: Graphs whose vertex set is 0..n-1: SQL for n.
VERTEX_SQL = {"random_4n": "(SELECT count(*) // 4 FROM lineitem)", "random_2n": "(SELECT count(*) // 2 FROM lineitem)", "random_1n": "(SELECT count(*) FROM lineitem)", "random_half": "(SELECT count(*) * 2 FROM lineitem)"}
VERTEX_ROWS = {"random_4n": 4, "random_2n": 2, "random_1n": 1, "random_half": 0.5}


def graph(spark: SparkSession, d: str, name: str) -> tuple[DataFrame, DataFrame | None]:
    """(edges, vertices) of a named graph; vertices are given where ids without an edge belong to it."""
    ids = spark.range(vertex_count(spark, d, VERTEX_ROWS[name])) if name in VERTEX_ROWS else None
    return GRAPHS[name](spark, d), ids


def edges_sql(name: str) -> str:
    return f"SELECT DISTINCT least(u, v)::BIGINT AS u, greatest(u, v)::BIGINT AS v FROM ({GRAPH_SQL[name]}) WHERE u <> v"


def vertices_sql(name: str) -> str:
    if name in VERTEX_SQL:
        return f"SELECT unnest(range({VERTEX_SQL[name]}))::BIGINT AS id"
    return f"SELECT DISTINCT unnest([u, v])::BIGINT AS id FROM ({GRAPH_SQL[name]}) WHERE u IS NOT NULL AND v IS NOT NULL"


def labels_sql(name: str) -> str:
    """Components by propagating the smallest label; the state keeps one row for each id."""
    return f"""WITH RECURSIVE g AS MATERIALIZED ({edges_sql(name)}), e AS MATERIALIZED (SELECT u, v FROM g UNION ALL SELECT v, u FROM g), cc(id, comp) USING KEY (id) AS (
    SELECT id, id AS comp FROM ({vertices_sql(name)}) UNION SELECT e.v, min(cc.comp) FROM cc JOIN e ON e.u = cc.id JOIN recurring.cc AS now ON now.id = e.v WHERE cc.comp < now.comp GROUP BY e.v)
    SELECT id, comp FROM cc"""
