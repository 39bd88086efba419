"""The operators' queries with production parameters, each over its whole table, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from graftwork.llm import bytededup, decontaminate, licenses, lines, neardup, packing, substrings, topk, toxicity, urlfilter


def _table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from graftwork import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1(spark: SparkSession, d: str) -> DataFrame:
    return decontaminate.digest(decontaminate.find_matches(_table(spark, d, "documents"), _table(spark, d, "benchmark")))


def op2(spark: SparkSession, d: str) -> DataFrame:
    return neardup.classes(_table(spark, d, "documents").select("doc_id", "text"))


def op3(spark: SparkSession, d: str) -> DataFrame:
    return urlfilter.judge(_table(spark, d, "pages").select("page_id", "url"))


def op4(spark: SparkSession, d: str) -> DataFrame:
    return substrings.remove_repeats(_table(spark, d, "documents").select("doc_id", "text"))


def op5(spark: SparkSession, d: str) -> DataFrame:
    return toxicity.judge(_table(spark, d, "documents").select("doc_id", "text", "lang"), _table(spark, d, "labels"))


def op6(spark: SparkSession, d: str) -> DataFrame:
    return lines.digest(lines.drop_lines(_table(spark, d, "documents").select("doc_id", "text")))


def op7(spark: SparkSession, d: str) -> DataFrame:
    return licenses.summary(licenses.scan(_table(spark, d, "documents").select("doc_id", "text")))


def op8(spark: SparkSession, d: str) -> DataFrame:
    return packing.pack_documents(_table(spark, d, "documents"), tokenizer_path())


def op9(spark: SparkSession, d: str) -> DataFrame:
    return bytededup.remove_repeats(_table(spark, d, "documents").select("doc_id", "text"))


def op10(spark: SparkSession, d: str) -> DataFrame:
    e = _table(spark, d, "embeddings").select("vec_id", "embedding")
    return topk.exact_topk(e, e.where(F.col("vec_id") % 50 == 0))


TOPK_SQL = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS e FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2]))::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5"""

_WORD = "[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
_FOLD = "translate(coalesce({}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
DECONTAMINATE_SQL = f"""WITH d AS (SELECT doc_id, regexp_extract_all({_FOLD.format('text')}, '{_WORD}') AS w FROM documents),
i AS (SELECT item_id::VARCHAR AS item_id, regexp_extract_all({_FOLD.format('text')}, '{_WORD}') AS w FROM benchmark),
g AS (SELECT item_id, len(w) AS n, unnest(CASE WHEN len(w) < 10 THEN [w] ELSE list_transform(range(1, len(w) - 8), lambda k: w[k:k + 9]) END) AS v FROM i WHERE len(w) > 0),
p AS (SELECT doc_id, len(w) AS n, unnest(range(1, len(w) + 1)) AS k, w FROM d),
m AS (SELECT p.doc_id, p.k, 10 AS l, g.item_id FROM p JOIN g ON len(g.v) = 10 AND p.w[p.k:p.k + 9] = g.v UNION ALL SELECT p.doc_id, p.k, len(g.v), g.item_id FROM p JOIN g ON len(g.v) < 10 AND p.w[p.k:p.k + len(g.v) - 1] = g.v),
h AS (SELECT doc_id, count(DISTINCT c) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + l)) AS c FROM m) GROUP BY doc_id),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS s FROM (SELECT DISTINCT doc_id, item_id FROM m WHERE item_id IS NOT NULL) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated FROM d LEFT JOIN h USING (doc_id) LEFT JOIN t USING (doc_id)"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"op1_decontaminate": op1, "op2_near_duplicates": op2, "op3_url_filter": op3, "op4_substring_dedup": op4, "op5_toxicity": op5, "op6_line_dedup": op6, "op7_licenses": op7, "op8_pack": op8, "op9_suffix_dedup": op9, "op10_topk": op10}


def oracle_sql() -> dict[str, str]:
    return {"op1_decontaminate": DECONTAMINATE_SQL, "op4_substring_dedup": substrings.ORACLE_SQL, "op6_line_dedup": lines.oracle_sql(), "op9_suffix_dedup": bytededup.ORACLE_SQL, "op10_topk": TOPK_SQL}
