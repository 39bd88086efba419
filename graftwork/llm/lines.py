"""Line dedup by a log-template tree of fixed depth.

A line goes down by its token count and its ``lead`` first tokens to a leaf; tokens that hold a digit are fields from the start.
In its leaf, a token that stands at its position in ``min_docs`` documents or more is constant, and any other is a variable field:
so ``user ann logged in`` and ``user bob logged in`` become one template. A line joins the template of its constants if
they are at least the share ``alike`` of its tokens; its own masked text is a template as well. Lines of ``halves_from``
tokens and more have, besides their masked text, two templates of fixed fields: their first half before a variable rest
and their second half behind a variable start. A template that recurs in ``min_docs`` documents marks boilerplate, and its
lines are dropped, but for those of the smallest document that holds it.

Everything is DataFrame expressions over hashes of templates; text is moved once, to meet its document's list of lines to drop.
Templates that hold a large share of all rows meet them by broadcast, at most ``HOT`` at a time.

Defined cases: a null text stays null and has no lines; blank lines stay; a line ends at \\n; every row counts as a document, so
repeated rows recur; rows with the same doc_id are cut alike; a row without doc_id is never the one that keeps its lines; a
document that loses all its lines keeps its row with an empty text; other columns pass through, but for ones named n_lines or
n_dropped, which the counts replace.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from graftwork.plans.primitives import HOT, join_map
from graftwork.session import cut_counted, discard, stash

#: A whole token that holds a digit; it only starts at a token's start, so that long tokens are read once.
FIELD = r"(?<![^ ])[^ 0-9]*+[0-9][^ ]*+"
STAR = "<*>"


def templates(lines: Column, halves_from: int, with_tokens: bool = False) -> Column:
    """For an array of lines, the array of their templates' hashes: the masked line, and halves from ``halves_from`` tokens on.

    With tokens, each line gives structs (template, tokens), where only short lines have tokens. Each step is an array
    transform of its own, so that no part of a line's work is done twice.
    """
    clean = F.transform(lines, lambda x: F.trim(x))
    masked = F.transform(clean, lambda c: F.when(c.rlike("[0-9]"), F.regexp_replace(c, FIELD, STAR)).otherwise(c))
    parsed = F.transform(masked, lambda m: F.struct(m.alias("m"), F.split(m, " ", -1).alias("t")))
    none = F.lit(None).cast("array<string>")

    def row(template: Column, tokens: Column) -> Column:
        return F.struct(template.alias("template"), tokens.alias("tokens")) if with_tokens else template

    def leaf(p):
        n = F.size(p["t"])
        half = F.floor(n / 2).cast("int")
        whole = F.xxhash64(n, F.lit("all"), p["m"])
        first = F.xxhash64(n, F.lit("first"), F.slice(p["t"], F.lit(1), half))
        second = F.xxhash64(n, F.lit("second"), F.slice(p["t"], half + 1, n))
        kind = "array<struct<template:bigint,tokens:array<string>>>" if with_tokens else "array<bigint>"
        long = F.array(row(whole, none), row(first, none), row(second, none))
        return F.when(p["m"] == "", F.array().cast(kind)).when(n >= halves_from, long).otherwise(F.array(row(whole, p["t"])))

    return F.transform(parsed, leaf)


def _lines() -> Column:
    return F.split(F.col("text"), "\n", -1)


def places(docs: DataFrame, halves_from: int = 12) -> DataFrame:
    """(doc_id, template, tokens), once for each template of a row's text; short lines have tokens."""
    own = F.array_distinct(F.flatten(templates(_lines(), halves_from, True)))
    return docs.where("text IS NOT NULL").select("doc_id", F.explode(own).alias("p")).select("doc_id", "p.template", "p.tokens")


def recurring(seen: DataFrame, min_docs: int = 10) -> DataFrame:
    """(template, n, keeper): the templates that stand in at least ``min_docs`` documents, and the smallest of these."""
    return seen.groupBy("template").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("keeper")).where(F.col("n") >= min_docs)


def generalised(seen: DataFrame, min_docs: int = 10, lead: int = 1, alike: float = 0.7) -> DataFrame:
    """(template, wide): for masked short lines, the template of the tokens that are constant in their leaf."""
    lines = seen.where("tokens IS NOT NULL").groupBy("template").agg(F.first("tokens").alias("tokens"), F.count(F.lit(1)).alias("n"))
    lines, seen_lines = cut_counted(lines, tokens=F.sum(F.size("tokens")))
    leaf = F.xxhash64(F.size("tokens"), F.slice("tokens", 1, lead))
    each = lines.select("template", "n", F.size("tokens").alias("size"), leaf.alias("leaf"), F.posexplode("tokens").alias("at", "token"))
    each = each.where(F.col("token") != STAR).withColumn("cell", F.xxhash64("leaf", "at", "token"))
    support = stash(each.groupBy("cell").agg(F.sum("n").alias("k"), F.count(F.lit(1)).alias("rows")).where(F.col("k") >= min_docs), "line-constants")
    hot = _hot(support, "cell", "rows", seen_lines["tokens"] or 0)
    const = join_map(each, "cell", support.select(F.col("cell").alias("_cell"), F.lit(True).alias("is_const")), "_cell", hot).where("is_const")
    wide = const.groupBy("template", "leaf", "size").agg(F.bit_xor(F.xxhash64("at", "token")).alias("mark"), F.count(F.lit(1)).alias("kept"))
    enough = (F.col("kept") >= F.lit(alike) * F.col("size")) & (F.col("kept") < F.col("size"))
    out = stash(wide.where(enough).select("template", F.xxhash64("leaf", "mark", "kept").alias("wide")), "line-wide")
    discard(lines, support)
    return out


def _hot(counts: DataFrame, key: str, n: str, total: int) -> list:
    """Keys of a table of counts that hold a large share of ``total`` rows."""
    top = counts.where(F.col(n) * (2 * HOT) > total).orderBy(F.desc(n), key).limit(HOT).select(key)
    return [r[key] for r in top.collect()]


def _to_drop(seen: DataFrame, often: DataFrame, total: int) -> DataFrame:
    """The rows of ``seen`` whose template recurs, but for the keeper's."""
    table = often.select(F.col("template").alias("_t"), "keeper", F.lit(True).alias("recurs"))
    met = join_map(seen, "template", table, "_t", _hot(often, "template", "n", total))
    return met.where(F.col("recurs") & (F.col("doc_id").isNull() | F.col("keeper").isNull() | (F.col("doc_id") != F.col("keeper"))))


def drops(docs: DataFrame, min_docs: int = 10, lead: int = 1, halves_from: int = 12, alike: float = 0.7) -> DataFrame:
    """(doc_id, templates): for each document, the hashes of the masked lines and halves that it loses."""
    seen, counted = cut_counted(places(docs, halves_from), n=F.count(F.lit(1)))
    often = stash(recurring(seen, min_docs), "line-templates")
    narrow = _to_drop(seen.select("doc_id", "template"), often, counted["n"]).select("doc_id", "template")
    wide = generalised(seen, min_docs, lead, alike)
    short, few = cut_counted(
        join_map(seen.where("tokens IS NOT NULL").select("doc_id", "template"), "template", wide.select(F.col("template").alias("_t"), "wide"), "_t", _hot(often, "template", "n", counted["n"])).where("wide IS NOT NULL"),
        n=F.count(F.lit(1)),
    )
    grouped = short.select("doc_id", F.col("wide").alias("template"), F.col("template").alias("own"))
    once = grouped.groupBy("doc_id", "template").agg(F.first("own").alias("own"))
    often_wide = stash(recurring(once, min_docs), "line-wide-templates")
    broad = _to_drop(grouped, often_wide, few["n"]).select("doc_id", F.col("own").alias("template"))
    out = stash(narrow.unionByName(broad).groupBy("doc_id").agg(F.collect_set("template").alias("templates")), "line-drops")
    discard(seen, often, wide, short, often_wide)
    return out


def drop_lines(docs: DataFrame, min_docs: int = 10, lead: int = 1, halves_from: int = 12, alike: float = 0.7, counts: bool = True) -> DataFrame:
    """The documents, all columns, without the lines of recurring templates; and, if asked for, ``n_lines`` and ``n_dropped``."""
    names = [c for c in docs.columns if not counts or c not in ("n_lines", "n_dropped")]
    lists = drops(docs.select("doc_id", "text"), min_docs, lead, halves_from, alike).select(F.col("doc_id").alias("_id"), F.col("templates").alias("_drop"))
    place = {c: f"_c{i}" for i, c in enumerate(names)}
    own = docs.select("doc_id", "text", *[F.col(f"`{c}`").alias(a) for c, a in place.items()])
    both = F.arrays_zip(_lines().alias("line"), templates(_lines(), halves_from).alias("own"))
    left = F.transform(F.filter(both, lambda x: ~F.arrays_overlap(x["own"], F.col("_drop"))), lambda x: x["line"])
    out = own.join(lists.hint("merge"), F.col("doc_id").eqNullSafe(F.col("_id")), "left").withColumn("_kept", F.when(F.col("_drop").isNotNull(), left))
    text = F.when(F.col("_drop").isNotNull() & F.col("text").isNotNull(), F.array_join("_kept", "\n")).otherwise(F.col("text"))
    n = F.when(F.col("text").isNull(), 0).otherwise(F.length("text") - F.length(F.replace(F.col("text"), F.lit("\n"), F.lit(""))) + 1)
    gone = F.when(F.col("_drop").isNull() | F.col("text").isNull(), 0).otherwise(n - F.size("_kept"))
    others = [F.col(a).alias(c) if c != "text" else text.alias("text") for c, a in place.items()]
    return out.select(*others, *([n.cast("long").alias("n_lines"), gone.cast("long").alias("n_dropped")] if counts else []))


def digest(cut: DataFrame) -> DataFrame:
    return cut.select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


def oracle_sql(min_docs: int = 10, lead: int = 1, halves_from: int = 12, alike: float = 0.7) -> str:
    """The digest in DuckDB, with templates as texts instead of hashes."""
    return f"""WITH l AS (SELECT doc_id, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS k FROM documents),
    m AS (SELECT *, string_split(regexp_replace(trim(line, ' '), '[^ 0-9]*[0-9][^ ]*', '{STAR}', 'g'), ' ') AS t FROM l WHERE trim(line, ' ') <> ''),
    d AS (SELECT t, count(*) AS docs FROM (SELECT DISTINCT doc_id, t FROM m WHERE len(t) < {halves_from}) GROUP BY t),
    e AS (SELECT t, docs, unnest(t) AS w, generate_subscripts(t, 1) AS p FROM d),
    s AS (SELECT len(t) AS n, t[1:{lead}] AS lead, p, w FROM e WHERE w <> '{STAR}' GROUP BY ALL HAVING sum(docs) >= {min_docs}),
    g AS (SELECT t, len(t) || '|wide|' || array_to_string(t[1:{lead}], ' ') || '|' || string_agg(p || '=' || w, ' ' ORDER BY p) AS template FROM e SEMI JOIN s ON s.n = len(e.t) AND s.lead = e.t[1:{lead}] AND s.p = e.p AND s.w = e.w
        GROUP BY t HAVING count(*) >= {alike} * len(t) AND count(*) < len(t)),
    x AS (SELECT doc_id, k, unnest(CASE WHEN len(t) >= {halves_from} THEN [len(t) || '|all|' || array_to_string(t, ' '), len(t) || '|first|' || array_to_string(t[1:len(t) // 2], ' '), len(t) || '|second|' || array_to_string(t[len(t) // 2 + 1:], ' ')] ELSE [len(t) || '|all|' || array_to_string(t, ' ')] END) AS template FROM m
        UNION ALL SELECT doc_id, k, template FROM m JOIN g USING (t)),
    r AS (SELECT template, min(doc_id) AS keeper FROM (SELECT DISTINCT doc_id, template FROM x) GROUP BY template HAVING count(*) >= {min_docs}),
    b AS (SELECT DISTINCT doc_id, k FROM x JOIN r USING (template) WHERE doc_id <> keeper),
    o AS (SELECT doc_id, count(*) AS n_lines, count(b.k) AS n_dropped, coalesce(string_agg(CASE WHEN b.k IS NULL THEN line END, chr(10) ORDER BY l.k), '') AS kept FROM l LEFT JOIN b USING (doc_id, k) GROUP BY doc_id)
    SELECT d.doc_id, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_dropped, 0)::BIGINT AS n_dropped, CASE WHEN d.text IS NOT NULL THEN sha256(kept) END AS kept_sha256 FROM documents d LEFT JOIN o USING (doc_id)"""


def brute_force(rows: list[tuple[int | None, str | None]], min_docs: int = 10, lead: int = 1, halves_from: int = 12, alike: float = 0.7) -> list[str | None]:
    """The texts that are left, by an explicit tree of dictionaries, for tests."""
    import re
    from collections import Counter, defaultdict

    texts = [None if t is None else t.split("\n") for _, t in rows]
    mask = lambda line: tuple(STAR if re.search("[0-9]", w) else w for w in line.strip(" ").split(" ")) if line.strip(" ") else None
    tree: dict = defaultdict(lambda: defaultdict(Counter))  # count -> leading tokens -> leaf: masked line -> documents
    for lines_ in texts:
        for t in {mask(x) for x in lines_ or []} - {None}:
            tree[len(t)][t[:lead]][t] += 1
    wide = {}
    for n, heads in tree.items():
        for head, leaf in heads.items() if n < halves_from else ():
            constant = Counter()
            for t, docs in leaf.items():
                constant.update({(p, w): docs for p, w in enumerate(t) if w != STAR})
            for t in leaf:
                kept = tuple((p, w) for p, w in enumerate(t) if w != STAR and constant[p, w] >= min_docs)
                if alike * n <= len(kept) < n:
                    wide[t] = ("wide", n, head, kept)

    def names(t):
        h = len(t) // 2
        return [("all", t)] + ([("first", len(t), t[:h]), ("second", len(t), t[h:])] if len(t) >= halves_from else []) + ([wide[t]] if t in wide else [])

    holders = defaultdict(list)
    for i, lines_ in enumerate(texts):
        for name in {x for t in {mask(y) for y in lines_ or []} - {None} for x in names(t)}:
            holders[name].append(rows[i][0])
    keeper = {k: min((d for d in v if d is not None), default=None) for k, v in holders.items() if len(v) >= min_docs}
    gone = lambda d, t: t is not None and any(x in keeper and (d is None or keeper[x] is None or d != keeper[x]) for x in names(t))
    return [None if lines_ is None else "\n".join(x for x in lines_ if not gone(d, mask(x))) for (d, _), lines_ in zip(rows, texts, strict=True)]
