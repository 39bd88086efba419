"""Near-duplicate classes by ProbMinHash over weighted five-word shingles, banding and exact verification.

A shingle of weight w sends arrivals at the times of a Poisson process of rate w to random registers; a register keeps the
first. A document's arrivals stop once the next one is later than all its registers, so that most shingles are drawn once.
Two documents agree in a register with the probability that is their probability Jaccard similarity.

Equal word sequences are one text from the first step on. Bands of registers make buckets; two texts that share a bucket are
compared unless verified links join them already. Each text is compared with its bucket's most central text; texts that are then
in different classes are compared inside blocks of about ``split`` texts, and at last block against block, where the largest class
of a bucket meets the texts outside of it only. A pair is a link if its exact similarity (of the shingle sets, or of the weighted
shingles) is at least ``least``; classes are the connected components of the links. ``links`` counts the verified links that joined
a document to its class, not all that exist.

Defined cases: null, empty and wordless texts are alone in their class; a text of fewer words than a shingle is one shingle;
rows with the same doc_id are one document, and if their texts differ, the smallest non-null one speaks for it; rows without doc_id
are kept and have no class; a doc_id that is no whole number is an error; other columns pass through. The order of rows
changes nothing. A worker holds about 2 MiB of text, or one longer text, at a time.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, functions as F

from graftwork.llm.common import Roller, blocks, byte_codes, mix, powers, ragged, text_bytes, tidied, trim, word_hashes, word_spans, word_table
from graftwork.model import LoopPolicy, RunReport
from graftwork.operators.components import solve_relabeling
from graftwork.plans.primitives import canonical_edges, compose, relabel
from graftwork.session import cut_counted, discard, stash

BANDS, ROWS, SHINGLE, LEAST = 24, 5, 5, 0.8


def shingle_hashes(hashes: np.ndarray, at: np.ndarray, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(shingle hashes, offsets): every run of k words of a document; one run if it has fewer words."""
    n = np.diff(at)
    count = np.where(n >= k, n - k + 1, np.minimum(n, 1))
    starts = np.repeat(at[:-1], count) + (np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count))
    stop = np.repeat(at[1:], count)
    h, up = np.zeros(len(starts), np.uint64), powers(k, 0x8CB92BA72F3D8DD7)
    for j in range(k):
        inside = starts + j < stop
        h += np.where(inside, hashes[np.minimum(starts + j, len(hashes) - 1)], 0) * up[j] if len(hashes) else 0
    return mix(h), np.concatenate([[0], np.cumsum(count)])


def weighted(shingles: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, shingle, weight) of the distinct shingles of each document."""
    doc = np.repeat(np.arange(len(at) - 1), np.diff(at))
    order = np.lexsort((shingles, doc))
    d, s = doc[order], shingles[order]
    first = np.ones(len(s), bool)
    first[1:] = (d[1:] != d[:-1]) | (s[1:] != s[:-1])
    start = np.flatnonzero(first)
    return d[start], s[start], np.diff(np.append(start, len(s))).astype(np.float64)


def sketch(doc: np.ndarray, shingle: np.ndarray, weight: np.ndarray, n_docs: int, m: int = BANDS * ROWS) -> np.ndarray:
    """Registers of all documents at once: the shingle that arrives first in each (0 where there is none)."""
    times, held = np.full(n_docs * m, np.inf), np.zeros(n_docs * m, np.uint64)
    now, live, tick = np.zeros(len(doc)), np.arange(len(doc)), 0
    while len(live):
        tick += 1
        draw = mix(shingle[live] + np.uint64((tick * 0x9E3779B97F4A7C15) % (1 << 64)))
        u = ((draw >> np.uint64(12)).astype(np.float64) + 0.5) / float(1 << 52)
        now[live] += -np.log(u) / weight[live]
        cell = doc[live] * m + (mix(draw) % np.uint64(m)).astype(np.int64)
        early = now[live] < times[cell]
        e, c = live[early], cell[early]
        order = np.argsort(-now[e], kind="stable")
        times[c[order]], held[c[order]] = now[e[order]], shingle[e[order]]
        latest = times.reshape(n_docs, m).max(axis=1)
        live = live[now[live] < latest[doc[live]]]
    return held.reshape(n_docs, m)


def band_keys(registers: np.ndarray, bands: int = BANDS) -> np.ndarray:
    rows = registers.shape[1] // bands
    up = powers(rows, 0xA24BAED4963EE407)
    parts = registers.reshape(len(registers), bands, rows)
    h = (parts * up[:rows]).sum(axis=2, dtype=np.uint64)
    return mix(h + np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)).view(np.int64)


def sketches(docs: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, (k1, k2) of its word sequence and its band keys; documents without words have none of these."""

    def run(batches):
        roller, other = Roller(), powers(1 << 16, 0xC2B2AE3D27D4EB4F)
        inside, fold = word_table("plain")
        for b in blocks(batches, "text", 2 << 20):
            raw, offsets = text_bytes(b.column("text"))
            starts, ends, at = word_spans(raw, offsets, inside)
            words = word_hashes(roller, byte_codes(), raw, fold, starts, ends)
            n = np.diff(at)
            if n.max(initial=0) > len(other) - 1:
                other = powers(int(n.max() * 1.3), 0xC2B2AE3D27D4EB4F)
            place = np.arange(len(words)) - np.repeat(at[:-1], n)
            full = np.flatnonzero(n)
            keys = [np.zeros(len(n), np.uint64) for _ in range(2)]
            for key, w in zip(keys, (words, mix(words)), strict=True):
                if len(full):
                    key[full] = np.add.reduceat(w * other[place], at[full])
            shingles, s_at = shingle_hashes(words, at)
            reg = sketch(*weighted(shingles, s_at), len(n), bands * rows)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1, dtype=np.int32) * bands), pa.array(band_keys(reg, bands).ravel()))
            empty = pa.array(n == 0)
            cols = {"doc_id": b.column("doc_id").cast(pa.int64()), "k1": pa.array(mix(keys[0]).view(np.int64)), "k2": pa.array(mix(keys[1] + n.astype(np.uint64)).view(np.int64)), "bands": lists}
            for c in ("k1", "k2", "bands"):
                cols[c] = pa.compute.if_else(empty, pa.scalar(None, cols[c].type), cols[c])
            yield pa.RecordBatch.from_pydict(cols)

    return docs.select("doc_id", "text").mapInArrow(tidied(run), "doc_id long, k1 long, k2 long, bands array<long>")


def similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[float, float]:
    """(Jaccard of the sets, probability Jaccard of the weights) of two sorted weighted shingle lists."""
    keys = np.union1d(a[0], b[0])
    if not len(keys):
        return 0.0, 0.0
    p, q = np.zeros(len(keys)), np.zeros(len(keys))
    p[np.searchsorted(keys, a[0])] = a[1]
    q[np.searchsorted(keys, b[0])] = b[1]
    both = (p > 0) & (q > 0)
    plain = both.sum() / len(keys)
    if not both.any():
        return 0.0, 0.0
    ratio = np.where(p > 0, q / np.where(p > 0, p, 1), np.inf)
    order = np.argsort(ratio, kind="stable")
    r, p, q = ratio[order], p[order], q[order]
    up_to, beyond = np.cumsum(p), q.sum() - np.cumsum(q)
    last = np.searchsorted(r, r, side="right") - 1
    ok = (p > 0) & (q > 0)
    return float(plain), float((1 / (up_to[last[ok]] / p[ok] + beyond[last[ok]] / q[ok])).sum())


def shingle_lists(column: pa.Array, roller: Roller) -> list[tuple[np.ndarray, np.ndarray]]:
    """(sorted shingles, weights) of each text."""
    inside, fold = word_table("plain")
    raw, offsets = text_bytes(column)
    starts, ends, at = word_spans(raw, offsets, inside)
    d, s, w = weighted(*shingle_hashes(word_hashes(roller, byte_codes(), raw, fold, starts, ends), at))
    edge = np.searchsorted(d, np.arange(len(column) + 1))
    return [(s[x:y], w[x:y]) for x, y in zip(edge, edge[1:], strict=False)]


def verify(pairs: DataFrame, texts: DataFrame, least: float) -> DataFrame:
    """The pairs (u, v) whose texts are similar enough."""
    t = texts.select(F.col("id").alias("_i"), F.col("text").alias("_t"))
    t = t.hint("merge")
    left = pairs.join(t, F.col("u") == F.col("_i")).select("u", "v", F.col("_t").alias("a"))
    both = left.join(t, F.col("v") == F.col("_i")).select("u", "v", "a", F.col("_t").alias("b"))

    def run(batches):
        roller = Roller()
        for b in blocks(batches, "a", 2 << 20):
            ok = [max(similarity(x, y)) >= least for x, y in zip(shingle_lists(b.column("a"), roller), shingle_lists(b.column("b"), roller), strict=True)]
            yield b.select(["u", "v"]).filter(pa.array(ok, pa.bool_()))

    return both.mapInArrow(tidied(run), "u long, v long")


def joining_links(lists: list[tuple[np.ndarray, np.ndarray]], top: np.ndarray, side: np.ndarray | None, dealt: np.ndarray, least: float) -> list[tuple[int, int]]:
    """Links among texts that join all classes which the similar pairs join. Pairs of one ``side`` or of one ``dealt`` are left out.

    Probability Jaccard never exceeds the shared probability mass, so it is computed only where that mass reaches ``least``.
    """
    n, size = len(lists), np.array([len(s) for s, _ in lists])
    edge = np.concatenate([[0], np.cumsum(size)])
    doc = np.repeat(np.arange(n), size)
    share = np.concatenate([w / w.sum() for _, w in lists])
    _, code = np.unique(np.concatenate([s for s, _ in lists]), return_inverse=True)
    order = np.argsort(code, kind="stable")
    at = np.concatenate([[0], np.cumsum(np.bincount(code))])
    doc_at, share_at = doc[order], share[order]
    _, root = np.unique(top, return_inverse=True)
    later, out = np.arange(n), []
    for i in range(n):
        other = (later > i) & (root != root[i]) & (dealt != dealt[i])
        if side is not None:
            other &= side != side[i]
        if not other.any():
            continue
        mine = code[edge[i] : edge[i + 1]]
        count = at[mine + 1] - at[mine]
        place = ragged(at[mine], count)
        common = np.bincount(doc_at[place], minlength=n)
        mass = np.bincount(doc_at[place], weights=np.minimum(np.repeat(share[edge[i] : edge[i + 1]], count), share_at[place]), minlength=n)
        plain = common / (size + size[i] - common)
        for j in np.flatnonzero(other & (np.maximum(plain, mass) >= least - 1e-9)):
            if root[j] != root[i] and (plain[j] >= least or max(similarity(lists[i], lists[j])) >= least):
                root[root == root[j]] = root[i]
                out.append((i, int(j)))
    return out


def compare(members: DataFrame, bodies: DataFrame, least: float) -> DataFrame:
    """Links (u, v) inside the groups (bucket, x, y) of members (id, top, side, dealt); where x is not y, only across the sides."""

    def run(table: pa.Table) -> pa.Table:
        roller, lists = Roller(), []
        for b in blocks(table.combine_chunks().to_batches(), "text", 2 << 20):
            lists += shingle_lists(b.column("text"), roller)
        ids, top, side, dealt, x, y = (table.column(c).to_numpy() for c in ("id", "top", "side", "dealt", "x", "y"))
        found = joining_links(lists, top, side if x[0] != y[0] else None, dealt, least)
        if table.nbytes > 4 << 20:
            trim()
        u, v = (pa.array(ids[[p[k] for p in found]] if found else [], pa.int64()) for k in (0, 1))
        return pa.table({"u": u, "v": v})

    full = members.join(bodies.hint("merge"), "id").select("bucket", "x", "y", "id", "top", "side", "dealt", "text")
    return full.groupBy("bucket", "x", "y").applyInArrow(run, "u long, v long")


def once(members: DataFrame, by: list[str]) -> DataFrame:
    """The groups that hold several classes; of groups with the same members, one."""
    marks = [F.bit_xor(F.xxhash64("id", F.lit(k))).alias(f"m{k}") for k in (1, 2)]
    groups = members.groupBy(*by).agg(F.min("top").alias("low"), F.max("top").alias("high"), F.count(F.lit(1)).alias("size"), *marks)
    return groups.where("low <> high").groupBy("m1", "m2", "size").agg(F.min(F.struct(*by)).alias("g")).select(*[F.col(f"g.{c}").alias(c) for c in by])


def own_blocks(members: DataFrame) -> DataFrame:
    """Each member in the block of its part."""
    chosen = members.join(once(members, ["bucket", "part"]).hint("merge"), ["bucket", "part"])
    return chosen.select("bucket", F.col("part").alias("x"), F.col("part").alias("y"), "id", "top", F.lit(0).alias("side"), F.col("id").alias("dealt"))


def across_blocks(members: DataFrame, split: int) -> DataFrame:
    """Blocks of the members outside of their bucket's largest class, each with each and with all blocks of that class."""
    shares = members.groupBy("bucket", "top").agg(F.count(F.lit(1)).alias("k"))
    main = shares.groupBy("bucket").agg(F.max(F.struct("k", "top")).alias("main"), F.sum("k").alias("all"))
    main = main.select("bucket", F.col("main.top").alias("main"), F.ceil(F.col("main.k") / split).cast("int").alias("inner"), F.ceil((F.col("all") - F.col("main.k")) / split).cast("int").alias("outer"))
    chosen = members.join(once(members, ["bucket"]).hint("merge"), "bucket").join(main.hint("merge"), "bucket")
    draw, is_main = F.xxhash64("id", F.lit(3)), F.col("top") == F.col("main")
    block = F.when(is_main, F.col("outer") + F.pmod(draw, F.col("inner"))).otherwise(F.pmod(draw, F.col("outer"))).cast("int")
    meets = F.explode(F.sequence(F.lit(0), F.when(is_main, F.col("outer")).otherwise(F.col("outer") + F.col("inner")) - 1))
    met = chosen.withColumn("block", block).withColumn("other", meets)
    return met.select("bucket", F.least("block", "other").alias("x"), F.greatest("block", "other").alias("y"), "id", "top", (F.col("block") > F.col("other")).cast("int").alias("side"), F.col("part").cast("long").alias("dealt"))


def several_texts(drawn: DataFrame) -> DataFrame | None:
    """The doc_ids whose rows do not all have one word sequence, from the sketches' keys; None if there are none."""
    keys = F.struct(F.coalesce("k1", F.lit(0)).alias("k1"), F.coalesce("k2", F.lit(0)).alias("k2"))
    ends = drawn.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min(keys).alias("low"), F.max(keys).alias("high"))
    found, seen = cut_counted(ends.where("low <> high").select("doc_id"), n=F.count(F.lit(1)))
    return found if seen["n"] else None


def one_text(docs: DataFrame, several: DataFrame) -> DataFrame:
    """The documents with the smallest text for each of those doc_ids."""
    chosen = docs.join(several.hint("merge"), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    return stash(docs.join(several.hint("merge"), "doc_id", "left_anti").unionByName(chosen), "single-texts")


def classes(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, least: float = LEAST, split: int = 200, loop: LoopPolicy = LoopPolicy(tail_rows=200_000)) -> DataFrame:
    """(doc_id, class_id, links): a row per row of ``docs``; a class is named by its smallest doc_id."""
    kind = dict(docs.dtypes)["doc_id"]
    if kind not in ("bigint", "int", "smallint", "tinyint"):
        raise ValueError(f"doc_id must be an integer, not {kind}")
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    every = docs.select("doc_id")
    drawn = stash(sketches(docs, bands, rows), "sketches")
    if (several := several_texts(drawn)) is not None:
        docs = one_text(docs, several)
        discard(drawn)
        drawn = stash(sketches(docs, bands, rows), "sketches")
    known = drawn.where("k1 IS NOT NULL AND doc_id IS NOT NULL")
    texts = stash(known.groupBy("k1", "k2").agg(F.min("doc_id").alias("id"), F.first("bands").alias("bands")), "distinct-texts")

    spread = texts.select("id", F.explode("bands").alias("bucket"))
    sizes = stash(spread.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "bucket-sizes")
    placed = stash(spread.join(sizes.hint("merge"), "bucket"), "bucket-members")
    degree = placed.groupBy("id").agg(F.sum("n").alias("degree"))
    placed = stash(placed.join(degree.hint("merge"), "id"), "bucket-degrees")
    centres = stash(placed.groupBy("bucket").agg(F.max(F.struct(F.col("degree"), (-F.col("id")).alias("low"))).alias("c")).select("bucket", (-F.col("c.low")).alias("centre")), "bucket-centres")
    paired = placed.join(centres.hint("merge"), "bucket").where("id <> centre").select(F.least("id", "centre").alias("u"), F.greatest("id", "centre").alias("v")).distinct()
    part = F.pmod(F.xxhash64("id"), F.ceil(F.col("n") / split)).cast("int")
    others = stash(placed.where("n > 2").join(centres.hint("merge"), "bucket").where("id <> centre").select("bucket", "id", "n", part.alias("part")), "bucket-others")
    paired = stash(paired, "bucket-pairs")

    wanted = paired.select(F.explode(F.array("u", "v")).alias("id")).distinct()
    own = docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("id"), "text")
    bodies = stash(own.join(wanted.hint("merge"), "id", "left_semi").dropDuplicates(["id"]), "pair-texts")

    links = stash(verify(paired, bodies, least), "links")
    moves = solve_relabeling(canonical_edges(links), loop, RunReport("near_duplicates"))

    def joined(links: DataFrame, moves: DataFrame) -> DataFrame:
        return compose([moves, solve_relabeling(relabel(canonical_edges(links), moves, "distinct"), loop, RunReport("near_duplicates"))])

    def with_class(members: DataFrame, moves: DataFrame) -> DataFrame:
        m = moves.select(F.col("root").alias("_r"), F.col("parent").alias("_p"))
        return members.join(m, F.col("id") == F.col("_r"), "left").select(*members.columns, F.coalesce("_p", "id").alias("top"))

    more = stash(compare(stash(own_blocks(stash(with_class(others, moves), "open-members")), "own-blocks"), bodies, least), "more-links")
    moves = stash(joined(more, moves), "moves")
    large = stash(with_class(others.where(F.col("n") > split), moves), "large-buckets")
    rest = stash(compare(stash(across_blocks(large, split), "across-blocks"), bodies, least), "last-links")
    moved = joined(rest, moves)

    named = known.select("doc_id", "k1", "k2").join(texts.select("k1", "k2", "id").hint("merge"), ["k1", "k2"]).groupBy("doc_id").agg(F.min("id").alias("id"))
    named = named.join(moved.select(F.col("root").alias("id"), F.col("parent").alias("top")), "id", "left").select(F.col("doc_id").alias("_d"), F.coalesce("top", "id").alias("class_id"))
    degrees = links.unionByName(more).unionByName(rest).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct().select(F.explode(F.array("u", "v")).alias("_l")).groupBy("_l").agg(F.count(F.lit(1)).alias("links"))
    out = every.join(named.hint("merge"), F.col("doc_id") == F.col("_d"), "left").join(degrees, F.col("doc_id") == F.col("_l"), "left")
    return out.select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("links", F.lit(0)).cast("long").alias("links"))


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """The documents, all columns, that are the smallest of their class, or have no class."""
    gone = stash(classes(docs.select("doc_id", "text"), **options).where("class_id <> doc_id").select(F.col("doc_id").alias("gone")).distinct(), "copies")
    place = {c: f"_c{i}" for i, c in enumerate(docs.columns)}
    own = docs.select(*[F.col(f"`{c}`").alias(a) for c, a in place.items()])
    left = own.join(gone.hint("merge"), F.col(place["doc_id"]) == F.col("gone"), "left_anti")
    return left.select(*[F.col(a).alias(c) for c, a in place.items()])


def brute_force(rows: list[tuple[int, str | None]], least: float = LEAST) -> dict[int, int]:
    """Classes from all pairs, for tests."""
    import re
    from collections import Counter

    from graftwork.operators.union_find import components_local

    def shingles(text):
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
        return Counter(tuple(w[i : i + SHINGLE]) for i in range(max(1, len(w) - SHINGLE + 1))) if w else Counter()

    sets = [(i, shingles(t)) for i, t in rows]
    names = {s: k for k, s in enumerate({s for _, c in sets for s in c})}
    arrays = [(i, tuple(np.array(x) for x in zip(*sorted((names[s], float(n)) for s, n in c.items()), strict=True))) for i, c in sets if c]
    edges = [(a, b) for k, (a, x) in enumerate(arrays) for b, y in arrays[k + 1 :] if max(similarity(x, y)) >= least]
    return components_local(edges, [i for i, _ in rows])
