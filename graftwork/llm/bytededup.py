"""Substring dedup over bytes with suffix arrays.

A 200-byte window's anchor is the smallest hash among the 40-byte grams in it. Windows whose anchor stands at two places or more of
the corpus are cut out as fragments: runs of neighbouring windows with one anchor. Equal windows have equal anchors, so the
fragments of one anchor hold all places of their windows; each anchor's distinct fragments, with their numbers, form one text,
whose suffix array brings equal windows together. An anchor with very many distinct fragments is dealt over several texts;
each gives one row per window that it holds, and equal rows of all its texts meet in a sum that is combined before the shuffle.
Bytes under any window that starts at two places or more are removed; windows are judged on the input.

Defined cases: a null text is empty; windows never cross texts; repeated rows are copies of each other; a window may overlap its
own other place; the kept bytes may end inside a character, so the text form replaces broken characters; kept columns may have any
names. Windows of one text are equal where 64 bits of hash beside their suffix order agree, fragments where 128 bits do.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from graftwork.llm.common import Roller, blocks, byte_codes, covered, mix, ragged, text_bytes, tidied
from graftwork.llm.repeats import KEYS, anchor_lists, beside_lists, copies, flat_lists, keyed, member_runs, sliding, window_anchors, with_lists
from graftwork.llm.suffixarrays import suffix_arrays
from graftwork.plans.primitives import HOT, join_map
from graftwork.session import cut_counted, discard, stash

WINDOW = 200
RUN = 1024  # windows in one fragment at most, so that no fragment is long
ALIKE = (420, 1400)  # bytes at which a text counts as longer
DEALT = 64  # distinct fragments of an anchor in one text


class ByteWindows:
    """Byte windows of a block of texts: gram hashes, valid windows and their anchors."""

    def __init__(self, window: int):
        self.window, self.gram, self.roller = window, max(1, window // 5), Roller()

    def load(self, column: pa.Array, places: bool = True) -> None:
        """Hashes and smallest grams of the texts' windows and, if asked for, the places of their anchors."""
        self.raw, self.offsets = text_bytes(column)
        self.codes = byte_codes()[self.raw]
        n = len(self.raw)
        sums = self.roller.sums(self.codes)
        k = max(0, n - self.gram + 1)
        self.grams = sums[self.gram : self.gram + k] - sums[:k]
        self.grams *= self.roller.down[:k]
        self.grams ^= self.grams >> np.uint64(32)
        self.grams *= np.uint64(0xD6E8FEB86659FD93)
        self.grams ^= self.grams >> np.uint64(29)
        i = max(0, n - self.window + 1)
        room = np.zeros(n + 1, np.int8)
        size = np.diff(self.offsets)
        ok = np.flatnonzero(size >= self.window)
        room[self.offsets[:-1][ok]] += 1
        np.add.at(room, self.offsets[:-1][ok] + size[ok] - self.window + 1, -1)
        self.valid = np.cumsum(room, dtype=np.int8)[:i] > 0
        width = self.window - self.gram + 1
        if places:
            self.least, self.anchors = window_anchors(self.grams, self.valid, width)
        else:
            self.least = sliding(self.grams, width, np.minimum)[: len(self.valid)]

    def doc_of(self, places: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.offsets, places, side="right") - 1


def runs(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(starts, ends) of the runs of true values."""
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def fragment_rows(w: ByteWindows, known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first window, windows) of every fragment of a block."""
    live = w.valid & member_runs(w.least, known)
    i = np.flatnonzero(live)
    if not len(i):
        return i, i
    doc = w.doc_of(i)
    new = np.ones(len(i), bool)
    new[1:] = (i[1:] != i[:-1] + 1) | (w.least[i[1:]] != w.least[i[:-1]]) | (doc[1:] != doc[:-1])
    start = np.flatnonzero(new)
    count = np.diff(np.append(start, len(i)))
    pieces = -(-count // RUN)
    part = ragged(np.zeros(len(count), np.int64), pieces)
    begin = np.repeat(i[start], pieces) + part * RUN
    return begin, np.minimum(RUN, np.repeat(count, pieces) - part * RUN)


def fragments(docs: DataFrame, window: int) -> DataFrame | None:
    """(h, f1, f2, body, k1, k2, place, n): every fragment of every distinct text; n copies of the text stood together."""

    def emit(column, known):
        w = ByteWindows(window)
        w.load(column)
        return w.doc_of(w.anchors), w.grams[w.anchors]

    texts = keyed(docs, window)
    lists = anchor_lists(texts, emit, "bytes")
    if lists is None:
        return None

    def cut(batches):
        w, second = ByteWindows(window), Roller(0xE7037ED1A0B428DB)
        for b in blocks(batches, "text", 1 << 17):
            k1, k2 = (b.column(c).to_numpy() for c in KEYS)
            start, number = copies(k1, k2)
            b = b.take(pa.array(start))
            w.load(b.column("text"), places=False)
            begin, count = fragment_rows(w, flat_lists(b.column("hashes"))[0].view(np.uint64))
            doc, length = w.doc_of(begin), count + window - 1
            f1 = w.roller.spans(w.roller.sums(w.codes), begin, begin + length)
            f2 = mix(second.spans(second.sums(w.codes), begin, begin + length) + length.astype(np.uint64))
            body = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(begin), [None, pa.py_buffer(np.concatenate([[0], np.cumsum(length)]).astype(np.int64)), pa.py_buffer(w.raw[ragged(begin, length)])])
            cols = {"h": w.least[begin].view(np.int64), "f1": f1.view(np.int64), "f2": f2.view(np.int64), "body": body.cast(pa.binary()), "k1": k1[start][doc], "k2": k2[start][doc], "place": (begin - w.offsets[doc]).astype(np.int32), "n": number[doc].astype(np.int32)}
            yield pa.RecordBatch.from_pydict({c: v if isinstance(v, pa.Array) else pa.array(v) for c, v in cols.items()})

    out = stash(with_lists(texts, lists).mapInArrow(tidied(cut), "h long, f1 long, f2 long, body binary, k1 long, k2 long, place int, n int"), "byte-fragments")
    discard(lists)
    return out


def equal_windows(bodies: np.ndarray, at: np.ndarray, number: np.ndarray, segment: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(fragment, window in it, class, class weight) of all windows of some fragments, through the suffix arrays of their texts.

    ``segment`` numbers each fragment's text, ascending. A text is its fragments, each behind a mark below all bytes.
    """
    size = np.diff(at)
    symbols = np.zeros(len(bodies) + len(size), np.int64)
    shift = ragged(at[:-1] + np.arange(len(size)), size)
    symbols[shift] = bodies.astype(np.int64) + 1
    begin = at[:-1] + np.arange(len(size))
    bounds = np.append(begin[np.flatnonzero(np.diff(segment, prepend=-1))], len(symbols))
    order = suffix_arrays(symbols, bounds)
    frag = np.repeat(np.arange(len(size)), size + 1)[order]
    inside = order - begin[frag]
    whole = inside + window <= size[frag]
    order, frag, inside = order[whole], frag[whole], inside[whole]
    if not len(order):
        return frag, inside, frag, frag
    roller = Roller()
    h = roller.spans(roller.sums(mix(symbols.astype(np.uint64) + np.uint64(99))), order, order + window)
    new = np.ones(len(order), bool)
    new[1:] = (h[1:] != h[:-1]) | (segment[frag[1:]] != segment[frag[:-1]])
    cls = np.cumsum(new) - 1
    return frag, inside, cls, np.bincount(cls, weights=number[frag]).astype(np.int64)


def judged_fragments(distinct: DataFrame, window: int, batch_bytes: int = 1 << 20) -> DataFrame:
    """(h, f1, f2, a, z, w, weight): runs [a, z) of repeated windows of a fragment; dealt anchors give w, a window's hash, as well.

    Rows with w hold the weight of one window class in one text, at one window [a, a + 1) of one of its fragments.
    """

    def run(batches):
        def judge(t: pa.Table) -> pa.RecordBatch:
            h, block, f1, f2, n, texts = (t.column(c).to_numpy() for c in ("h", "block", "f1", "f2", "n", "texts"))
            body = t.column("body").cast(pa.large_binary()).combine_chunks()
            body = body if isinstance(body, pa.Array) else body.chunk(0)
            at = np.frombuffer(body.buffers()[1], np.int64)[body.offset : body.offset + len(body) + 1]
            raw = np.frombuffer(body.buffers()[2], np.uint8)[at[0] : at[-1]]
            at = at - at[0]
            step = np.ones(len(h), bool)
            step[1:] = (h[1:] != h[:-1]) | (block[1:] != block[:-1])
            frag, inside, cls, weight = equal_windows(raw, at, n, np.cumsum(step) - 1, window)
            hot = texts[frag] > 1
            again = weight[cls] > 1 if len(cls) else np.zeros(0, bool)
            place = np.zeros(len(raw) + len(h) + 1, bool)
            base = at[:-1] + np.arange(len(h))
            place[base[frag[again]] + inside[again]] = True
            a, z = runs(place)
            f = np.searchsorted(base, a, side="right") - 1
            rows = [(f, a - base[f], z - base[f], np.zeros(len(f), np.uint64), np.zeros(len(f), np.int64), np.zeros(len(f), bool))]
            if hot.any():
                roller = Roller()
                sums = roller.sums(byte_codes()[raw])
                lead = np.flatnonzero(hot & np.concatenate([[True], cls[1:] != cls[:-1]]))
                s = at[frag[lead]] + inside[lead]
                rows.append((frag[lead], inside[lead], inside[lead] + 1, roller.spans(sums, s, s + window), weight[cls[lead]], np.ones(len(lead), bool)))
            f, a, z, w, weight, is_w = (np.concatenate(x) for x in zip(*rows, strict=True))
            return pa.RecordBatch.from_pydict({"h": pa.array(h[f]), "f1": pa.array(f1[f]), "f2": pa.array(f2[f]), "a": pa.array(a.astype(np.int32)), "z": pa.array(z.astype(np.int32)), "w": pa.array(w.view(np.int64), mask=~is_w), "weight": pa.array(weight.astype(np.int64))})

        pools: list[pa.Table | None] = [None] * (len(ALIKE) + 1)  # texts of like length take steps together
        carry: pa.Table | None = None
        for b in batches:
            if b.num_rows:
                t = pa.Table.from_batches([b])
                t = t if carry is None else pa.concat_tables([carry, t])
                new, _ = texts_of(t)
                last = int(np.flatnonzero(new)[-1])
                carry, t = t.slice(last), t.slice(0, last)
                if not last:
                    continue
                new, length = texts_of(t)
                text = np.cumsum(new) - 1
                kind = np.digitize(np.bincount(text, weights=length), ALIKE)[text]
                for k in range(len(pools)):
                    part = t.filter(pa.array(kind == k))
                    pools[k] = part if pools[k] is None else pa.concat_tables([pools[k], part])
                    yield from map(judge, full_parts(pools, k))
        for t in (*pools, carry):
            if t is not None and t.num_rows:
                yield judge(t)

    def texts_of(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        h, block = t.column("h").to_numpy(), t.column("block").to_numpy()
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (block[1:] != block[:-1])
        return new, pc.binary_length(t.column("body")).to_numpy().astype(np.int64)

    def full_parts(pools: list, k: int):
        """Whole texts of about ``batch_bytes`` from a pool; what is left stays in it."""
        limit = batch_bytes * (2 if k == len(ALIKE) else 1)
        if pools[k].num_rows and (total := pc.sum(pc.binary_length(pools[k].column("body"))).as_py()) >= limit:
            new, length = texts_of(pools[k])
            heads = np.append(np.flatnonzero(new), len(new))
            before = np.append(0, np.cumsum(length))[heads]
            cuts = np.unique(heads[np.searchsorted(before, np.arange(0, total, limit))])
            whole, pools[k] = pools[k], pools[k].slice(int(cuts[-1]))
            yield from (whole.slice(int(x), int(z - x)) for x, z in zip(cuts, cuts[1:], strict=False))

    return distinct.mapInArrow(tidied(run), "h long, f1 long, f2 long, a int, z int, w long, weight long")


def repeated_spans(docs: DataFrame, window: int = WINDOW, dealt: int = DEALT) -> DataFrame:
    """(k1, k2, spans): for each text, the byte intervals under its repeated windows (they may overlap)."""
    spark = docs.sparkSession
    rows = fragments(docs, window)
    if rows is None:
        return spark.createDataFrame([], "k1 long, k2 long, spans array<struct<a:int,z:int>>")
    names = ["h", "f1", "f2"]
    distinct, seen = cut_counted(rows.groupBy(*names).agg(F.sum("n").alias("n"), F.first("body").alias("body")), total=F.count(F.lit(1)))
    many = stash(distinct.groupBy("h").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") > dealt), "byte-dealt")
    hot = [r["h"] for r in many.where(F.col("c") * (2 * HOT) > seen["total"]).orderBy(F.desc("c"), "h").limit(HOT).collect()]
    spread = join_map(distinct, "h", many.withColumnRenamed("h", "_h"), "_h", hot).withColumn("texts", F.coalesce(F.ceil(F.col("c") / dealt), F.lit(1)).cast("int"))
    spread = spread.withColumn("block", F.pmod(F.col("f1"), F.col("texts").cast("long")).cast("int")).select(*names, "n", "body", "texts", "block")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    laid = spread.repartition(parts, "h", "block").sortWithinPartitions("h", "block")
    judged = stash(judged_fragments(laid, window), "byte-judged")
    discard(distinct, many)
    own = judged.where("w IS NULL").select(*names, "a", "z")
    across = judged.where("w IS NOT NULL")
    twice = stash(across.groupBy("h", "w").agg(F.sum("weight").alias("t"), F.count(F.lit(1)).alias("c")).where("t > 1 AND c > 1").select("h", "w"), "byte-across")
    alone = across.where("weight = 1").join(twice.hint("merge"), ["h", "w"]).select(*names, "a", "z")
    found = stash(own.unionByName(alone).groupBy(*names).agg(F.collect_list(F.struct("a", "z")).alias("runs")), "byte-runs")
    placed = rows.select(*names, *KEYS, "place").join(found.hint("merge"), names)
    span = F.explode(F.transform("runs", lambda r: F.struct((F.col("place") + r["a"]).alias("a"), (F.col("place") + r["z"] + window - 1).alias("z"))))
    out = stash(placed.select(*KEYS, span.alias("s")).groupBy(*KEYS).agg(F.collect_set("s").alias("spans")), "byte-spans")
    discard(rows, judged, twice, found)
    return out


DIGEST = "n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def remove_repeats(docs: DataFrame, window: int = WINDOW, keep: list[str] | None = None, with_text: bool = False, dealt: int = DEALT) -> DataFrame:
    """The kept columns of every document, its bytes, removed bytes and runs, and the hash (and, if asked for, the text) of what is left."""
    keep = ["doc_id"] if keep is None else keep
    found = repeated_spans(docs.select("text"), window, dealt)
    flat = found.select(*KEYS, F.transform("spans", lambda s: s["a"]).alias("_a"), F.transform("spans", lambda s: s["z"]).alias("_z"))
    own = [f"_c{i}" for i in range(len(keep))]
    source = beside_lists(docs.select(*[F.col(f"`{c}`").alias(a) for c, a in zip(keep, own, strict=True)], F.col("text").alias("_text")), "_text", flat, window)
    results = ["n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if with_text else [])]
    names = [*own, *results]
    schema = ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in source.schema.fields[: len(keep)]), DIGEST, *(["kept string"] if with_text else [])])

    def run(batches):
        for b in blocks(batches, "_text", 2 << 20):
            raw, offsets = text_bytes(b.column("_text"))
            a, n = flat_lists(b.column("_a"))
            z, _ = flat_lists(b.column("_z"))
            base = np.repeat(offsets[:-1], n)
            gone = covered(a + base, z + base, len(raw))
            edge = gone.copy()
            edge[1:] &= ~gone[:-1]
            head = offsets[:-1][offsets[:-1] < len(raw)]
            edge[head] = gone[head]
            total, spans = (np.concatenate([[0], np.cumsum(x)])[offsets] for x in (gone, edge))
            kept = raw[~gone].tobytes()
            left = (offsets - total).tolist()
            texts = [kept[x:y] for x, y in zip(left, left[1:], strict=False)]
            cols = [b.column(i) for i in range(len(keep))]
            cols += [pa.array(np.diff(offsets)), pa.array(np.diff(total)), pa.array(np.diff(spans)), pa.array([hashlib.sha256(t).hexdigest() for t in texts], pa.string())]
            if with_text:
                cols.append(pa.array([t.decode("utf-8", "replace") for t in texts], pa.string()))
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return source.mapInArrow(tidied(run), schema).toDF(*keep, *results)


def brute_force(rows: list[tuple[int, str | None]], window: int = WINDOW) -> list[tuple]:
    from collections import Counter

    texts = [(i, (t or "").encode()) for i, t in rows]
    seen = Counter(t[k : k + window] for _, t in texts for k in range(len(t) - window + 1))
    out = []
    for i, t in texts:
        hit = np.zeros(len(t), bool)
        for k in range(len(t) - window + 1):
            if seen[t[k : k + window]] > 1:
                hit[k : k + window] = True
        starts, _ = runs(hit)
        out.append((i, len(t), int(hit.sum()), len(starts), hashlib.sha256(bytes(x for x, g in zip(t, hit, strict=True) if not g)).hexdigest()))
    return out


#: The digest over hexadecimal texts, where byte k is the two characters from 2k - 1 on.
ORACLE_SQL = f"""WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
w AS (SELECT doc_id, x, unnest(range(1, len(x) // 2 - {WINDOW - 2})) AS k FROM d WHERE len(x) > {2 * WINDOW - 1}),
h AS (SELECT doc_id, k, md5(substr(x, 2 * k - 1, {2 * WINDOW})) AS h FROM w),
s AS (SELECT doc_id, k FROM h SEMI JOIN (SELECT h FROM h GROUP BY h HAVING count(*) > 1) r USING (h)),
i AS (SELECT doc_id, k, CASE WHEN k > lag(k) OVER (PARTITION BY doc_id ORDER BY k) + {WINDOW} THEN 1 ELSE 0 END AS fresh FROM s),
g AS (SELECT doc_id, g, min(k) AS a, max(k) + {WINDOW} AS z FROM (SELECT *, sum(fresh) OVER (PARTITION BY doc_id ORDER BY k ROWS UNBOUNDED PRECEDING) AS g FROM i) GROUP BY doc_id, g),
p AS (SELECT g.*, x, coalesce(lag(z) OVER (PARTITION BY doc_id ORDER BY a), 1) AS lo FROM g JOIN d USING (doc_id)),
k AS (SELECT doc_id, sum(z - a) AS n_removed, count(*) AS n_spans, string_agg(substr(x, 2 * lo - 1, 2 * (a - lo)), '' ORDER BY a) || substr(any_value(x), 2 * max(z) - 1) AS kept FROM p GROUP BY doc_id)
SELECT d.doc_id, (len(x) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kept, x))) AS kept_sha256 FROM d LEFT JOIN k USING (doc_id)"""
