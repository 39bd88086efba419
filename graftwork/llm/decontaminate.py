"""Benchmark decontamination by suffix arrays over the training words.

Each task builds suffix arrays over shards of its documents and searches every suffix of the test items in them by bisection:
the places that share a suffix's first ``window`` words (all words of a shorter item) are an interval of the array. Each such
place is then followed word by word along the item to the end of the verbatim match. Only training suffixes whose leading
words start some test suffix enter an array, since no other can match one.

The test side goes to the executors in blocks of at most ``block_bytes`` or one longer item. One block is alive at a time: where
there are several, the documents carry what has been found to the next, through a written table.

Results: covered words and items by windows; ``matches``, each a longest verbatim match (item, the word where it starts in the
item and in the document, words) that cannot be longer at either end; and ``longest``, the words of the longest of them.

Defined cases: a null or empty text has no words and stays clean; an item without words is ignored; an item with fewer than
``window`` words is one window; an item without an id hits words like others, but is not listed among items; repeated rows are
judged one by one; kept columns may have any names; a worker holds about ``shard_bytes`` of text, or one longer text, at a time.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from graftwork.llm.common import Roller, blocks, byte_codes, covered, ragged, text_bytes, tidied, word_hashes, word_spans, word_table
from graftwork.session import discard, stash

FOUND = "n_words long, spans array<struct<start:long,stop:long>>, items array<string>, matches array<struct<item:string,at:long,start:long,length:long>>"
SPAN = pa.struct([("start", pa.int64()), ("stop", pa.int64())])
MATCH = pa.struct([("item", pa.string()), ("at", pa.int64()), ("start", pa.int64()), ("length", pa.int64())])
KINDS = {"n_words": pa.int64(), "spans": pa.list_(SPAN), "items": pa.list_(pa.string()), "matches": pa.list_(MATCH)}


def item_blocks(benchmark: DataFrame, block_bytes: int):
    """(items, is the last) in lists of bounded size, read row by row as they are used; the driver holds two at most."""
    now, size, ready = [], 0, None
    for r in benchmark.select(F.col("item_id").cast("string").alias("i"), "text").where("text IS NOT NULL").toLocalIterator():
        n = len(r["text"].encode())
        if now and size + n > block_bytes:
            if ready is not None:
                yield ready, False
            ready, now, size = now, [], 0
        now.append((r["i"], r["text"]))
        size += n
    if ready is not None:
        yield ready, not now
    if now:
        yield now, True


class TestSuffixes:
    """The suffixes of some items, sorted by their first words: a word is a rank in the items' vocabulary, 0 is any other word."""

    __test__ = False

    def __init__(self, items: list[tuple[str | None, str]], window: int):
        inside, fold = word_table("plain")
        raw, offsets = text_bytes(pa.array([t for _, t in items], pa.string()))
        starts, ends, self.at = word_spans(raw, offsets, inside)
        hashes = word_hashes(Roller(), byte_codes(), raw, fold, starts, ends)
        self.vocabulary, ranks = np.unique(hashes, return_inverse=True)
        self.names = [name for name, _ in items]
        self.ranks = ranks.astype(np.int64) + 1
        size = np.diff(self.at)
        item = np.repeat(np.arange(len(items)), size)
        room = np.repeat(self.at[1:], size) - np.arange(len(ranks))  # words from here to the item's end
        self.levels = []
        for depth in np.unique(np.minimum(size[size > 0], window)).tolist():
            places = np.flatnonzero((np.minimum(size[item], window) == depth) & (room >= depth))
            words = self.ranks[places[:, None] + np.arange(depth)]
            keys, slot = np.unique(words, axis=0, return_inverse=True)
            order = np.argsort(slot.ravel(), kind="stable")
            bounds = np.searchsorted(slot.ravel()[order], np.arange(len(keys) + 1))
            width = min(depth, 3)
            heads = np.unique(self.head(keys[:, :width]))
            self.levels.append((depth, width, keys, places[order], item[places[order]], bounds, heads))

    @staticmethod
    def head(words: np.ndarray) -> np.ndarray:
        h = np.zeros(len(words), dtype=np.uint64)
        for j in range(words.shape[1]):
            h = (h + words[:, j].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        return h


def suffix_array(ranks: np.ndarray, at: np.ndarray, stop: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The given suffixes sorted by their first ``depth`` words: (starts, keys as rows of ranks). Words past a document's end count as 0."""
    where = at[:, None] + np.arange(depth)
    words = np.where(where < stop[:, None], ranks[np.minimum(where, len(ranks) - 1)], 0)
    order = np.lexsort(words.T[::-1])
    return at[order], words[order]


def bisect_rows(rows: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each wanted row, the interval of equal rows among sorted rows, by one bisection of all wanted rows at once."""

    def side(right: bool) -> np.ndarray:
        lo, hi = np.zeros(len(wanted), np.int64), np.full(len(wanted), len(rows), np.int64)
        while (open_ := lo < hi).any():
            mid = (lo + hi) // 2
            a, b = rows[np.minimum(mid, len(rows) - 1)], wanted
            differ = a != b
            first = differ.argmax(axis=1)
            k = np.arange(len(wanted))
            less = np.where(differ.any(axis=1), a[k, first] < b[k, first], right)
            lo, hi = np.where(open_ & less, mid + 1, lo), np.where(open_ & ~less, mid, hi)
        return lo

    return side(False), side(True)


def common_words(a: np.ndarray, x: np.ndarray, x_stop: np.ndarray, b: np.ndarray, y: np.ndarray, y_stop: np.ndarray, known: int) -> np.ndarray:
    """How many words a[x:x_stop] and b[y:y_stop] share from their starts on, of which ``known`` are known to be shared.

    All pairs grow together, word by word; those that end drop out.
    """
    n = np.full(len(x), known, np.int64)
    live = np.arange(len(x))
    while len(live):
        more = (x[live] + n[live] < x_stop[live]) & (y[live] + n[live] < y_stop[live])
        live = live[more]
        live = live[a[x[live] + n[live]] == b[y[live] + n[live]]]
        n[live] += 1
    return n


def match_shard(raw: np.ndarray, offsets: np.ndarray, t: TestSuffixes, roller: Roller) -> tuple[np.ndarray, list[dict]]:
    """(words of each document, hits): a hit has a document, its window [start, stop), and its items' matches through there."""
    inside, fold = word_table("plain")
    starts, ends, at = word_spans(raw, offsets, inside)
    hashes = word_hashes(roller, byte_codes(), raw, fold, starts, ends)
    n_words = np.diff(at)
    stop = np.repeat(at[1:], n_words)
    empty = np.empty(0, np.int64)
    hits = [(empty, empty)]  # covered words
    found = [(empty, empty, empty, empty)]  # item, place in the items, place in the shard, words
    if len(hashes) and len(t.vocabulary):
        slot = np.minimum(np.searchsorted(t.vocabulary, hashes), len(t.vocabulary) - 1)
        ranks = np.where(t.vocabulary[slot] == hashes, slot + 1, 0).astype(np.int64)
        padded = np.append(ranks, np.zeros(3, np.int64))
        for depth, width, keys, places, item, bounds, heads in t.levels:
            live = padded[: len(ranks)] > 0
            for j in range(1, width):
                live &= padded[j : len(ranks) + j] > 0
            live = np.flatnonzero(live)
            live = live[live + depth <= stop[live]]
            if not len(live):
                continue
            head = t.head(padded[live[:, None] + np.arange(width)])
            k = np.minimum(np.searchsorted(heads, head), len(heads) - 1)
            live = live[heads[k] == head]
            if not len(live):
                continue
            order, rows = suffix_array(ranks, live, stop[live], depth)
            lo, hi = bisect_rows(rows, keys)
            hit = np.flatnonzero(hi > lo)
            if not len(hit):
                continue
            train = order[ragged(lo[hit], hi[hit] - lo[hit])]
            hits.append((train, train + depth))
            owners = np.repeat(bounds[hit + 1] - bounds[hit], hi[hit] - lo[hit])  # suffixes of items with that key
            x = np.repeat(train, owners)
            which = ragged(np.repeat(bounds[hit], hi[hit] - lo[hit]), owners)
            y, owner = places[which], item[which]
            inner = (x > at[np.searchsorted(at, x, side="right") - 1]) & (y > t.at[owner])
            inner[inner] = ranks[x[inner] - 1] == t.ranks[y[inner] - 1]  # the match begins before, at another suffix
            x, y, owner = x[~inner], y[~inner], owner[~inner]
            found.append((owner, y, x, common_words(ranks, x, stop[x], t.ranks, y, t.at[owner + 1], depth)))
    a, z = (np.concatenate(v) for v in zip(*hits, strict=True))
    owner, y, x, n = (np.concatenate(v) for v in zip(*found, strict=True))
    doc = np.searchsorted(at, x, side="right") - 1
    matches: list[list[dict]] = [[] for _ in n_words]
    for d, i, p, q, k in zip(doc.tolist(), owner.tolist(), (y - t.at[owner]).tolist(), (x - at[doc]).tolist(), n.tolist(), strict=True):
        matches[d].append({"item": t.names[i], "at": p, "start": q, "length": k})
    return n_words, [{"spans": s, "matches": m} for s, m in zip(_runs(a, z, at, len(hashes)), matches, strict=True)]


def _runs(a: np.ndarray, z: np.ndarray, at: np.ndarray, n: int) -> list[list[tuple[int, int]]]:
    """Each document's covered words as runs, counted from its start."""
    hit = covered(a, z, n)
    edge = np.diff(np.concatenate([[0], hit.astype(np.int8), [0]]))
    a, z = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    cut = np.unique(at[1:-1][(at[1:-1] > 0) & (at[1:-1] < n)])
    cut = cut[hit[cut] & hit[cut - 1]] if len(cut) else cut
    a, z = np.sort(np.concatenate([a, cut])), np.sort(np.concatenate([z, cut]))
    doc = np.searchsorted(at, a, side="right") - 1
    out: list[list[tuple[int, int]]] = [[] for _ in range(len(at) - 1)]
    for d, x, y in zip(doc.tolist(), a.tolist(), z.tolist(), strict=True):
        out[d].append((x - int(at[d]), y - int(at[d])))
    return out


def joined_spans(spans: list[tuple[int, int]]) -> list[dict]:
    """Runs that overlap or touch become one."""
    out: list[list[int]] = []
    for a, z in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], z)
        else:
            out.append([a, z])
    return [{"start": a, "stop": z} for a, z in out]


def find_matches(docs: DataFrame, benchmark: DataFrame, window: int = 10, keep: list[str] | None = None, shard_bytes: int = 2 << 20, block_bytes: int = 16 << 20) -> DataFrame:
    """The kept columns of every document and its verbatim matches: n_words, n_hit, items, longest, spans and matches."""
    keep = ["doc_id"] if keep is None else keep
    spark = docs.sparkSession
    own = [f"_c{i}" for i in range(len(keep))]
    source = docs.select(*[F.col(f"`{c}`").alias(a) for c, a in zip(keep, own, strict=True)], F.col("text").alias("_text"))
    kept = source.schema.fields[:-1]
    seen = False
    blocks_ = item_blocks(benchmark, block_bytes)
    for items, last in blocks_:
        sent = spark.sparkContext.broadcast(items)
        out = source.mapInArrow(tidied(_searcher(sent, window, shard_bytes, own, seen, last)), ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in kept), FOUND, *([] if last else ["_text string"])]))
        if not last:
            old, out = source, stash(out, "test-block")
            sent.destroy()
            discard(old)
        source, seen = out, True
    if not seen:
        out = source.mapInArrow(tidied(_searcher(None, window, shard_bytes, own, False, True)), ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in kept), FOUND]))
    hit = F.aggregate("spans", F.lit(0).cast("long"), lambda s, x: s + x["stop"] - x["start"])
    longest = F.coalesce(F.array_max(F.transform("matches", lambda m: m["length"])), F.lit(0).cast("long"))
    return out.select(*[F.col(a).alias(c) for c, a in zip(keep, own, strict=True)], "n_words", hit.alias("n_hit"), "items", longest.alias("longest"), "spans", "matches")


def _searcher(sent, window: int, shard_bytes: int, own: list[str], seen: bool, last: bool):
    """A pass over documents with one block of items; ``seen``: the documents carry what was found before."""

    def run(batches):
        tests, roller = TestSuffixes(sent.value if sent is not None else [], window), Roller()
        for b in blocks(batches, "_text", shard_bytes):
            n_words, docs = match_shard(*text_bytes(b.column("_text")), tests, roller)
            if seen:
                before = {c: b.column(c).to_pylist() for c in ("spans", "items", "matches")}
                for i, d in enumerate(docs):
                    d["spans"] += [(x["start"], x["stop"]) for x in before["spans"][i]]
                    d["matches"] = before["matches"][i] + d["matches"]
            cols = {
                "n_words": n_words.tolist(),
                "spans": [joined_spans(d["spans"]) for d in docs],
                "items": [sorted({m["item"] for m in d["matches"]} - {None}) for d in docs],
                "matches": [sorted(d["matches"], key=lambda m: (m["start"], -m["length"], m["item"] or "", m["at"])) for d in docs],
            }
            arrays = [*(b.column(c) for c in own), *(pa.array(cols[k], kind) for k, kind in KINDS.items()), *([] if last else [b.column("_text")])]
            yield pa.RecordBatch.from_arrays(arrays, names=[*own, *KINDS, *([] if last else ["_text"])])

    return run


def digest(matches: DataFrame) -> DataFrame:
    items = F.array_sort("items")
    return matches.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(items, ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")
    )


def remove_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = 10) -> DataFrame:
    """The documents, all columns, that hold no window of any item."""
    names = docs.columns
    place = {c: f"_k{i}" for i, c in enumerate(names)}
    m = find_matches(docs.select(*[F.col(f"`{c}`").alias(a) for c, a in place.items()], F.col("text").alias("text")), benchmark, window, keep=list(place.values()))
    return m.where("n_hit = 0").select(*[F.col(a).alias(c) for c, a in place.items()])


def brute_force(docs: list[tuple[int, str | None]], items: list[tuple[str, str | None]], window: int = 10) -> list[tuple]:
    """The digest by plain search, for tests."""
    import re

    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    out = []
    for doc_id, text in docs:
        w, hit, found = split(text), set(), set()
        for name, item in items:
            v = split(item)
            d = min(window, len(v))
            for j in range(len(v) - d + 1) if d else ():
                for i in range(len(w) - d + 1):
                    if w[i : i + d] == v[j : j + d]:
                        hit.update(range(i, i + d))
                        found |= {str(name)} if name is not None else set()
        out.append((doc_id, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)))
    return out
