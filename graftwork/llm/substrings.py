"""Substring dedup over words by level-wise doubling.

Lengths double from short grams up to the window: 9, 18 and 35 words. A level counts, over the corpus, the grams of its length at
the anchors of windows that have survived so far (a window's anchor is its gram with the smallest hash, so that equal
windows have equal anchors and a fixed small share of all places is counted). Windows whose anchor stands at two places or
more go on to twice that length; a level without survivors ends the search. At the last length the windows themselves are
counted, whole. Words of any window that stands at two places or more are removed; all windows are judged on the input.

Windows are told apart by 64 bits of hash and 32 more of their anchor, texts by 128 bits. Two different ones among N pass for
equal with a chance of about N * N / 2 ** 97 for windows: below one in a million up to some 4e11 candidates.

Defined cases: a null or empty text has no words; words are split at blanks, tabs and line ends (bytes 9-13 and 32) and
compared byte for byte; windows never cross texts; repeated rows are copies of each other; a window may overlap its own other
place; kept columns may have any names; a worker holds about 2 MiB of text, or one longer text, at a time.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from graftwork.llm.common import Roller, blocks, byte_codes, covered, ragged, text_bytes, tidied, word_hashes, word_spans, word_table
from graftwork.llm.repeats import KEYS, anchor_lists, beside_lists, copies, flat_lists, keyed, meet, member_runs, sliding, window_anchors, with_lists
from graftwork.session import discard, stash

WINDOW = 35


def lengths(window: int, shortest: int = 8) -> list[int]:
    """The levels' lengths: each half of the next, rounded up, down to ``shortest`` or just above."""
    out = [window]
    while (out[0] + 1) // 2 >= shortest or len(out) == 1:
        out.insert(0, (out[0] + 1) // 2)
    return out


class WordWindows:
    """Word windows of a block of texts, with the anchors that they have at each length."""

    def __init__(self, window: int):
        self.window = window
        self.bytes, self.words = Roller(), Roller(0xA0761D6478BD642F)

    def load(self, column: pa.Array) -> None:
        inside, fold = word_table("space")
        self.raw, self.offsets = text_bytes(column)
        self.starts, self.ends, self.at = word_spans(self.raw, self.offsets, inside)
        hashes = word_hashes(self.bytes, byte_codes(), self.raw, fold, self.starts, self.ends)
        self.sums = self.words.sums(hashes)
        self.doc = np.repeat(np.arange(len(self.at) - 1), np.diff(self.at))
        i = np.arange(max(0, len(hashes) - self.window + 1))
        self.alive = i + self.window <= self.at[1:][self.doc[: len(i)]] if len(i) else np.zeros(0, bool)

    def grams(self, length: int) -> np.ndarray:
        i = np.arange(max(0, len(self.sums) - length))
        return self.words.spans(self.sums, i, i + length)

    def least(self, length: int) -> np.ndarray:
        """Each window's anchor hash at a length."""
        return sliding(self.grams(length), self.window - length + 1, np.minimum)[: len(self.alive)]

    def survive(self, length: int, known: np.ndarray) -> None:
        """Only windows whose anchor at this length is among the known ones go on."""
        self.alive &= member_runs(self.least(length), known)

    def anchors(self, length: int) -> tuple[np.ndarray, np.ndarray]:
        """(text, hash) of the anchors at a length of the windows that are alive."""
        g = self.grams(length)
        _, places = window_anchors(g, self.alive, self.window - length + 1)
        return self.doc[places], g[places]


def survivors(docs: DataFrame, window: int) -> tuple[DataFrame, DataFrame] | None:
    """(texts, lists of repeated anchors of the last length below the window), level by level; None once nothing survives."""
    texts, lists, below = keyed(docs, 2 * window - 1), None, None
    for length in lengths(window)[:-1]:
        source = texts if lists is None else with_lists(texts, lists)

        def emit(column, known, length=length, below=below):
            w = WordWindows(window)
            w.load(column)
            if below is not None:
                w.survive(below, known)
            return w.anchors(length)

        old, lists = lists, anchor_lists(source, emit, f"words-{length}")
        discard(old)
        if lists is None:
            return None
        below = length
    return texts, lists


def repeated_windows(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(k1, k2, places): for each text, the word numbers where a repeated window starts."""
    spark = docs.sparkSession
    last = survivors(docs, window)
    if last is None:
        return spark.createDataFrame([], "k1 long, k2 long, places array<int>")
    texts, lists = last
    below = lengths(window)[-2]

    def extend(batches):
        w = WordWindows(window)
        for b in blocks(batches, "text", 2 << 20):
            k1, k2 = (b.column(c).to_numpy() for c in KEYS)
            start, number = copies(k1, k2)
            b = b.take(pa.array(start))
            w.load(b.column("text"))
            least = w.least(below)
            i = np.flatnonzero(w.alive & member_runs(least, flat_lists(b.column("hashes"))[0].view(np.uint64)))
            doc = w.doc[i]
            whole = w.words.spans(w.sums, i, i + window)
            cols = {"k1": k1[start][doc], "k2": k2[start][doc], "place": (i - w.at[doc]).astype(np.int32), "h": whole.view(np.int64), "g": (least[i] >> np.uint64(32)).astype(np.uint32).view(np.int32), "c": number[doc].astype(np.int32)}
            yield pa.RecordBatch.from_pydict({c: pa.array(v) for c, v in cols.items()})

    rows = with_lists(texts, lists).mapInArrow(tidied(extend), "k1 long, k2 long, place int, h long, g int, c int")
    rows = stash(rows, "word-windows", compression="zstd")
    discard(lists)
    total = rows.count()
    twice = stash(rows.groupBy("h", "g").agg(F.sum("c").alias("times"), F.count(F.lit(1)).alias("n")).where("times > 1").select("h", "g", "n"), "word-repeats")
    met = meet(rows.select("k1", "k2", "place", "h", "g"), twice, ["h", "g"], total)
    found = stash(met.groupBy(*KEYS).agg(F.collect_set("place").alias("places")), "word-places")
    discard(rows, twice)
    return found


DIGEST = "n_words long, n_removed long, kept_sha256 string"


def kept_texts(raw: np.ndarray, offsets: np.ndarray, starts: np.ndarray, ends: np.ndarray, at: np.ndarray, keep: np.ndarray) -> list[bytes]:
    """Each text's kept words joined by one blank."""
    out = np.append(raw, np.uint8(32))
    lengths = (ends - starts + 1)[keep]
    taken = out[ragged(starts[keep], lengths)]
    taken[np.cumsum(lengths) - 1] = 32
    taken = taken.tobytes()
    total = np.concatenate([[0], np.cumsum(np.where(keep, ends - starts + 1, 0))])[at].tolist()
    return [taken[a : max(a, z - 1)] for a, z in zip(total, total[1:], strict=False)]


def remove_repeats(docs: DataFrame, window: int = WINDOW, keep: list[str] | None = None, with_text: bool = False) -> DataFrame:
    """The kept columns of every document, its words, removed words and the hash (and, if asked for, the text) of what is left."""
    keep = ["doc_id"] if keep is None else keep
    found = repeated_windows(docs.select("text"), window).withColumnRenamed("places", "_places")
    own = [f"_c{i}" for i in range(len(keep))]
    source = beside_lists(docs.select(*[F.col(f"`{c}`").alias(a) for c, a in zip(keep, own, strict=True)], F.col("text").alias("_text")), "_text", found, 2 * window - 1)
    results = ["n_words", "n_removed", "kept_sha256", *(["kept"] if with_text else [])]
    names = [*own, *results]
    schema = ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in source.schema.fields[: len(keep)]), DIGEST, *(["kept string"] if with_text else [])])
    inside, _ = word_table("space")

    def run(batches):
        for b in blocks(batches, "_text", 2 << 20):
            raw, offsets = text_bytes(b.column("_text"))
            starts, ends, at = word_spans(raw, offsets, inside)
            places, n = flat_lists(b.column("_places"))
            first = places + np.repeat(at[:-1], n)
            hit = covered(first, first + window, len(starts))
            texts = kept_texts(raw, offsets, starts, ends, at, ~hit)
            gone = np.concatenate([[0], np.cumsum(hit)])[at]
            cols = [b.column(i) for i in range(len(keep))]
            cols += [pa.array(np.diff(at)), pa.array(np.diff(gone)), pa.array([hashlib.sha256(t).hexdigest() for t in texts], pa.string())]
            if with_text:
                cols.append(pa.array([t.decode("utf-8") for t in texts], pa.string()))
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return source.mapInArrow(tidied(run), schema).toDF(*keep, *results)


def brute_force(rows: list[tuple[int, str | None]], window: int = WINDOW) -> list[tuple]:
    import re
    from collections import Counter

    split = [(i, re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t in rows]
    seen = Counter(tuple(w[k : k + window]) for _, w in split for k in range(len(w) - window + 1))
    out = []
    for i, w in split:
        hit = {x for k in range(len(w) - window + 1) if seen[tuple(w[k : k + window])] > 1 for x in range(k, k + window)}
        kept = " ".join(x for k, x in enumerate(w) if k not in hit)
        out.append((i, len(w), len(hit), hashlib.sha256(kept.encode()).hexdigest()))
    return out


ORACLE_SQL = f"""WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
x AS (SELECT doc_id, w, unnest(range(1, len(w) - {WINDOW - 2})) AS k FROM d WHERE len(w) >= {WINDOW}),
y AS (SELECT doc_id, k, md5(array_to_string(w[k:k + {WINDOW - 1}], ' ')) AS h FROM x),
r AS (SELECT h FROM y GROUP BY h HAVING count(*) > 1),
c AS (SELECT DISTINCT doc_id, unnest(range(k, k + {WINDOW})) AS k FROM y JOIN r USING (h)),
p AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS k FROM d),
o AS (SELECT p.doc_id, count(c.k) AS n, coalesce(string_agg(CASE WHEN c.k IS NULL THEN word END, ' ' ORDER BY p.k), '') AS kept FROM p LEFT JOIN c ON c.doc_id = p.doc_id AND c.k = p.k GROUP BY p.doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN o USING (doc_id)"""
