"""What the repeat finders share: sampled anchors of windows, and the joins that carry a set of places back to its text.

A window's anchor is the gram with the smallest hash among the grams inside it, so equal windows have equal anchors wherever they
stand. Only anchors are counted over the corpus (a fixed small share of all places); a window whose anchor stands
once cannot repeat. Texts are told apart by two hashes of the whole text, so copies of a text are one text in every join.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, functions as F

from graftwork.llm.common import blocks, tidied
from graftwork.plans.primitives import HOT
from graftwork.session import cut_counted, discard, stash

KEYS = ["k1", "k2"]


def text_keys(text: Column) -> list[Column]:
    return [F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(1), text).alias("k2")]


def sliding(values: np.ndarray, width: int, pick) -> np.ndarray:
    """pick (minimum or maximum) over every run of ``width`` values, by doubling: as many results as whole runs."""
    span, out = 1, values
    while span < width:
        step = min(span, width - span)
        out = pick(out[:-step], out[step:]) if len(out) > step else out[:0]
        span += step
    return out


def window_anchors(grams: np.ndarray, valid: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(smallest gram hash of each window, places that are the anchor of some valid window).

    ``grams[i]`` starts at i; window i covers grams i .. i+width-1; ``valid`` says which windows lie in one text.
    """
    least = sliding(grams, width, np.minimum)[: len(valid)]
    padded = np.zeros(len(grams) + width - 1, np.uint64)
    padded[width - 1 : width - 1 + len(least)] = np.where(valid, least, 0)
    reach = sliding(padded, width, np.maximum)[: len(grams)]
    return least, np.flatnonzero((grams == reach) & (reach > 0))


def member_runs(least: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Which windows have their anchor hash in ``known``; equal neighbours are looked up once."""
    if not len(least) or not len(known):
        return np.zeros(len(least), bool)
    change = np.ones(len(least), bool)
    change[1:] = least[1:] != least[:-1]
    head = least[change]
    known = np.unique(known)
    slot = np.minimum(np.searchsorted(known, head), len(known) - 1)
    return (known[slot] == head)[np.cumsum(change) - 1]


def meet(rows: DataFrame, table: DataFrame, keys: list[str], total: int, n: str = "n") -> DataFrame:
    """Inner join with a table of one row per key that counts the key's rows in ``n``; of all rows there are ``total``.

    Rows of the few keys that hold a large share meet them by broadcast (at most ``HOT`` rows of the table), all others by a merge.
    """
    top = table.where(F.col(n) * (2 * HOT) > total).orderBy(F.desc(n), *keys).limit(HOT).select(keys[0])
    hot = sorted({r[0] for r in top.collect()})
    if not hot:
        return rows.join(table.hint("merge"), keys)
    is_hot = F.col(keys[0]).isin(hot)
    few = F.broadcast(table.where(is_hot & (F.col(n) * (2 * HOT) > total)))
    other = table.where(~(is_hot & (F.col(n) * (2 * HOT) > total)))
    cool = rows.where(~is_hot) if len(keys) == 1 else rows  # a further key may tell a hot one's rows apart
    return cool.join(other.hint("merge"), keys).unionByName(rows.where(is_hot).join(few, keys))


def anchor_lists(source: DataFrame, emit, name: str) -> DataFrame | None:
    """(k1, k2, hashes): for each text, those of its anchors that stand at two places or more of the corpus; None without any.

    ``source`` has KEYS, text and, from the second level on, the hashes of the level before, which ``emit`` gets flat:
    it maps (texts, known hashes) to (text number, anchor hash) arrays. Copies of a text that stand together are read once.
    """
    known = "hashes" in source.columns

    def run(batches):
        for b in blocks(batches, "text", 1 << 17):  # arrays of a block stay in a core's cache
            k1, k2 = (b.column(c).to_numpy() for c in KEYS)
            number = None
            if known:
                start, number = copies(k1, k2)
                b, k1, k2 = b.take(pa.array(start)), k1[start], k2[start]
            doc, h = emit(b.column("text"), flat_lists(b.column("hashes"))[0].view(np.uint64) if known else None)
            cols = {"k1": pa.array(k1[doc]), "k2": pa.array(k2[doc]), "h": pa.array(h.view(np.int64))}
            yield pa.RecordBatch.from_pydict(cols | ({"c": pa.array(number[doc].astype(np.int32))} if known else {}))

    drawn = source.mapInArrow(tidied(run), "k1 long, k2 long, h long" + (", c int" if known else ""))
    rows, seen = cut_counted(drawn, total=F.count(F.lit(1)))
    times = F.sum("c") if known else F.count(F.lit(1))
    often = stash(rows.groupBy("h").agg(times.alias("times"), F.count(F.lit(1)).alias("n")).where("times > 1").select("h", "n"), f"{name}-often")
    lists, left = cut_counted(meet(rows, often, ["h"], seen["total"]).groupBy(*KEYS).agg(F.collect_set("h").alias("hashes")), n=F.count(F.lit(1)))
    discard(rows, often)
    return lists if left["n"] else None


def keyed(docs: DataFrame, least_bytes: int) -> DataFrame:
    """KEYS and text of the texts that are long enough for a repeated window."""
    return docs.where(F.octet_length("text") >= least_bytes).select(*text_keys(F.col("text")), "text")


def with_lists(texts: DataFrame, lists: DataFrame) -> DataFrame:
    """Texts that have a list, beside it; a text's copies come one after another, unless a large group is split."""
    return texts.join(lists.hint("merge"), KEYS).select("text", *KEYS, "hashes")


def beside_lists(docs: DataFrame, text: str, lists: DataFrame, least_bytes: int) -> DataFrame:
    """All rows, with their text's list where it has one. Texts that are too short, empty or null have none and are not moved."""
    long = F.coalesce(F.octet_length(text) >= least_bytes, F.lit(False))
    own = [c for c in lists.columns if c not in KEYS]
    moved = docs.where(long).withColumns(dict(zip(KEYS, text_keys(F.col(text)), strict=True))).join(lists.hint("merge"), KEYS, "left")
    kinds = {f.name: f.dataType for f in lists.schema.fields}
    still = docs.where(~long).select("*", *[F.lit(None).cast(kinds[c]).alias(c) for c in own])
    return moved.select(*docs.columns, *own).unionByName(still)


def copies(k1: np.ndarray, k2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first row, number of rows) of each run of equal keys."""
    if not len(k1):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    first = np.ones(len(k1), bool)
    first[1:] = (k1[1:] != k1[:-1]) | (k2[1:] != k2[:-1])
    start = np.flatnonzero(first)
    return start, np.diff(np.append(start, len(k1)))


def flat_lists(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(values, lengths) of a list column; null counts as empty."""
    n = pa.compute.list_value_length(column).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    return column.flatten().to_numpy(zero_copy_only=False), n
