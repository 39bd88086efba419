"""Exact top-k by inner product: a KD-tree per shard, descended best box first, the k-th score carried from shard to shard.

Every task builds the trees of its shards. A query keeps the boxes that it has not opened yet; it opens the one with the highest
bound, an inner node into its two children and a leaf into scores, until no box can beat its k-th best score. Queries that
open the same node do so together.

Queries go out in blocks of ``block_rows`` rows. One block is alive at a time: its results are written before the next is read.

Defined cases: vectors that are null, empty or hold a null or non-finite component take no part; only vectors of a query's
length are its candidates; a row with the query's id is never a candidate; ties go to the smaller id; query rows with one id
are ranked together, and a candidate counts once for each of them and each of its own rows; scores are whole numbers without
rounding, and one beyond a long is shown as the nearest long; other columns are not looked at.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, Window, functions as F

from graftwork.llm.common import tidied
from graftwork.session import stash

#: Sums of products below this are exact in double precision, and below the second bound in 64-bit integers.
EXACT, WHOLE = float(1 << 52), float(1 << 62)
LONGEST = (1 << 63) - 1
RESULT = "query_id long, vec_id long, score long"


@dataclass
class Tree:
    """Nodes in one list: tight boxes, the two children (or -1) and, for leaves, their rows."""

    low: np.ndarray
    high: np.ndarray
    child: np.ndarray
    rows: list[np.ndarray]


def kd_tree(x: np.ndarray, leaf: int) -> Tree:
    """Rows split at the median of their widest side down to ``leaf`` rows; every node, inner ones too, has its tight box."""
    low, high, child, rows = [], [], [], []

    def add(part: np.ndarray) -> int:
        points = x[part]
        low.append(points.min(axis=0))
        high.append(points.max(axis=0))
        child.append((-1, -1))
        rows.append(part)
        return len(rows) - 1

    todo = [add(np.arange(len(x)))]
    while todo:
        at = todo.pop()
        part = rows[at]
        if len(part) <= leaf:
            continue
        side = int(np.argmax(high[at] - low[at]))
        order = np.argpartition(x[part, side], len(part) // 2)
        child[at] = (add(part[order[: len(part) // 2]]), add(part[order[len(part) // 2 :]]))
        rows[at] = part[:0]
        todo += child[at]
    return Tree(np.array(low), np.array(high), np.array(child), rows)


def box_bounds(q: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """No point of a box has a larger inner product with a query than this: queries by boxes, rounded upwards."""
    bound = np.maximum(q, 0) @ high.T + np.minimum(q, 0) @ low.T
    slack = np.abs(q) @ np.maximum(np.abs(high), np.abs(low)).T
    return np.where(slack < EXACT, bound, bound + slack * 1e-9)


def products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products of whole numbers without rounding: by doubles, 64-bit integers or, if need be, unbounded ones."""
    most = np.abs(q).max(initial=0) * np.abs(x).max(initial=0) * q.shape[1]
    if most < EXACT:
        return (q @ x.T).astype(np.int64)
    if most < WHOLE:
        return q.astype(np.int64) @ x.T.astype(np.int64)
    whole = [[int(v) for v in row] for row in q], [[int(v) for v in row] for row in x]
    exact = [[sum(a * b for a, b in zip(r, s, strict=True)) for s in whole[1]] for r in whole[0]]
    return np.array([[max(-LONGEST, min(LONGEST, v)) for v in row] for row in exact], np.int64).reshape(len(q), len(x))


class Best:
    """Each query's k best (score, id), sorted; ``filled`` says how many there are."""

    def __init__(self, n: int, k: int):
        self.score, self.id = np.full((n, k), -LONGEST - 1), np.full((n, k), LONGEST)
        self.filled = np.zeros(n, np.int64)

    def worst(self, who: np.ndarray) -> np.ndarray:
        """What a box must reach to matter: the k-th score, as a double that is not above it."""
        s = self.score[who, -1].astype(np.float64)
        return np.where(self.filled[who] < self.score.shape[1], -np.inf, np.nextafter(s, -np.inf))

    def offer(self, who: np.ndarray, ids: np.ndarray, score: np.ndarray, own: np.ndarray) -> None:
        k = self.score.shape[1]
        s = np.concatenate([self.score[who], score], axis=1)
        i = np.concatenate([self.id[who], np.broadcast_to(ids, score.shape)], axis=1)
        gone = np.concatenate([np.arange(k) >= self.filled[who][:, None], own[:, None] == ids[None, :]], axis=1)
        keep = np.lexsort((i, ~s, gone), axis=1)[:, :k]
        self.score[who], self.id[who] = np.take_along_axis(s, keep, 1), np.take_along_axis(i, keep, 1)
        self.filled[who] = np.minimum(k, (~gone).sum(axis=1))


def search_shard(q: np.ndarray, q_ids: np.ndarray, x: np.ndarray, ids: np.ndarray, best: Best, leaf: int) -> int:
    """Offer a shard's rows to all queries; returns how many (query, box) pairs were opened."""
    tree, opened = kd_tree(x, leaf), 0
    waiting = np.full((len(q), len(tree.rows)), -np.inf)  # bounds of boxes that are known but not opened
    waiting[:, 0] = box_bounds(q, tree.low[:1], tree.high[:1])[:, 0]
    live = np.arange(len(q))
    while len(live):
        at = np.argmax(waiting[live], axis=1)
        bound = waiting[live, at]
        go = (bound > -np.inf) & (bound >= best.worst(live))
        live, at = live[go], at[go]
        opened += len(live)
        waiting[live, at] = -np.inf
        by = np.argsort(at, kind="stable")
        for part in np.split(by, np.flatnonzero(np.diff(at[by])) + 1) if len(by) else ():
            node, who = at[part[0]], live[part]
            a, z = tree.child[node]
            if a < 0:
                rows = tree.rows[node]
                best.offer(who, ids[rows], products(q[who], x[rows]), q_ids[who])
            else:
                waiting[np.ix_(who, [a, z])] = box_bounds(q[who], tree.low[[a, z]], tree.high[[a, z]])
    return opened


def as_matrix(column: pa.Array) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """{length: (rows, floor(256 x))} of the vectors that take part."""
    lists = column.cast(pa.large_list(pa.float64()))
    n = pa.compute.list_value_length(lists).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    flat = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64)  # a null component becomes nan
    starts, out = np.cumsum(n) - n, {}
    for d in np.unique(n[n > 0]).tolist():
        rows = np.flatnonzero(n == d)
        x = flat[starts[rows][:, None] + np.arange(d)]
        ok = np.isfinite(256.0 * x).all(axis=1)
        if ok.any():
            out[d] = (rows[ok], np.floor(256.0 * x[ok]))
    return out


def exact_topk(vectors: DataFrame, queries: DataFrame, k: int = 5, shard_rows: int = 8192, leaf: int = 128, block_rows: int = 20_000) -> DataFrame:
    """(query_id, rank, vec_id, score): queries go out in blocks of ``block_rows`` rows, each against all vectors."""
    spark = vectors.sparkSession
    source = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).where("vec_id IS NOT NULL")
    asked = queries.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).where("vec_id IS NOT NULL")
    found: DataFrame | None = None
    for block, last in _query_blocks(asked, block_rows):
        sent = spark.sparkContext.broadcast(block)
        part = source.mapInArrow(tidied(_searcher(sent, k, shard_rows, leaf)), RESULT)
        if not last:
            part = stash(_ranked(part, k), "topk-block").select("query_id", "vec_id", "score")
            sent.destroy()
        found = part if found is None else found.unionByName(part)
    if found is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    return _ranked(found, k)


def _ranked(found: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def _searcher(sent, k: int, shard_rows: int, leaf: int):
    def run(batches):
        q_ids, column = sent.value
        sets = {d: (q_ids[rows], q, Best(len(rows), k)) for d, (rows, q) in as_matrix(column).items()}
        for ids, part in _shards(batches, shard_rows):
            for d, (rows, x) in as_matrix(part).items():
                if d in sets:
                    own, q, best = sets[d]
                    search_shard(q, own, x, ids[rows], best, leaf)
        for own, _, best in sets.values():
            who, slot = np.nonzero(np.arange(k) < best.filled[:, None])
            yield pa.RecordBatch.from_pydict({"query_id": pa.array(own[who]), "vec_id": pa.array(best.id[who, slot]), "score": pa.array(best.score[who, slot])})

    return run


def _shards(batches, most: int):
    """Each task's rows in shards of ``most`` rows."""
    held, n = [], 0
    for b in batches:
        for at in range(0, b.num_rows, most):
            held.append(b.slice(at, most))
            n += held[-1].num_rows
            if n >= most:
                yield _joined(held)
                held, n = [], 0
    if held:
        yield _joined(held)


def _joined(held: list[pa.RecordBatch]) -> tuple[np.ndarray, pa.Array]:
    t = pa.Table.from_batches(held).combine_chunks()
    return t.column("vec_id").to_numpy(), t.column("embedding").combine_chunks()


def _query_blocks(asked: DataFrame, block_rows: int):
    """((ids, vectors), is the last) block by block, read as the blocks are used: the driver holds two at most."""
    ids, lists, ready = [], [], None
    for r in asked.toLocalIterator():
        if len(ids) == block_rows:
            if ready is not None:
                yield ready, False
            ready = np.array(ids, np.int64), pa.array(lists, pa.list_(pa.float64()))
            ids, lists = [], []
        ids.append(r["vec_id"])
        lists.append(r["embedding"])
    if ready is not None:
        yield ready, not ids
    if ids:
        yield (np.array(ids, np.int64), pa.array(lists, pa.list_(pa.float64()))), True
