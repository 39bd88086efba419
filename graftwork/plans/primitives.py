"""The steps that the component methods are made of, as DataFrame expressions."""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from graftwork.model import LoopPolicy, RunReport, require_edges, require_vertices
from graftwork.session import cut, cut_counted, discard

LOOKUPS = ("hash", "broadcast", "sorted", "sorted_block", "routed", "auto")
#: Labels beyond this many rows (16 bytes each) are never broadcast.
BROADCAST_ROWS = 2_000_000
#: At most so many join keys count as hot at a time.
HOT = 64
COMPACT = ("none", "loops", "distinct")


def canonical_edges(edges: DataFrame) -> DataFrame:
    """One row (lo, hi) for each undirected edge: no nulls, loops, duplicates or reversed copies."""
    e = require_edges(edges).where(F.col("u").isNotNull() & F.col("v").isNotNull() & (F.col("u") != F.col("v")))
    return e.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def distinct_pairs(edges: DataFrame) -> DataFrame:
    """``canonical_edges`` with the loops, which name vertices: one pass over the given rows serves both."""
    e = require_edges(edges).where(F.col("u").isNotNull() & F.col("v").isNotNull())
    return e.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def null_rows(edges: DataFrame) -> int:
    return require_edges(edges).where(F.col("u").isNull() | F.col("v").isNull()).count()


def endpoints(edges: DataFrame) -> DataFrame:
    """Distinct ids that occur in an edge, loops included; rows with a null endpoint are not edges."""
    e = require_edges(edges).where(F.col("u").isNotNull() & F.col("v").isNotNull())
    return e.select(F.explode(F.array("u", "v")).alias("id")).distinct()


def vertex_set(edges: DataFrame, vertices: DataFrame | None) -> DataFrame:
    ids = endpoints(edges)
    return ids if vertices is None else ids.unionByName(require_vertices(vertices)).distinct()


def init_labels(vertices: DataFrame) -> DataFrame:
    return vertices.select("id", F.col("id").alias("comp"))


def block_of(col: str | Column, w: int) -> Column:
    """The block of ``w`` consecutive ids that an id lies in."""
    c = F.col(col) if isinstance(col, str) else col
    return F.floor(c / F.lit(w)).cast("long")


def settled(edges: DataFrame) -> tuple[DataFrame, int]:
    """Edges as a written table, and their number; a table that was counted when it was written is not written again."""
    known = getattr(edges, "_graftwork_rows", None)
    if known is not None:
        return edges, known
    out, seen = cut_counted(edges, n=F.count(F.lit(1)))
    out._graftwork_rows = seen["n"]
    return out, seen["n"]


def hot_keys(df: DataFrame, key: str, rows: int, policy: LoopPolicy = LoopPolicy()) -> list:
    """Keys that hold so many rows that one task would do far more than its share; at most ``HOT``, none in a small table."""
    if rows <= policy.skew_rows:
        return []
    top = df.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("_n")).orderBy(F.desc("_n"), key).limit(HOT)
    return [r[key] for r in top.collect() if r["_n"] * 2 * HOT > rows]


def join_map(left: DataFrame, key: str, table: DataFrame, table_key: str, hot: list = ()) -> DataFrame:
    """Left join with a table of one row per key. Rows with a hot key meet its few rows by broadcast, all others by a shuffle."""
    on = F.col(key) == F.col(table_key)
    if not hot:
        return left.join(table, on, "left")
    is_hot = F.coalesce(F.col(key).isin(hot), F.lit(False))
    few = F.broadcast(table.where(F.col(table_key).isin(hot)))
    return left.where(~is_hot).join(table, on, "left").unionByName(left.where(is_hot).join(few, on, "left"))


def lookup(edges: DataFrame, labels: DataFrame, strategy: str = "hash", *, block: int = 65536, partitions: int | None = None, w: int = 32, label_rows: int | None = None) -> DataFrame:
    """Both endpoint labels of every edge, as ``cu`` and ``cv``.

    hash: equi-joins, left to the planner. broadcast: labels are sent to all executors if they are at most ``BROADCAST_ROWS``, else
    as hash. auto: broadcast where that check allows it. sorted, sorted_block: range partition and sort by endpoint (or by its
    block of ``w`` ids) before each merge join. routed: each endpoint's label is asked for at the owner of its block, where
    the edges wait for it, so that a round moves each edge twice and each label once.
    """
    n = partitions or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if strategy not in LOOKUPS:
        raise ValueError(f"unknown lookup {strategy!r}; one of {LOOKUPS}")
    if strategy in ("broadcast", "auto") and (labels.count() if label_rows is None else label_rows) <= BROADCAST_ROWS:
        labels = F.broadcast(labels)
    if strategy == "routed":
        owned = labels.withColumn("home", block_of("id", block)).repartition(n, "home")
    out = edges
    for end, answer in (("u", "cu"), ("v", "cv")):
        if strategy == "routed":
            side = owned.select("home", F.col("id").alias(end), F.col("comp").alias(answer))
            out = out.withColumn("home", block_of(end, block)).repartition(n, "home").join(side, ["home", end]).drop("home")
            continue
        side = labels.select(F.col("id").alias(end), F.col("comp").alias(answer))
        if strategy in ("sorted", "sorted_block"):
            key = F.col(end) if strategy == "sorted" else block_of(end, w)
            out = out.repartitionByRange(n, key).sortWithinPartitions(key)
            side = side.hint("merge")
        out = out.join(side, end)
    return out


def ordered_writes(pairs: DataFrame, partitions: int | None = None, w: int = 1) -> DataFrame:
    """The hooks that grafting will write, brought into the order of the roots (or of their blocks of ``w`` ids)."""
    n = partitions or int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    key = block_of("cu", w)
    live = pairs.where("cu <> cv").select(F.greatest("cu", "cv").alias("cu"), F.least("cu", "cv").alias("cv"))
    return live.repartitionByRange(n, key).sortWithinPartitions(key)


def graft(pairs: DataFrame, a: str = "cu", b: str = "cv", hook_rule: str = "min", seed: int = 42, round_no: int = 0) -> DataFrame:
    """For each root that is the larger end of a pair, one smaller root to go under.

    min: the smallest. seeded: the candidate with the smallest hash of (seed, round, candidate), which models a race
    that any writer may win and gives the same winner when a task is run again.
    """
    live = pairs.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("root"), F.least(a, b).alias("parent"))
    if hook_rule == "min":
        return live.groupBy("root").agg(F.min("parent").alias("parent"))
    if hook_rule != "seeded":
        raise ValueError(f"unknown hook_rule {hook_rule!r}")
    draw = F.xxhash64(F.lit(seed), F.lit(round_no), F.col("parent"))
    return live.groupBy("root").agg(F.min(F.struct(draw.alias("h"), F.col("parent"))).alias("m")).select("root", F.col("m.parent").alias("parent"))


def shortcut_once(forest: DataFrame, child: str = "root", parent: str = "parent", hot: list = ()) -> DataFrame:
    """Every pointer jumps to its target's own pointer; a target without a row is a root."""
    up = forest.select(F.col(child).alias("_c"), F.col(parent).alias("_p"))
    return join_map(forest, parent, up, "_c", hot).select(child, F.coalesce("_p", parent).alias(parent), (F.col("_p").isNotNull() & (F.col("_p") != F.col(parent))).alias("_moved"))


def shortcut_full(forest: DataFrame, child: str = "root", parent: str = "parent", passes: list | None = None, rows: int | None = None, policy: LoopPolicy = LoopPolicy()) -> DataFrame:
    """Pointer doubling until no pointer moves: ceil(log2(depth)) self-joins, or one task where ``rows`` are known to be few."""
    if rows is not None and rows <= policy.local_rows:
        return cut(_shortcut_local(forest, child, parent))
    given = forest
    for _ in range(64):
        hot = hot_keys(forest, parent, rows, policy) if rows is not None else []
        nxt, seen = cut_counted(shortcut_once(forest, child, parent, hot), moved=F.count_if(F.col("_moved")))
        discard(forest if forest is not given else None)
        forest = nxt.select(child, parent)
        forest._graftwork_path = nxt._graftwork_path
        if not seen["moved"]:
            return forest
        if passes is not None:
            passes.append(1)
    raise RuntimeError("pointers did not settle within 64 doublings: the forest has a cycle")


def _shortcut_local(forest: DataFrame, child: str, parent: str) -> DataFrame:
    def run(batches):
        c, p = _gather(batches, child, parent)
        order = np.argsort(c)
        c, p = c[order], p[order]
        if len(c):
            slot = np.minimum(np.searchsorted(c, p), len(c) - 1)
            up = np.where(c[slot] == p, slot, -1)
            for _ in range(64):
                inner = up >= 0
                p = np.where(inner, p[up], p)
                nxt = np.where(inner, up[up], -1)
                if np.array_equal(nxt, up):
                    break
                up = nxt
        yield pa.RecordBatch.from_pydict({child: pa.array(c), parent: pa.array(p)})

    return forest.select(F.col(child).cast("long").alias(child), F.col(parent).cast("long").alias(parent)).coalesce(1).mapInArrow(run, f"`{child}` long, `{parent}` long")


def relabel(edges: DataFrame, moves: DataFrame, compact: str = "distinct", key: str = "root", to: str = "parent", rows: int | None = None, policy: LoopPolicy = LoopPolicy()) -> DataFrame:
    """Overwrite both endpoints by their new labels; ids without a row in ``moves`` keep theirs.

    With ``rows``, the number of edges, ends that hold a large share of them (hubs, the giant component) are joined apart.
    """
    m = moves.select(F.col(key).alias("_k"), F.col(to).alias("_t"))
    hot = {end: hot_keys(edges, end, rows, policy) if rows is not None else [] for end in ("u", "v")}
    for end in ("u", "v"):
        other = [c for c in edges.columns if c != end]
        edges = join_map(edges, end, m, "_k", hot[end]).select(F.coalesce("_t", end).alias(end), *other)
    return compacted(edges, compact)


def move_labels(labels: DataFrame, moves: DataFrame, hot: list = ()) -> DataFrame:
    """Labels (id, comp) after the roots moved; ``hot`` names components that hold a large share of the ids."""
    m = moves.select(F.col("root").alias("_r"), F.col("parent").alias("_p"))
    return join_map(labels, "comp", m, "_r", hot).select("id", F.coalesce("_p", "comp").alias("comp"))


def relabel_beside_giant(edges: DataFrame, ids: DataFrame, moves: DataFrame, compact: str = "distinct") -> DataFrame:
    """``relabel`` for edges whose ends all lie in ``ids``, joined with the labels outside of the largest component only.

    An end without such a label is in the largest component, which is a literal. Once that component holds nearly all ids, the
    join's small side is what is left of them.
    """
    labels = cut(label_vertices(ids, moves))
    top = labels.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "comp").first()
    if top is None:
        return relabel(edges, moves, compact)
    rest = labels.where(F.col("comp") != top["comp"]).select(F.col("id").alias("_k"), F.col("comp").alias("_t"))
    for end in ("u", "v"):
        edges = edges.join(rest, F.col(end) == F.col("_k"), "left").select(F.coalesce("_t", F.lit(top["comp"])).alias(end), *[c for c in edges.columns if c != end])
    return compacted(edges, compact)


def compacted(edges: DataFrame, compact: str) -> DataFrame:
    """Edges as (lower, higher) rows; without loops, and without duplicates, as asked."""
    if compact not in COMPACT:
        raise ValueError(f"unknown compact {compact!r}; one of {COMPACT}")
    lo, hi = F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")
    out = edges.select(lo, hi, *[c for c in edges.columns if c not in ("u", "v")])
    if compact != "none":
        out = out.where(F.col("u") != F.col("v"))
    return out.dropDuplicates(["u", "v"]) if compact == "distinct" else out


def relabel_beside_giant(edges: DataFrame, ids: DataFrame, moves: DataFrame, compact: str = "distinct") -> DataFrame:
    """``relabel`` for edges whose ends all lie in ``ids``, joined with the labels outside of the largest component only.

    An end without such a label is in the largest component, which is a literal. Once that component holds nearly all ids, the
    join's small side is what is left of them.
    """
    labels = cut(label_vertices(ids, moves))
    top = labels.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "comp").first()
    if top is None:
        return relabel(edges, moves, compact)
    rest = labels.where(F.col("comp") != top["comp"]).select(F.col("id").alias("_k"), F.col("comp").alias("_t"))
    for end in ("u", "v"):
        edges = edges.join(rest, F.col(end) == F.col("_k"), "left").select(F.coalesce("_t", F.lit(top["comp"])).alias(end), *[c for c in edges.columns if c != end])
    return compacted(edges, compact)


def compose(maps: list[DataFrame]) -> DataFrame | None:
    """One map from all rounds' flat maps root -> parent. A root moves in one round only, so the maps' keys are disjoint."""
    total: DataFrame | None = None
    for m in reversed(maps):
        m = m.select("root", "parent")
        if total is not None:
            later = total.select(F.col("root").alias("_r"), F.col("parent").alias("_p"))
            m = m.join(later, F.col("parent") == F.col("_r"), "left").select("root", F.coalesce("_p", "parent").alias("parent")).unionByName(total)
        total = m
    return total


def label_vertices(vertices: DataFrame, moves: DataFrame | None) -> DataFrame:
    """Labels of all vertices from a flat map of those that moved."""
    if moves is None:
        return init_labels(vertices)
    m = moves.select(F.col("root").alias("_r"), F.col("parent").alias("_p"))
    return vertices.join(m, F.col("id") == F.col("_r"), "left").select("id", F.coalesce("_p", "id").alias("comp"))


def canonical(labels: DataFrame, hot: list = ()) -> DataFrame:
    """Name every component by its smallest id."""
    least = labels.groupBy("comp").agg(F.min("id").alias("low")).withColumnRenamed("comp", "_c")
    return join_map(labels, "comp", least, "_c", hot).select("id", F.col("low").alias("comp"))


def mark_stars(forest: DataFrame) -> DataFrame:
    """(root, is_star) of every tree's top: a star has no pointer deeper than one. Only distinct parents are joined, so no key is hot."""
    up = forest.select(F.col("id").alias("_i"), F.col("parent").alias("grand"))
    deep = forest.select("parent").distinct().join(up, F.col("parent") == F.col("_i")).select("parent", "grand")
    tops = deep.select(F.col("grand").alias("root"), (F.col("parent") == F.col("grand")).alias("flat"))
    return tops.groupBy("root").agg(F.bool_and("flat").alias("is_star"))


def permute_key(seed: int = 42) -> Column:
    """A pseudo-random order that is the same in every attempt of a task."""
    return F.xxhash64(F.lit(seed), F.col("u"), F.col("v"))


def positions(df: DataFrame, key: Column, ties: list[str], partitions: int | None = None) -> DataFrame:
    """Add ``pos``, the exact rank from 0 in the order of (key, ties), without a window over all rows.

    One range shuffle; the driver only sees one count per partition.
    """
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = [F.col("_key"), *map(F.col, ties)]
    laid = df.withColumn("_key", key).repartitionByRange(n, *order).sortWithinPartitions(*order)
    laid = cut(laid.withColumn("_at", F.monotonically_increasing_id()))
    part = F.shiftright("_at", 33).cast("int")
    counts = sorted((r["p"], r["n"]) for r in laid.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect())
    starts = itertools.accumulate([0, *(c for _, c in counts)])
    table = df.sparkSession.createDataFrame([(p, s) for (p, _), s in zip(counts, starts, strict=False)], "_part int, _start long")
    placed = laid.withColumn("_part", part).join(F.broadcast(table), "_part")
    pos = F.col("_start") + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    return placed.withColumn("pos", pos.cast("long")).select(*df.columns, "pos")


def assign_groups(edges: DataFrame, size: int, mode: str = "exact", seed: int = 42, schedule: str = "uniform", permute: bool = True, total: int | None = None) -> DataFrame:
    """Add ``grp``. uniform: groups of ``size`` edges, the last one smaller; geometric: size, 2 size, 4 size...; two_phase: size, then the rest."""
    key = permute_key(seed) if permute else F.col("u")
    if mode == "hash":
        total = settled(edges)[1] if total is None else total
        g = max(1, -(-total // size))
        pos = F.pmod(key, F.lit(g)) * size
        out = edges.withColumn("pos", pos)
    elif mode == "exact":
        out = positions(edges, key, ["u", "v"])
    else:
        raise ValueError(f"unknown group mode {mode!r}")
    slot = F.floor(F.col("pos") / F.lit(size))
    if schedule == "geometric":
        slot = F.floor(F.log2(slot + 1) + F.lit(1e-9))
    elif schedule == "two_phase":
        slot = F.least(slot, F.lit(1).cast("long"))
    elif schedule != "uniform":
        raise ValueError(f"unknown schedule {schedule!r}")
    return out.withColumn("grp", slot.cast("int"))


def local_forest(edges: list[tuple[int, int]] | tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Interleaved union-find over one task's edges: (ids, root ids, forest u, forest v).

    All edges climb in lock step, each with two cursors. The cursor with the larger parent moves: at a root it links that root
    below the other's parent; elsewhere it redirects its pointer there and climbs on from the old parent. Where several edges
    write one pointer the smallest value stays, and the others look again: their roots are still to be joined. An edge is done
    once its cursors have one parent. Parents never exceed their children, so a tree's root is its smallest id.
    """
    u, v = (np.asarray(x, dtype=np.int64) for x in (edges if isinstance(edges, tuple) else zip(*edges, strict=True) if edges else ([], [])))
    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    up = np.arange(len(ids))
    x, y = at[: len(u)], at[len(u) :]
    while len(x):
        px, py = up[x], up[y]
        open_ = px != py
        x, y, px, py = x[open_], y[open_], px[open_], py[open_]
        swap = px < py
        x, y, px, py = np.where(swap, y, x), np.where(swap, x, y), np.where(swap, py, px), np.where(swap, px, py)
        np.minimum.at(up, x, py)
        root = px == x
        left = ~(root & (up[x] == py))
        x, y = np.where(root, x, px)[left], y[left]
    while len(up) and not np.array_equal(nxt := up[up], up):
        up = nxt
    roots = ids[up] if len(ids) else ids
    moved = roots != ids
    return ids, roots, roots[moved], ids[moved]


def _gather(batches, a: str = "u", b: str = "v") -> tuple[np.ndarray, np.ndarray]:
    us, vs = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for batch in batches:
        us.append(batch.column(a).to_numpy(zero_copy_only=False))
        vs.append(batch.column(b).to_numpy(zero_copy_only=False))
    return np.concatenate(us), np.concatenate(vs)


def forest_partitions(edges: DataFrame, most: int = 4_000_000) -> DataFrame:
    """Each partition's edges reduced to spanning forests, ``most`` rows of memory at a time.

    The forest so far joins the next rows; once it fills half of the room it is handed on and another one begins.
    """

    def run(batches):
        held, n, fu, fv = [], 0, np.empty(0, np.int64), np.empty(0, np.int64)

        def reduce():
            us, vs = _gather(held)
            return local_forest((np.concatenate([fu, us]), np.concatenate([fv, vs])))[2:]

        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n + len(fu) >= most:
                fu, fv = reduce()
                held, n = [], 0
                if 2 * len(fu) >= most:
                    yield pa.RecordBatch.from_pydict({"u": pa.array(fu), "v": pa.array(fv)})
                    fu, fv = fu[:0], fv[:0]
        if n:
            fu, fv = reduce()
        yield pa.RecordBatch.from_pydict({"u": pa.array(fu), "v": pa.array(fv)})

    return edges.select("u", "v").mapInArrow(run, "u long, v long")


def solve_tail(edges: DataFrame) -> DataFrame:
    """All moves (root, parent) of edges that are known to fit one task."""

    def run(batches):
        ids, roots, _, _ = local_forest(_gather(batches))
        moved = ids != roots
        yield pa.RecordBatch.from_pydict({"root": pa.array(ids[moved]), "parent": pa.array(roots[moved])})

    return edges.select("u", "v").coalesce(1).mapInArrow(run, "root long, parent long")


def exact_group_sizes(grouped: DataFrame) -> list[int]:
    return [r["n"] for r in grouped.groupBy("grp").agg(F.count(F.lit(1)).alias("n")).orderBy("grp").collect()]


def first_rows(df: DataFrame, keys: list[str], order: list[Column]) -> DataFrame:
    """The first row of each key."""
    return df.withColumn("_n", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where("_n = 1").drop("_n")


def note_nulls(report: RunReport, edges: DataFrame) -> None:
    report.notes["null_rows"] = null_rows(edges)
