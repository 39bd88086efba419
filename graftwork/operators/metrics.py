"""Cost and accuracy measures: accesses, transactions, internal edges, giant component, agreement of partitions."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from graftwork.functions.theory import base_access_bound, giant_fraction_expected, relabel_cost_bound, staged_access_bound
from graftwork.model import AccessModel, LoopPolicy, RunReport
from graftwork.plans import primitives as P
from graftwork.session import cut, cut_counted, discard


def timed(action: Callable[[], DataFrame], runs: int = 3) -> float:
    """Median seconds of the plan with a sink that keeps nothing."""
    took = []
    for _ in range(runs):
        began = time.perf_counter()
        action().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return statistics.median(took)


def speedup(runs: DataFrame, base: str) -> DataFrame:
    """graph, method, seconds plus the ratio to the base method's seconds on the same graph."""
    own = Window.partitionBy("graph")
    ref = F.max(F.when(F.col("method") == base, F.col("seconds"))).over(own)
    return runs.withColumn("speedup", ref / F.col("seconds")).withColumn("rank", F.rank().over(own.orderBy("seconds")))


def coalesced_transactions(requests: DataFrame, keys: list[str], pos: str = "pos", model: AccessModel = AccessModel(), approximate: bool = False) -> DataFrame:
    """Requests and the transactions they need: accesses of one warp to one block of w words are one transaction.

    ``requests`` has a row per position and, in ``keys``, the columns that are read there one after another.
    """
    reads = requests.select(F.col(pos).alias("p"), F.posexplode(F.array(*keys)).alias("slot", "k"))
    cell = F.struct("slot", F.floor(F.col("p") / model.warp).alias("warp"), P.block_of("k", model.w).alias("block"))
    count = F.approx_count_distinct if approximate else F.count_distinct
    return reads.agg(F.count(F.lit(1)).alias("accesses"), count(cell).alias("transactions"))


def internal_fraction(edges: DataFrame) -> DataFrame:
    return edges.agg(F.avg(F.when(F.col("u") == F.col("v"), 1.0).otherwise(0.0)).alias("internal_fraction"))


def model_accesses(edges: DataFrame, internal_cost: int = 1) -> DataFrame:
    """Two reads an edge; an edge inside one label costs ``internal_cost``."""
    cost = F.when(F.col("u") == F.col("v"), F.lit(internal_cost)).otherwise(F.lit(2))
    return edges.agg(F.coalesce(F.sum(cost), F.lit(0)).cast("long").alias("accesses"))


def giant_fraction(labels: DataFrame) -> DataFrame:
    sizes = labels.groupBy("comp").agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg((F.max("n") / F.sum("n")).alias("giant_fraction"), F.sum("n").cast("long").alias("n"))


def monotone(before: DataFrame, after: DataFrame) -> int:
    """How many labels grew from one version to the next; 0 is expected."""
    return before.join(after.withColumnRenamed("comp", "later"), "id").where("later > comp").count()


def same_partition(a: DataFrame, b: DataFrame) -> bool:
    """Whether two labelings split the same ids alike, whatever the components' names."""
    j = a.join(b.withColumnRenamed("comp", "other"), "id", "full_outer")
    if j.where("comp IS NULL OR other IS NULL").limit(1).count():
        return False
    pairs = j.select("comp", "other").distinct()
    return not any(pairs.groupBy(k).count().where("count > 1").limit(1).count() for k in ("comp", "other"))


def rand_index(a: DataFrame, b: DataFrame) -> DataFrame:
    """The share of id pairs on which two labelings agree, from cell counts (no pairs are built)."""
    j = a.join(b.withColumnRenamed("comp", "other"), "id")
    choose2 = lambda c: c * (c - 1) / 2
    total = lambda *k: j.groupBy(*k).agg(F.count(F.lit(1)).alias("c")).agg(F.sum(choose2(F.col("c"))).alias("s"))
    n = j.agg(choose2(F.count(F.lit(1))).alias("t"))
    both, left, right = total("comp", "other"), total("comp"), total("other")
    cols: list[Column] = [F.col("both.s"), F.col("l.s"), F.col("r.s"), F.col("n.t")]
    joined = both.alias("both").join(left.alias("l"), F.lit(True)).join(right.alias("r"), F.lit(True)).join(n.alias("n"), F.lit(True))
    return joined.select(((cols[3] + 2 * cols[0] - cols[1] - cols[2]) / cols[3]).alias("rand_index"))


def in_md5_order(edges: DataFrame) -> DataFrame:
    """Edges with ``pos``, their rank in a random order that other engines can repeat."""
    return P.positions(edges, F.md5(F.concat_ws("|", F.lit("42"), "u", "v")), ["u", "v"])


def access_rounds(edges: DataFrame, method: str = "base", model: AccessModel = AccessModel(), internal_cost: int = 1, loop: LoopPolicy = LoopPolicy()) -> list[dict]:
    """Counted accesses of each round of the base or the relabelling method on edges with positions (no edge is dropped).

    base reads the labels of the original endpoints in every round, which are two cells for each edge; relabel reads labels only
    to overwrite the endpoints. ``accesses`` counts reads, ``model_accesses`` cells: an edge whose ends are one label by
    now costs relabel ``internal_cost``.
    """
    now = in_md5_order(edges)
    now = cut(now.select("u", "v", "pos", F.col("u").alias("u0"), F.col("v").alias("v0")))
    keys = ["u0", "v0"] if method == "base" else ["u", "v"]
    return [r | {"method": method} for r in _counted_rounds(now, keys, model, 2 if method == "base" else internal_cost, loop)[0]]


def _counted_rounds(now: DataFrame, keys: list[str], model: AccessModel, internal_cost: int, loop: LoopPolicy) -> tuple[list[dict], list[DataFrame]]:
    """(counts of every round, flat maps of the rounds) of grafting rounds over edges (u, v, pos, u0, v0)."""
    rows, maps = [], []
    for k in range(1, loop.max_rounds + 1):
        hooks, seen = cut_counted(P.graft(now, "u", "v"), n=F.count(F.lit(1)))
        m = model_accesses(now, internal_cost).first()["accesses"]
        t = coalesced_transactions(now, keys, model=model).first()
        live = now.where("u <> v").count()
        rows.append({"round": k, "live_edges": live, "accesses": t["accesses"], "model_accesses": m, "transactions": t["transactions"], "hooks": seen["n"]})
        if not seen["n"]:
            break
        maps.append(P.shortcut_full(hooks, rows=seen["n"], policy=loop))
        old, now = now, cut(_keep_pos(now, maps[-1]))
        discard(old if k > 1 else None, hooks)
    return rows, maps


def _keep_pos(edges: DataFrame, hooks: DataFrame) -> DataFrame:
    m = hooks.select(F.col("root").alias("_k"), F.col("parent").alias("_t"))
    for end in ("u", "v"):
        edges = edges.join(m, F.col(end) == F.col("_k"), "left").select(F.coalesce("_t", end).alias(end), *[c for c in edges.columns if c != end])
    return edges


def staged_access_rounds(edges: DataFrame, n: int, q: float = 1.0, model: AccessModel = AccessModel(), loop: LoopPolicy = LoopPolicy()) -> list[dict]:
    """Counted accesses of every group and round of the staged method as published: groups of q*n edges, base method inside.

    A group's edges are first overwritten by the labels known so far (two reads each, in ``update``). Those that are then
    internal read one cell twice and count as coalesced; each other one reads two labels a round.
    """
    size, rows, moves = max(1, int(q * n)), [], None
    laid = cut(in_md5_order(edges))
    for g in range(-(-laid.count() // size)):
        own = laid.where((F.col("pos") >= g * size) & (F.col("pos") < (g + 1) * size))
        live = cut((own if moves is None else _keep_pos(own, moves)).withColumns({"u0": F.col("u"), "v0": F.col("v")}))
        total = live.agg(F.count(F.lit(1)).alias("m"), F.count_if(F.col("u") == F.col("v")).alias("i")).first()
        outside = cut(live.where("u <> v"))
        rounds, maps = _counted_rounds(outside, ["u0", "v0"], model, 0, loop)
        for r in rounds:
            rows.append({"grp": g, "edges": total["m"], "internal": total["i"], "update": 0 if moves is None else 2 * total["m"], **r, "model_accesses": 2 * (total["m"] - total["i"])})
        new = P.compose(maps)
        if new is not None:
            moves = cut(new if moves is None else P.compose([moves, new]))
        discard(live, outside)
    return rows


def group_internal_report(rounds: list[dict], n: int) -> list[dict]:
    """Each group's share of internal edges beside the squared giant fraction that the groups before it should have given."""
    out, before = [], 0
    for r in rounds:
        if r["round"] == 1:
            expected = giant_fraction_expected(before / n) ** 2 if before else 0.0
            out.append({"grp": r["grp"], "edges": r["edges"], "internal": r["internal"], "fraction": r["internal"] / r["edges"], "expected": expected})
            before += r["edges"]
    return out


def lemma_report(base: list[dict], staged: list[dict], n: int, m: int, q: float = 1.0) -> dict:
    """Counted graft accesses of both methods beside the bounds: what staging saves, what its updates cost."""
    counted = sum(r["accesses"] for r in base), sum(r["model_accesses"] for r in staged)
    update = sum(r["update"] for r in staged if r["round"] == 1)
    return {
        "base": counted[0], "staged": counted[1], "update": update, "saved": counted[0] - counted[1], "saved_net": counted[0] - counted[1] - update,
        "base_bound": round(base_access_bound(n, m)), "staged_bound": round(staged_access_bound(n, m, q)), "update_bound": round(relabel_cost_bound(n, m, q)),
    }


def roots_per_round(report: RunReport, n: int) -> list[dict]:
    """Live roots before each round: every hook takes one away."""
    out, left = [], n
    for r in report.per_round:
        out.append({"round": r["round"], "roots": left})
        left -= r["hooks"]
    return out


def monotone_rounds(edges: DataFrame, loop: LoopPolicy = LoopPolicy()) -> list[dict]:
    """Labels that grew (0 is expected) and labels that fell in each round of the base method."""
    edges, _ = P.settled(edges)
    labels, rows = cut(P.init_labels(P.endpoints(edges))), []
    for k in range(1, loop.max_rounds + 1):
        hooks, seen = cut_counted(P.graft(P.lookup(edges, labels)), n=F.count(F.lit(1)))
        if not seen["n"]:
            return rows
        nxt = cut(P.move_labels(labels, P.shortcut_full(hooks, rows=seen["n"], policy=loop)))
        both = labels.join(nxt.withColumnRenamed("comp", "later"), "id")
        r = both.agg(F.count_if(F.col("later") > F.col("comp")).alias("grew"), F.count_if(F.col("later") < F.col("comp")).alias("fell")).first()
        rows.append({"round": k, "grew": r["grew"], "fell": r["fell"]})
        labels = nxt
    return rows


def accesses_saved(base: list[dict], new: list[dict], count: str = "model_accesses") -> list[dict]:
    """Round by round: accesses of the base method less those of the other, by one and the same count, and the running average."""
    out, total = [], 0
    for k, b in enumerate(base):
        saved = b[count] - (new[k][count] if k < len(new) else 0)
        total += saved
        out.append({"round": b["round"], "saved": saved, "average": total / (k + 1)})
    return out


class Traffic:
    """What Spark moved inside a ``with`` block: shuffle rows and bytes, spill, stages and jobs' barriers, from its status store."""

    def __init__(self, spark: SparkSession):
        self.spark = spark

    def _stages(self):
        jvm, gateway = self.spark._jvm, self.spark.sparkContext._gateway
        store = self.spark.sparkContext._jsc.sc().statusStore()
        return store.stageList(jvm.java.util.ArrayList(), False, False, gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())

    def __enter__(self):
        seen = self._stages()
        self._from = max((seen.apply(i).stageId() for i in range(min(1, seen.size()))), default=-1)
        self._began = time.perf_counter()
        return self

    def __exit__(self, *_):
        self.seconds = time.perf_counter() - self._began
        self.spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        out = dict.fromkeys(("shuffle_rows", "shuffle_bytes", "spilled_bytes", "stages"), 0)
        seen = self._stages()  # newest first
        for i in range(seen.size()):
            s = seen.apply(i)
            if s.stageId() <= self._from:
                break
            if s.numCompleteTasks():
                out["shuffle_rows"] += s.shuffleWriteRecords()
                out["shuffle_bytes"] += s.shuffleWriteBytes()
                out["spilled_bytes"] += s.diskBytesSpilled()
                out["stages"] += 1
        self.counts = out


def exchanges(df: DataFrame) -> int:
    """Shuffles in a frame's physical plan as planned."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return sum(plan.count(f"Exchange {kind}") for kind in ("hashpartitioning", "rangepartitioning", "RoundRobin", "SinglePartition"))
