"""Labels kept up to date while edges arrive: every micro-batch is one more group of the staged method."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from graftwork.model import LoopPolicy, RunReport
from graftwork.operators.components import solve_relabeling
from graftwork.plans import primitives as P
from graftwork.session import shared_dir

LABEL_SCHEMA = "id long, comp long"
MAP_SCHEMA = "root long, parent long"


class IncrementalLabels:
    """Maps of moved roots and new ids under ``path``, one folder of each per finished batch, named by its batch id.

    A batch costs what it touches: its edges go through the maps of the batches before it, and only roots that it moves are
    written. Every ``compact_every`` batches all maps become one, so an edge passes a bounded number of them; maps that
    a later one has replaced are then deleted. Insert-only. A batch that is run again overwrites its own folders from the ones
    before, so replays of the last batch give the same labels. The order of edges does not matter, so late edges are as good as early ones.
    """

    def __init__(self, spark: SparkSession, path: str, loop: LoopPolicy = LoopPolicy(tail_rows=200_000), compact_every: int = 8):
        self.spark, self.path, self.loop, self.compact_every = spark, path.rstrip("/"), loop, compact_every

    def _at(self, name: str):
        at = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()), at

    def versions(self, kind: str = "map") -> list[int]:
        fs, at = self._at(kind)
        if not fs.exists(at):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(at)]
        return sorted(int(n[2:]) for n in names if n.startswith("v=") and fs.exists(self._at(f"{kind}/{n}/_SUCCESS")[1]))

    def _maps(self, below: int | None = None) -> list[DataFrame]:
        """The maps to pass, oldest first: the last compacted one and all after it."""
        whole = [v for v in self.versions("whole") if below is None or v < below]
        since = whole[-1] if whole else -1
        names = [f"whole/v={since}"] if whole else []
        names += [f"map/v={v}" for v in self.versions() if v > since and (below is None or v < below)]
        return [self.spark.read.schema(MAP_SCHEMA).parquet(f"{self.path}/{n}") for n in names]

    def read(self, below: int | None = None) -> DataFrame:
        known = [v for v in self.versions("ids") if below is None or v < below]
        if not known:
            return self.spark.createDataFrame([], LABEL_SCHEMA)
        ids = self.spark.read.schema("id long").parquet(*[f"{self.path}/ids/v={v}" for v in known]).distinct()
        return P.label_vertices(ids, P.compose(self._maps(below)))

    def add_batch(self, edges: DataFrame, batch_id: int) -> None:
        live, maps = P.canonical_edges(edges), self._maps(below=batch_id)
        for moved in maps:
            live = P.relabel(live, moved, "loops")
        new = solve_relabeling(P.compacted(live, "distinct"), self.loop, RunReport("incremental"))
        P.endpoints(edges).write.mode("overwrite").parquet(f"{self.path}/ids/v={batch_id}")
        new.write.mode("overwrite").parquet(f"{self.path}/map/v={batch_id}")
        if len(maps) >= self.compact_every:
            P.compose([*maps, new]).write.mode("overwrite").parquet(f"{self.path}/whole/v={batch_id}")
            self._drop_below(self.versions("whole")[-2:][0] if len(self.versions("whole")) > 1 else -1)

    def _drop_below(self, version: int) -> None:
        """Maps up to the last but one compacted map are inside of it."""
        for kind, upto in (("map", version), ("whole", version - 1)):
            for v in self.versions(kind):
                if v <= upto:
                    fs, at = self._at(f"{kind}/v={v}")
                    fs.delete(at, True)

    def start(self, edges: DataFrame, checkpoint: str | None = None):
        """A query that adds each micro-batch of a streaming edge table and ends when all available input is read."""
        at = checkpoint or f"{shared_dir(self.spark)}/stream-{self.path.rsplit('/', 1)[-1]}"
        return edges.writeStream.foreachBatch(self.add_batch).option("checkpointLocation", at).trigger(availableNow=True).start()


def read_events(spark: SparkSession, folder: str, schema, per_trigger: int = 1) -> DataFrame:
    """The events table as a stream, with a zoned event time that watermarks accept."""
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "*.parquet").parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def window_edges(events: DataFrame, length: str = "1 day", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """(user, window) edges; repeated pairs within the watermark count once."""
    w = F.window("ts", length, slide or length)
    base = events.withWatermark("ts", watermark) if events.isStreaming else events
    rows = base.select((2 * F.col("user_id")).alias("u"), (2 * F.unix_timestamp(w["start"]) + 1).alias("v"), "ts")
    return rows.dropDuplicatesWithinWatermark(["u", "v"]) if events.isStreaming else rows.dropDuplicates(["u", "v"])


def session_edges(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user, session start) edges from gap-separated sessions."""
    s = events.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count(F.lit(1)).alias("n"))
    return s.select((2 * F.col("user_id")).alias("u"), (2 * F.unix_timestamp("s.start") + 1).alias("v"))


def late_rows(query) -> int:
    """Rows that a finished streaming query dropped because they came after the watermark."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def user_totals(events: DataFrame) -> DataFrame:
    """(user_id, n, last_type) kept per user across micro-batches: a stateful operator over grouped events."""

    def step(key, frames, state):
        n, last, kind = state.get if state.exists else (0, -1, "")
        for pdf in frames:
            n += len(pdf)
            newest = pdf.sort_values("event_id").iloc[-1]
            if int(newest["event_id"]) > last:
                last, kind = int(newest["event_id"]), str(newest["event_type"])
        state.update((n, last, kind))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "last_type": [kind]})

    rows = events.select("user_id", "event_id", "event_type").groupBy("user_id")
    return rows.applyInPandasWithState(step, "user_id long, n long, last_type string", "n long, last long, kind string", "update", "NoTimeout")


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream-static join: events of users that are customers, with their segment."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id")
