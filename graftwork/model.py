"""Schemas, options and results shared by all component methods."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, functions as F, types as T

EDGES = T.StructType([T.StructField("u", T.LongType(), False), T.StructField("v", T.LongType(), False)])
VERTICES = T.StructType([T.StructField("id", T.LongType(), False)])
LABELS = T.StructType([T.StructField("id", T.LongType(), False), T.StructField("comp", T.LongType(), False)])
HOOKS = T.StructType([T.StructField("root", T.LongType(), False), T.StructField("parent", T.LongType(), False)])


@dataclass(frozen=True)
class LoopPolicy:
    """How a driver loop over rounds behaves.

    ``tail_rows``: once so few live edges are left, one task finishes them with a local union-find (0 turns this off).
    ``local_rows``: a forest of so few pointers is flattened in one task (16 bytes a row), larger ones by joins.
    ``skew_rows``: tables beyond this have their hot join keys looked for and joined apart; in smaller ones a hot key is no burden.
    None of the three changes a result.
    """

    max_rounds: int = 64
    tail_rows: int = 0
    local_rows: int = 1_000_000
    skew_rows: int = 5_000_000


@dataclass(frozen=True)
class AccessModel:
    """``w`` words are merged into one transaction among ``warp`` consecutive requests; ``b`` radix bits."""

    w: int = 32
    warp: int = 32
    b: int = 5


@dataclass
class RunReport:
    """What a run did; counts are collected from each round's small aggregates."""

    method: str
    rounds: int = 0
    seconds: float = 0.0
    verify_rounds: int = 0
    per_round: list[dict] = field(default_factory=list)
    phase_seconds: dict[str, float] = field(default_factory=dict)
    notes: dict[str, int] = field(default_factory=dict)

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.phase_seconds[name] = self.phase_seconds.get(name, 0.0) + time.perf_counter() - began

    def add_round(self, live_edges: int, hooks: int, grp: int = 0, roots: int | None = None, kind: str = "graft") -> None:
        """``kind``: graft rounds read labels by edge; tail and merge rounds work inside tasks and read none."""
        self.rounds += 1
        self.per_round.append({"method": self.method, "grp": grp, "round": self.rounds, "kind": kind, "live_edges": live_edges, "hooks": hooks, "roots": roots})

    def random_accesses(self) -> int:
        """Two data-dependent label reads per inspected edge and graft round."""
        return sum(2 * r["live_edges"] for r in self.per_round if r["kind"] == "graft")


@dataclass
class Result:
    labels: DataFrame
    report: RunReport


def require_edges(df: DataFrame) -> DataFrame:
    """The two id columns of an edge table as longs, or a ``ValueError`` that names what is wrong."""
    kinds = dict(df.dtypes)
    for name in ("u", "v"):
        if name not in kinds:
            raise ValueError(f"edges need a column {name!r}; found {df.columns}")
        if kinds[name] not in ("bigint", "int", "smallint", "tinyint"):
            raise ValueError(f"edge column {name!r} must be an integer, not {kinds[name]}")
    return df.select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v"))


def require_vertices(df: DataFrame) -> DataFrame:
    if "id" not in df.columns:
        raise ValueError(f"vertices need a column 'id'; found {df.columns}")
    return df.select(F.col("id").cast("long").alias("id")).where(F.col("id").isNotNull())
