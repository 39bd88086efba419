"""Headline runs: component methods on graphs of the given tables; prints one JSON line. ``bench.py NAME...`` runs experiments instead."""

from __future__ import annotations

import json
import os
import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from graftwork.experiments import EXPERIMENTS, run  # noqa: E402
from graftwork.session import local_session  # noqa: E402

SMALL = ("base", "relabel", "relabel_tail", "staged_two_phase", "staged_tail", "union_find", "routed", "auto")
LARGE = ("base", "relabel", "staged_two_phase", "staged_tail", "auto")
HEADLINE = [(g, m, 3) for g in ("random_4n", "rmat_10n") for m in SMALL]
HEADLINE += [("random_2n", m, 3) for m in ("base", "relabel", "auto")]
HEADLINE += [("torus", m, 1) for m in ("relabel", "staged_two_phase", "union_find", "auto")]
HEADLINE += [(g, "auto", 1) for g in ("shared_lines", "page_links")]
HEADLINE += [("random_4n_x10", m, 1) for m in LARGE]


def main(names: list[str]) -> None:
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cores = os.environ.get("BENCH_CPUS", "8")
    spark = local_session(cores, partitions=8, app="bench")
    spark.sparkContext.setLogLevel("ERROR")
    if names:
        for name in names:
            for row in EXPERIMENTS[name](spark, d):
                print(json.dumps({"experiment": name} | row), flush=True)
        return
    for m in ("relabel", "base", "union_find"):  # warm-up
        run(spark, d, "random_4n", m)
    rows = [run(spark, d, g, m, repeats) for g, m, repeats in HEADLINE]
    seconds = {f"{r['method']}_{r['graph']}": round(r["seconds"], 3) for r in rows}
    base = {r["graph"]: r["seconds"] for r in rows if r["method"] == "base"}
    gains = {f"{r['method']}_{r['graph']}": round(base[r["graph"]] / r["seconds"], 3) for r in rows if r["graph"] in base and r["method"] != "base"}
    out = {"metric": "component methods, total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "speedup_over_base": gains}
    for field in ("rounds", "shuffle_rows", "shuffle_bytes", "spilled_bytes", "stages"):
        out[field] = {f"{r['method']}_{r['graph']}": r[field] for r in rows}
    print(json.dumps(out | {"sf": d.rstrip("/").rsplit("sf", 1)[-1], "cores": cores}))


if __name__ == "__main__":
    main(sys.argv[1:])
