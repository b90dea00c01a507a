"""Headline timings on the given tables, one JSON line: the three methods on four graphs, and the experiments' sweeps.

Each cell of "queries" is the median of three warm runs (the first, cold run is in figures), each run draining its result
into a sink that keeps nothing. All methods start from the same ranked edges, and no edges are broadcast: at the scale that
the methods are for no edge table could be, and the shuffled bytes are to show what they ship. The sweeps stop when
BENCH_BUDGET seconds are nearly used up."""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from trigraph.functions import partition  # noqa: E402
from trigraph.functions.canonical import canonical_edges  # noqa: E402
from trigraph.functions.prep import induced_subgraph, input_bytes, ranked  # noqa: E402
from trigraph.operators.count import count_triangles  # noqa: E402
from trigraph.operators.emit import measure_emission  # noqa: E402
from trigraph.plans.cost import choose_rho, equal_memory_rho  # noqa: E402
from trigraph.plans.measure import drain, median_of, shuffled_by  # noqa: E402
from trigraph.session import local_session, ship  # noqa: E402
from trigraph.sources.graphs import TABLES_OF, edges_of  # noqa: E402
from trigraph.sources.synthetic import pref_attach  # noqa: E402

GRAPHS = ("page_nav", "order_part_ids", "part_basket", "word_bigram")
#: A subgraph's share of memory that rho is chosen for, bytes of a row in the kernel, the fewest partitions that keep all cores busy.
MEMORY, ROW, LEAST = 24 << 20, 64, 8
#: The sweeps: partitions of type-split, and densities and shares of the induced subgraphs.
RHOS, GAMMAS, SHARES, SLOTS = (5, 8, 15, 31), (2, 4, 6, 8, 10, 16, 32, 64), (4, 16, 42), 200_000
BUDGET = float(os.environ.get("BENCH_BUDGET", "480"))


def methods(edges, rho: int, other: int) -> dict:
    """The three methods on ranked edges, as data frames to run."""
    return {
        "type_split": lambda: count_triangles(edges, "type_split", rho, partition.Hashed(rho), kernel="ranked_forward"),
        "triple": lambda: count_triangles(edges, "triple", other, partition.Hashed(other), kernel="ranked_forward"),
        "wedge_join": lambda: count_triangles(edges, "wedge_join", orientation="id"),
    }


def pair_of(m: int) -> tuple[int, int]:
    """Partitions for type-split, from the memory of a subgraph, and for the baseline with subgraphs as large."""
    rho = max(LEAST, choose_rho(m, ROW, MEMORY))
    return rho, round(equal_memory_rho(rho))


def once(spark, edges, rho: int, other: int, warm: int) -> dict[str, dict]:
    """For each method the total, seconds of the first run and the median of the warm ones, and rows and bytes shuffled.

    Of a sweep's long cells (one warm run, more than five seconds) the first run counts."""
    out = {}
    for name, run in methods(edges, rho, other).items():
        start = time.perf_counter()
        row, moved = shuffled_by(spark, lambda: run().first())
        cold = time.perf_counter() - start
        out[name] = {"total": row["total"], "cold": round(cold, 2), "sec": round(cold if warm == 1 and cold > 5 else median_of(lambda: drain(run()), warm), 2), "rows": moved.rows, "mb": round(moved.bytes / 1e6, 1)}
    if len({x["total"] for x in out.values()}) != 1:
        raise SystemExit(f"the methods disagree: {out}")
    return out


def ratios(cells: dict[str, dict]) -> dict[str, float]:
    base = cells["type_split"]
    return {f"{m}_over_split_{k}": round(cells[m][k] / base[k], 2) for m in ("triple", "wedge_join") for k in ("sec", "mb") if base[k]}


def cores(sf_dir: str, n: int) -> float:
    """Seconds of type-split on part_basket with so many cores, in a session of its own."""
    code = f"import bench; print('SEC', bench.on_cores({sf_dir!r}, {n}))"
    done = subprocess.run([sys.executable, "-c", code], cwd=str(Path(__file__).resolve().parent), capture_output=True, text=True, timeout=300)
    return float(done.stdout.rpartition("SEC")[2])


def on_cores(sf_dir: str, n: int) -> float:
    spark = ship(local_session(n, "4g", **{"spark.sql.shuffle.partitions": "32"}))
    edges = ranked(edges_of(spark, sf_dir, "part_basket")).persist()
    rho, other = pair_of(edges.count())
    run = lambda: drain(methods(edges, rho, other)["type_split"]())
    run()
    return median_of(run, 2)


def main() -> None:
    began = time.perf_counter()
    left = lambda: BUDGET - (time.perf_counter() - began)
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = ship(local_session(cpus, os.environ.get("BENCH_MEMORY", "8g"), **{"spark.sql.shuffle.partitions": str(4 * int(cpus)), "spark.sql.autoBroadcastJoinThreshold": "-1"}))
    times: dict[str, float] = {}
    figures: dict[str, object] = {}
    kept = {}
    for graph in GRAPHS:
        start = time.perf_counter()
        raw = edges_of(spark, sf_dir, graph).persist()
        m = raw.count()
        times[f"{graph}_edges"] = round(time.perf_counter() - start, 2)
        start = time.perf_counter()
        edges = kept[graph] = ranked(raw).persist()
        edges.count()
        times[f"{graph}_rank"] = round(time.perf_counter() - start, 2)
        raw.unpersist()
        rho, other = pair_of(m)
        cells = once(spark, edges, rho, other, 3)
        times |= {f"{graph}_{k}": x["sec"] for k, x in cells.items()}
        emitted = {r: measure_emission(edges, partition.Hashed(r)).first() for r in (rho, other)}
        figures[graph] = {"edges": m, "triangles": cells["type_split"]["total"], "input_mb": round(input_bytes(spark, [f"{sf_dir}/{t}.parquet" for t in TABLES_OF[graph]]) / 1e6, 1), "rho": rho, "triple_rho": other, "split_rows": emitted[rho]["split_rows"], "triple_rows": emitted[other]["triple_rows"], **ratios(cells), "cells": cells}
    # Time and shuffle over the number of partitions, both methods with as many; and with the published pairs.
    sweep = figures["w2_time_over_rho"] = {}
    for rho in RHOS:
        if left() > 200:
            sweep[rho] = {k: x for k, x in once(spark, kept["part_basket"], rho, rho, 1).items() if k != "wedge_join"}
    density = figures["w3_density"] = {}
    for gamma in GAMMAS:
        if left() > 130:
            synthetic = ranked(canonical_edges(pref_attach(spark, SLOTS // gamma, gamma))).persist()
            density[gamma] = once(spark, synthetic, 15, 16, 1)
            density[gamma]["ratios"] = ratios(density[gamma])
            synthetic.unpersist()
    sizes = figures["w4_induced"] = {}
    top = kept["word_bigram"].selectExpr("max(v) + 1").first()[0]
    for share in SHARES:
        if left() > 60:
            sub = ranked(induced_subgraph(kept["word_bigram"], where=lambda x, f=share: x * 48271 % 42 < f)).persist()
            n = sub.count()
            rho, other = (15, 16) if share <= 24 else (31, 32)
            sizes[share] = {"nodes": top * share // 42, "edges": n, **once(spark, sub, rho, other, 1)}
            sizes[share]["ratios"] = ratios({k: sizes[share][k] for k in ("type_split", "triple", "wedge_join")})
            sub.unpersist()
    spark.stop()
    figures["seconds_by_cores"] = {n: round(cores(sf_dir, n), 2) for n in (1, 2, 4) if left() > 25}
    print(json.dumps({"metric": "triangle counting, all methods and graphs, warm medians", "value": round(sum(times.values()), 2), "unit": "sec", "queries": times, "sf": Path(sf_dir).name.removeprefix("sf"), "figures": figures}))


if __name__ == "__main__":
    main()
