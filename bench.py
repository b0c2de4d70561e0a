"""Headline queries, timed.  Prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS (default 8) choose data and cores.
``python bench.py --experiment`` runs the comparison of methods, colours and machines instead.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([sys.path[0], os.environ.get("PYTHONPATH", "")])

from hueweave.operators import derived, measures, randomized, standard, verify  # noqa: E402
from hueweave.operators.edges import canonicalise  # noqa: E402
from hueweave.plans import planner  # noqa: E402
from hueweave.session import local_session  # noqa: E402
from hueweave.sources import generators, graphs  # noqa: E402
from hueweave.sources.edge_list import consume  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
LIMIT_S = float(os.environ.get("BENCH_LIMIT_S", "60"))

GRAPHS = ("part_copurchase", "customer_month", "trade_tripartite", "trade_local", "doc_line", "page_link", "event_next")
#: Graphs on which the plain method forms many more paths than there are edges; the time limit of bench.py applies.
DENSE = ("supplier_cosupply", "rmat", "linear", "geometric")
#: Generated graphs at the largest sizes that one machine carries in a benchmark.
GENERATED = {
    "rmat": lambda spark: generators.rmat(spark, 16),
    "linear": lambda spark: generators.linear(spark, 5000),
    "geometric": lambda spark: generators.geometric(spark, 4000, 12288),
}
DIRECTED = (*graphs.DIRECTED, *GENERATED)


def materialised(spark, name: str, where: str):
    """The graph's canonical edges, written: every method starts from the same files."""
    e = GENERATED[name](spark) if name in GENERATED else graphs.BUILDERS[name](spark, SF_DIR)
    e = canonicalise(e) if name in DIRECTED else e
    path = f"{where}/{name}"
    e.write.mode("overwrite").parquet(path)
    return spark.read.schema("u long, v long").parquet(path)


def methods(e, q: int = 2):
    """The three methods of the comparison, and the extensions, as triangle counts; edges are canonical for all of them."""
    return {
        "standard": lambda: derived.count(standard.two_join(e, canonical=True)),
        "rebalanced": lambda: derived.count(standard.rebalanced(e, canonical=True)),
        "randomized": lambda: derived.count(randomized.enumerate_triangles(e, q, canonical=True)),
        "kernel": lambda: derived.count(randomized.enumerate_triangles(e, q, local_method="kernel", canonical=True)),
        "rebalanced_salt": lambda: derived.count(standard.rebalanced(e, "wedge_salt", canonical=True)),
        "degree_ordered": lambda: derived.count(standard.degree_ordered(e, canonical=True)),
    }


def experiment(spark, where: str) -> None:
    """Every graph: time, status and count of each method, set difference to the plain one, share and time of each cell, and
    time and speed-up by the number of cells."""
    for name in (*GRAPHS, *DENSE):
        e = materialised(spark, name, where)
        s = planner.stats(e)
        row = {"graph": name, "n": s.n, "m": s.m, "wedges": s.wedges, "choice": planner.choose(s, CPUS).method, "linear_regime_k8": measures.linear_regime(s.n, s.m, 8)}
        for method, make in methods(e).items():
            status, seconds = measures.run_with_limit(spark, make, LIMIT_S)
            row[method] = round(seconds, 2) if status == "done" else "stop"
        cells = measures.times_in_one_run(e, 2, canonical=True).collect()
        total = sum(r.triangles for r in cells)
        row["triangles"], row["shares"] = total, [round(r.triangles / max(total, 1), 4) for r in sorted(cells)]
        row["cell_seconds"] = [round(r.seconds, 2) for r in sorted(cells)]
        if total < 10_000_000:
            d = verify.diff(randomized.enumerate_triangles(e, 2, canonical=True), standard.two_join(e, canonical=True)).first()
            row["missing"], row["extra"] = d["missing"], d["extra"]
        by_k = {}
        for q in (1, 2, 3, 4):
            status, seconds = measures.run_with_limit(spark, methods(e, q)["kernel"], LIMIT_S)
            if status == "done":
                by_k[q ** 3] = seconds
        row["kernel_by_k"] = {k: round(v, 2) for k, v in by_k.items()}
        row["speedup_by_k"] = {k: round(v["speedup"], 2) for k, v in measures.speedup(by_k).items()}
        if name in DIRECTED:
            arcs = GENERATED[name](spark) if name in GENERATED else graphs.BUILDERS[name](spark, SF_DIR)
            for mode in ("ascending_cycle", "cycle"):
                status, seconds = measures.run_with_limit(spark, lambda m=mode: derived.count(randomized.enumerate_triangles(arcs, 2, mode=m)), LIMIT_S)
                row[f"directed_{mode}"] = round(seconds, 2) if status == "done" else "stop"
        print(json.dumps(row), flush=True)


def main() -> None:
    import shutil
    import tempfile

    spark = local_session(CPUS, CPUS)
    spark.sparkContext.setLogLevel("ERROR")
    where = tempfile.mkdtemp(prefix="hueweave-bench-")
    try:
        if "--experiment" in sys.argv:
            experiment(spark, f"file://{where}")
            return
        times: dict[str, float] = {}
        stopped: list[str] = []
        shares: dict[str, list[float]] = {}
        counts: dict[str, int] = {}

        small = materialised(spark, "doc_line", f"file://{where}")
        for _ in range(2):  # warm-up of all methods, so that the first graph doesn't pay for compiling
            for make in methods(small).values():
                consume(make())
        for name in (*GRAPHS, *DENSE):
            start = time.perf_counter()
            e = materialised(spark, name, f"file://{where}")
            times[f"build_{name}"] = round(time.perf_counter() - start, 3)
            for method in ("standard", "rebalanced", "randomized", "kernel"):
                status, seconds = measures.run_with_limit(spark, methods(e)[method], LIMIT_S)
                times[f"{method}_{name}"] = round(seconds, 3)
                if status != "done":
                    stopped.append(f"{method}_{name}")
            start = time.perf_counter()
            cells = sorted(measures.times_in_one_run(e, 2, canonical=True).collect())
            times[f"cells_{name}"] = round(time.perf_counter() - start, 3)
            counts[name] = sum(r.triangles for r in cells)
            shares[name] = [round(r.triangles / max(counts[name], 1), 4) for r in cells]
        print(json.dumps({"metric": "triangle enumeration, all graphs", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times,
                          "sf": SF_DIR.rsplit("sf", 1)[-1], "stop": stopped, "triangles": counts, "shares_k8": shares}))
    finally:
        spark.stop()
        shutil.rmtree(where, ignore_errors=True)


if __name__ == "__main__":
    main()
