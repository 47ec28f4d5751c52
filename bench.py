"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Per view: load, full sweep, singleton skip, contraction and write are timed apart, so that
ratios can be set beside the published ones; these come first, and ``value`` is their sum.  Then the rivals
are timed on a small and a larger view, and both variations at two smaller sizes, with peaks of heap and the
bytes of ids on nodes and on edges; ``all_timings`` is the sum of everything.  $BENCH_RUNS (1) repeats; with 3 or more the
smallest and largest are dropped and the rest averaged.  Once $BENCH_BUDGET_S (900) has passed, what
is not yet timed is left out and named under "skipped"; a sum that lacks a part is null.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))


def trimmed_mean(times: list[float]) -> float:
    kept = sorted(times)[1:-1] if len(times) >= 3 else times
    return sum(kept) / len(kept)


def resource_cost(seconds: float, cores: int, gigabytes: float) -> dict:
    """Core hours and memory hours of a run: our own measure beside the published ratios."""
    return {"core_hours": seconds * cores / 3600, "gb_hours": seconds * gigabytes / 3600}


def total(times: dict[str, float], skipped: list[str]) -> float | None:
    """The sum of all timings; none where something was left out, since it would look fast."""
    return None if skipped else round(sum(times.values()), 3)


def main() -> None:
    from blockfold.operators import baselines, measures, refine, summary
    from blockfold.operators.state import commit, shared_dir
    from blockfold.sources import views
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    d, cpus, runs = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_RUNS", "1"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.adaptive.enabled", "true").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    out: dict[str, float] = {}
    details: dict[str, dict] = {}
    skipped: list[str] = []
    until = time.perf_counter() + float(os.environ.get("BENCH_BUDGET_S", "900"))

    def timed(name, make):
        times = []
        for _ in range(runs):
            began = time.perf_counter()
            value = make()
            times.append(time.perf_counter() - began)
        out[name] = round(trimmed_mean(times), 3)
        return value

    over = lambda name: time.perf_counter() > until and (skipped.append(name) or True)

    def loops(view, g, mode, name):
        """Both variations on one graph: times, peaks of heap, and the ratios that the published ones are set beside."""
        measures.heap_peak(spark, reset=True)
        full = timed(f"full_{name}", lambda: refine.full_sweep(g, mode))
        peak_full = measures.heap_peak(spark)
        measures.heap_peak(spark, reset=True)
        skip = timed(f"skip_{name}", lambda: refine.skip_singletons(g, mode))
        return full, skip, {
            "rounds": len(full.rounds), "equal_history": [r["blocks"] for r in full.rounds] == [r["blocks"] for r in skip.rounds], "blocks": full.rounds[-1]["blocks"],
            "nodes": full.rounds[0]["visited"], "visited": [r["visited"] for r in skip.rounds], "visited_share": round(sum(r["visited"] for r in skip.rounds) / max(1, sum(r["visited"] for r in full.rounds)), 4),
            "skipped_by_round": [round(1 - r["visited"] / max(1, full.rounds[0]["visited"]), 4) for r in skip.rounds],
            "full_over_skip": round(out[f"full_{name}"] / out[f"skip_{name}"], 3), "heap_peak_mb": {"full": round(peak_full), "skip": round(measures.heap_peak(spark))},
            "full_s": [round(r["seconds"], 2) for r in full.rounds], "skip_s": [round(r["seconds"], 2) for r in skip.rounds],
        }

    refine.skip_singletons(views.graph(spark, d, "dialogue").committed(), "dual")  # untimed: code compiled, memory touched
    graphs = {}
    for view, modes in (("catalog", ("dual", "fw")), ("supply", ("dual",)), ("follower", ("dual",)), ("eventchain", ("fw",)), ("dialogue", ("dual", "fw"))):
        if over(view):
            continue
        g = graphs[view] = timed(f"load_{view}", lambda view=view: views.graph(spark, d, view).committed())
        for mode in modes:
            name = f"{mode}_{view}"
            if over(name):
                continue
            full, skip, details[name] = loops(view, g, mode, name)
            s = timed(f"contract_{name}", lambda skip=skip: summary.of(skip))
            timed(f"write_{name}", lambda s=s, name=name: summary.write(s, f"{shared_dir(spark)}/bench/{name}"))
            build = out[f"skip_{name}"] + out[f"contract_{name}"]
            details[name] |= {"load_write_over_build": round((out[f"load_{view}"] + out[f"write_{name}"]) / build, 3), **{k: round(v, 5) for k, v in resource_cost(build, int(cpus), 12).items()}}
    builds = total(out, skipped)
    for view in ("dialogue", "catalog"):  # the rivals, forward, beside full_fw and skip_fw
        rivals = {"mr_single": baselines.map_reduce_single, "mr_single_unsplit": lambda g: baselines.map_reduce_single(g, 1), "mr_cluster": baselines.map_reduce_cluster, "skew_balanced": baselines.skew_balanced}
        rivals |= {"edge_layout": lambda g: baselines.edge_resident(g, "dual")} if view == "catalog" else {"stable_skip": lambda g: baselines.stable_block_skip(g, "dual")}
        for name, f in rivals.items():
            if not over(f"{name}_{view}"):
                timed(f"{name}_{view}", lambda f=f, g=graphs[view]: f(g))
                ours = out[f"skip_{'dual' if name in ('edge_layout', 'stable_skip') else 'fw'}_{view}"]
                details.setdefault("over_skip", {})[f"{name}_{view}"] = round(out[f"{name}_{view}"] / ours, 3)
        if not over(f"duplicated_bytes_{view}"):
            edges = graphs[view].edges
            state, wide = refine.full_sweep(graphs[view], "dual", refine.Config(max_rounds=2)).state, F.struct(F.xxhash64("src", F.lit(0)).alias("hi"), F.xxhash64("src", F.lit(1)).alias("lo"))
            on_edges = commit(edges.select("*", *(wide.alias(c) for c in ("s0", "d0", "s1", "d1"))))
            details[f"duplicated_bytes_{view}"] = {"ids_on_nodes": measures.written_bytes(edges) + 2 * measures.written_bytes(state), "ids_on_edges": measures.written_bytes(on_edges)}
    for size in ("sf0.001", "sf0.01"):  # smaller sizes of the same views; the largest is timed above
        at = Path(d).parent / size
        for view, mode in (("supply", "dual"), ("eventchain", "fw")):
            if at.is_dir() and str(at) != d and not over(f"{view}_{size}"):
                details[f"{mode}_{view}_{size}"] = loops(view, views.graph(spark, str(at), view).committed(), mode, f"{mode}_{view}_{size}")[2]
    timed("graph_stats_catalog", lambda: commit(measures.graph_stats(*(lambda x: (x.nodes, x.edges))(views.graph(spark, d, "catalog")), "catalog")))
    print(json.dumps({"metric": "summary_builds", "value": builds, "unit": "sec", "all_timings": total(out, skipped), "queries": out, "sf": Path(d).name.removeprefix("sf"), "skipped": skipped, "details": details}))


if __name__ == "__main__":
    main()
