"""Headline queries on local[$BENCH_CPUS] over $BENCH_SF_DIR; prints one JSON line.

``queries``: seconds of each method on each workload, the faster of $BENCH_REPEATS runs after a warm-up of every method that isn't
counted; ``value`` is their sum.  ``measures``: counters and phases of those runs.  ``ratios``: the three baselines' seconds over the
proposed method's.  ``figures``: time, copies and eliminated share over sizes and over k and N ($BENCH_FIGURES=0 leaves them out; none is begun after
$BENCH_SECONDS).
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, os.environ.get("PYTHONPATH", "")])

from lofspark.plans.search import Search, dual_safe, early_finish, elimination, single_node, three_step  # noqa: E402
from lofspark.sources import workloads as W  # noqa: E402

METHODS = {
    "threestep": lambda p, k, n, b: three_step(p, k, target_rows=b, n=n),
    "early": lambda p, k, n, b: early_finish(p, k, target_rows=b, n=n),
    "single": lambda p, k, n, b: single_node(p, k, n),
    "dualsafe": lambda p, k, n, b: dual_safe(p, k, n, target_rows=b),
    "corr": lambda p, k, n, b: dual_safe(p, k, n, target_rows=b, correlation=True),
}


def timed(points: DataFrame, method: str, k: int, n: int, box: int) -> tuple[float, list, Search]:
    began = time.perf_counter()
    found = METHODS[method](points, k, n, box)
    answer = [tuple(r) for r in found.top(n, 6).select("rank", "id", F.round("lof", 6)).orderBy("rank").collect()]
    return time.perf_counter() - began, answer, found


def measured(found: Search, rows: int) -> dict:
    c = elimination(found.core).first()
    return {
        "rows": rows,
        "boxes": found.plan.size,
        "eliminated": round(c["eliminated_share"], 4),
        "replicas_per_point": round((found.replicas.count() if found.replicas is not None else 0) / rows, 4),
        "searched": c["searched"],
        "distances": c["distances"],
        "shuffled_mb": round(sum(m or 0 for _, _, m in found.phases) / 1e6, 1),
        "phases": {p: round(s, 2) for p, s, _ in found.phases},
    }


def compare(points: DataFrame, rows: int, methods: list[str], k: int = 6, n: int = 10, box: int | None = None, repeats: int = 1) -> dict[str, tuple[float, dict]]:
    """Seconds and measures of each method; all must give the same answer."""
    box = box or max(2_500, rows // 16)
    out, answers = {}, {}
    for name in methods:
        best = None
        for _ in range(repeats):
            seconds, answers[name], found = timed(points, name, k, n, box)
            if best is None or seconds < best[0]:
                best = (round(seconds, 3), measured(found, rows))
            found.release()
        out[name] = best
    if len(set(map(str, answers.values()))) != 1:
        raise AssertionError(f"answers differ: {answers}")
    return out


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    repeats = int(os.environ.get("BENCH_REPEATS", "1"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    measures: dict[str, dict] = {}
    ratios: dict[str, dict] = {}

    def points_of(w: W.Workload) -> tuple[DataFrame, int]:
        points = w.points(spark, sf_dir).cache()
        return points, points.count()

    began = time.perf_counter()
    warm, n = points_of(W.first_days(3))
    compare(warm, n, list(METHODS), box=1_000)  # starts workers and compiles code
    warm.unpersist()
    for w in [x for x in (W.BLOCKS, W.EVENTS, W.SEGMENTS, W.DOCUMENTS) if x.name in os.environ.get("BENCH_ONLY", x.name).split(",")]:
        points, n = points_of(w)
        got = compare(points, n, ["threestep", "early", "single", "dualsafe", *(["corr"] if w.dims > 2 else [])], repeats=repeats)
        for name, (s, m) in got.items():
            seconds[f"{w.name}_{name}"], measures[f"{w.name}_{name}"] = s, m
        for own in ("dualsafe", "corr"):
            if own in got:
                ratios[f"{w.name}_{own}"] = {base: round(got[base][0] / got[own][0], 2) for base in ("threestep", "early", "single")}
        points.unpersist()
    figures: dict[str, dict] = {}
    if os.environ.get("BENCH_FIGURES", "1") != "0":
        short = lambda got: {m: {"s": s, **{x: c[x] for x in ("eliminated", "replicas_per_point", "searched", "shuffled_mb")}} for m, (s, c) in got.items()}
        three = ["threestep", "early", "dualsafe"]
        plan = [(f"size_{w.name}", w, {"box": 12_500}) for w in (W.first_days(3), W.HALF)]
        plan += [("k_30", W.BLOCKS, {"k": 30}), ("n_10000", W.BLOCKS, {"n": 10_000}), ("k_1", W.BLOCKS, {"k": 1}), ("size_replica", W.REPLICA, {"box": 12_500})]
        for name, w, more in plan:
            if time.perf_counter() - began > float(os.environ.get("BENCH_SECONDS", "420")):
                figures[name] = {"left_out": "time"}
                continue
            points, n = points_of(w)
            figures[name] = short(compare(points, n, three, **more))
            points.unpersist()
    print(json.dumps({"metric": "lof_topn_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")), "ratios": ratios, "figures": figures, "measures": measures}))


if __name__ == "__main__":
    main()
