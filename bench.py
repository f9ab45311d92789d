"""Headline queries, timed: prints one JSON line.

``BENCH_SF_DIR`` (tables, default sf0.1) and ``BENCH_CPUS`` (threads, default 8) choose where and how.
Layouts, cores and pruning are made once a graph and timed apart, as solving and repair are what repeats.
``BENCH_FULL=1`` tunes quota and bucket width on one source by the cost model before measuring on another one, and adds
sweeps over quotas and parts, and scaling over cores, which runs this file again with fewer threads.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

from pyspark.sql import SparkSession

from quotapath import WeightedGraph, workloads
from quotapath.operators import baselines, extract, layout, metrics, prune, quota
from quotapath.plans import pipeline
from quotapath.plans.stages import Stages
from quotapath.sources import generators

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Vertices of generated graphs as a power of two: of the headline, of the scaling runs, and of weak scaling on one core.
SCALE, STRONG, WEAK = 14, 13, 10
GRAPHS = ("custpart", "rmat1", "rmat2")
#: (quota, bucket width) as BENCH_FULL tuned them on 8 threads at sf0.1.
TUNED = {"custpart": (1 << 14, 64), "rmat1": (1 << 12, 64), "rmat2": (1 << 12, 64)}
FULL = bool(os.environ.get("BENCH_FULL"))


def session() -> SparkSession:
    s = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def generated(spark: SparkSession, scale: int, kind: int) -> WeightedGraph:
    return WeightedGraph.from_edges(generators.rmat(spark, scale, kind), validate=False, name=f"rmat{kind}").stored(Stages(spark, "rmat"), check=True)


def scaling(spark: SparkSession) -> dict:
    """Both methods on a fixed graph, and on one that grows with the cores."""
    cores, out = int(CPUS), {}
    for name, g in (("strong", generated(spark, STRONG, 2)), ("weak", generated(spark, WEAK + cores.bit_length() - 1, 1))):
        plan, (warm, s) = layout.build(g, cores), g.sample_sources(2)
        for method, solve in (("quota", lambda x, g=g, plan=plan: quota.sssp(g, x, quota=1 << 12, layout=plan)), ("delta", lambda x, g=g: baselines.delta_stepping(g, x, 32))):
            if method == "quota":
                solve(warm)
            r = solve(s)
            out[f"{name}_{method}"] = {"cores": cores, "seconds": round(r.metrics.seconds, 3), "syncs": r.metrics.syncs, "overhead": round(metrics.overhead(r), 4), "teps": round(metrics.teps(g, r.metrics.seconds))}
    return out


def main() -> None:
    spark = session()
    if os.environ.get("BENCH_SCALING"):
        print(json.dumps(scaling(spark)))
        return
    seconds: dict[str, float] = {}
    trends: dict[str, dict] = {}

    def timed(name, make):
        began = time.time()
        out = make()
        seconds[name] = round(time.time() - began, 3)
        return out

    def solved(name, r):
        work = metrics.overhead(r)
        trends[name] = {"seconds": round(r.metrics.seconds, 3), "relaxations": r.metrics.relaxations, "skipped": r.metrics.skipped, "overhead": round(work, 4), "syncs": r.metrics.syncs, "teps": round(metrics.teps(r.graph, r.metrics.seconds))}
        return r

    def run(name, make):
        return solved(name, timed(name, make))

    parts = int(CPUS)
    for name in GRAPHS:
        g = timed(f"edges_{name}", lambda name=name: generated(spark, SCALE, int(name[-1])) if name.startswith("rmat") else workloads.graph(spark, SF, name).stored(Stages(spark, name), check=True))
        tuned, s = g.sample_sources(2)
        edges = g.edges.count()
        plan = timed(f"layout_{name}", lambda g=g: layout.build(g, parts))
        made = timed(f"core_{name}", lambda g=g: extract.prepare(g, 48, parts=parts))
        q, d = TUNED[name]
        if FULL:  # an exchange counts as much as a fortieth of the edges: as much work as the parts do in the time of one
            cost = {"objective": "model", "alpha": edges / 40, "beta": 1.0}
            q, quotas = pipeline.search_quota(g, tuned, (1 << 10, 1 << 12, 1 << 14), parts=parts, **cost)
            d, widths = pipeline.search_delta(g, tuned, (16, 64), **cost)
            trends[f"tuned_{name}"] = {"quota": q, "delta": d, "quota_runs": [[r["value"], r["relaxations"], r["syncs"]] for r in quotas], "delta_runs": [[r["value"], r["relaxations"], r["syncs"]] for r in widths]}
        a = run(f"quota_{name}", lambda: quota.sssp(g, s, quota=q, layout=plan))
        b = run(f"delta_{name}", lambda: baselines.delta_stepping(g, s, d))
        run(f"chaotic_{name}", lambda: baselines.chaotic(g, s))
        alone = run(f"sequential_{name}", lambda: quota.sssp(g, s, quota=None, parts=1))
        local = timed(f"dijkstra_local_{name}", lambda: baselines.dijkstra_local(g, s))
        core = run(f"quota_extract_{name}", lambda: extract.sssp(g, s, 48, quota=q, prepared=made))
        pruned = timed(f"prune_{name}", lambda: prune.run(g, s))
        less = layout.build(pruned.graph, parts)
        c = run(f"quota_pruned_{name}", lambda: quota.sssp(pruned.graph, s, quota=q, layout=less))
        passed = [metrics.pull_rate(extract.core(x, 48)[1], a.dist).first().asDict() for x in (g, pruned.graph)]
        trends[f"pruned_{name}"] = {"share": round(pruned.stats["share"], 4), "core_ratio": round(metrics.core_ratio(g, 48).selectExpr("light / edges").first()[0], 4), "pull_before": passed[0], "pull_after": passed[1]}
        t = a.metrics.seconds
        trends[f"speedups_{name}"] = {
            "quota_over_delta": round(b.metrics.seconds / t, 2),
            "quota_over_one_part": round(alone.metrics.seconds / t, 2),
            "quota_over_dijkstra_local": round(seconds[f"dijkstra_local_{name}"] / t, 2),
            "extract_over_quota": round(t / core.metrics.seconds, 2),
            "pruned_over_quota": round(t / c.metrics.seconds, 2),
            "exchanges_delta_over_quota": round(b.metrics.syncs / a.metrics.syncs, 2),
            "same_distances": a.dist.exceptAll(core.dist).isEmpty() and a.dist.exceptAll(c.dist).isEmpty() and a.dist.select("id", "dist").exceptAll(local.dist.select("id", "dist")).isEmpty(),
        }
        if name == "custpart":
            some = g.sample_sources(12)[4:]
            many = run("multi_8_custpart", lambda: quota.multi(g, some, quota=q, layout=plan))
            each = [quota.sssp(g, x, quota=q, layout=plan) for x in some[:3]]
            trends["mean_of_sources"] = {"teps": round(metrics.mean_teps([a, *each])), "batched_seconds_a_source": round(many.metrics.seconds / len(some), 3)}
            shares = pipeline.run(g, some[:2], ("prune",), parts=parts, quota=q)
            trends["engine_share_1"], trends["engine_share_1024"] = ({k: round(v, 4) for k, v in shares.shares(n).items()} for n in (1, 1024))
            left = metrics.excess(a)
            trends["cost_model"] = {"predicted": round(pipeline.predicted_time(edges, left, q, parts, 3e-7, 0.04, 3e-7), 3), "measured": round(t, 3)}

    if FULL:
        for k in range(8, 17, 2):
            solved(f"sweep_quota_2^{k}", quota.sssp(g, s, quota=1 << k, layout=plan))
        for w in (8, 32, 128):
            solved(f"sweep_delta_{w}", baselines.delta_stepping(g, s, w))
        for p in (1, 2, 4, 8):
            solved(f"strong_parts_{p}", quota.sssp(g, s, quota=1 << 14, parts=p))
        for pull in (True, False):
            solved(f"pull_{pull}", extract.sssp(g, s, 48, pull_test=pull, prepared=made, quota=q))
    spark.stop()
    rows = []
    for cores in [c for c in (1, 2, 4, 8) if c <= parts and FULL]:
        got = subprocess.run([sys.executable, __file__], env=os.environ | {"BENCH_SCALING": "1", "BENCH_CPUS": str(cores)}, capture_output=True, text=True, timeout=600, check=False)
        try:
            rows += [{"run": k, **v} for k, v in json.loads(got.stdout.strip().splitlines()[-1]).items()]
        except (IndexError, ValueError):
            rows.append({"cores": cores, "error": got.stderr[-200:]})
    if rows:
        trends["scaling"] = rows
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF.rstrip("/").rsplit("/", 1)[-1], "trends": trends}))
    sys.stdout.flush()


if __name__ == "__main__":
    main()
