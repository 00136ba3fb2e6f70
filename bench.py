"""Headline queries, timed: prints one JSON line.

State is warm before a refresh is timed, as in the published figures; a time is the
mean over several changes, after one run that compiles the plans. Besides the seconds, the line carries the ratios that compare with them: speed-ups over
the affected-area and full baselines of this session, and the visited vertices
and vectors read that the method saves."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = sys.path[0] + ":" + os.environ.get("PYTHONPATH", "")


def main() -> None:
    from pyspark.sql import SparkSession

    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from deltainfer.plans import engine, full, fused, khop, measure, models, sampled
    from deltainfer.plans.workloads import delta_of, graph_of, new_graph, state_of

    times: dict[str, float] = {}
    ratios: dict[str, float] = {}

    def timed(name: str, *runs) -> None:
        """Mean over the scenarios, after one run that compiles the plans."""
        runs[0]().write.format("noop").mode("overwrite").save()
        begin = time.perf_counter()
        for run in runs:
            run().write.format("noop").mode("overwrite").save()
        times[name] = round((time.perf_counter() - begin) / len(runs), 3)
        print(name, times[name], file=sys.stderr, flush=True)

    def refresh(model, g, size, seeds, **options):
        st = state_of(spark, d, g, model)
        return [lambda c=delta_of(spark, d, g, size, s): engine.apply(st, c, **options).out for s in seeds]

    def affected(model, g, size, seeds):
        return [lambda c=delta_of(spark, d, g, size, s): khop.infer(graph_of(spark, d, g), c, model) for s in seeds]

    g, seeds = "order_part", (1, 2, 3)
    gcn, mean, sage = models.gcn(), models.gcn(agg="mean"), models.sage()
    timed("gcn_khop_100", *affected(gcn, g, 100, seeds))
    timed("gcn_khop_1", *affected(gcn, g, 1, seeds[:2]))
    timed("gcn_max_increment_100", *refresh(gcn, g, 100, seeds, prune="off"))
    timed("gcn_max_delta_100", *refresh(gcn, g, 100, seeds))
    timed("gcn_max_delta_1", *refresh(gcn, g, 1, seeds[:2]))
    timed("gcn_max_delta_500", *refresh(gcn, g, 500, seeds[:1]))
    timed("gcn_mean_delta_100", *refresh(mean, g, 100, seeds[:2]))
    timed("sage_khop_100", *affected(sage, g, 100, seeds[:1]))
    timed("sage_max_delta_100", *refresh(sage, g, 100, seeds[:1]))
    # five layers of the published width, on a graph that one machine holds
    gin, chain = models.gin(64), "dialog_chain"
    timed("gin64_khop_1", *affected(gin, chain, 1, seeds[:1]))
    timed("gin64_max_delta_1", *refresh(gin, chain, 1, seeds[:1]))
    new = new_graph(spark, d, g)
    timed("gcn_full", lambda: full.infer(new, gcn))
    timed("gcn_fused", lambda: fused.infer(new, gcn))
    timed("gcn_sampled", lambda: sampled.infer(new, gcn))

    graph, change = graph_of(spark, d, g), delta_of(spark, d, g, 100)
    result = engine.apply(state_of(spark, d, g, gcn), change, prune="message")
    cost = measure.khop_cost(graph, change, gcn)
    seen, whole = measure.visits(result).collect(), cost.collect()
    area = khop.affected(graph, change, 2).count()
    # visited vertices against the theoretically affected area, and against all that affected-area inference computes
    ratios["rnvv_pct"] = round(100 * (1 - result.trace.where("n_events > 0").select("v").distinct().count() / area), 1)
    ratios["visits_below_khop_pct"] = round(100 * (1 - sum(r.visited for r in seen) / sum(r.area for r in whole)), 1)
    ratios["rmc_pct"] = round(100 * (1 - sum(r.vectors for r in seen) / sum(r.vectors for r in whole)), 1)
    ratios["real_area_pct"] = round(100 * measure.changed_rows(result.state.out.join(result.out, "v", "left_semi"), result.out).count() / area, 1)
    for name, own, other in (
        ("speedup_vs_khop", "gcn_max_delta_100", "gcn_khop_100"), ("speedup_vs_khop_1", "gcn_max_delta_1", "gcn_khop_1"), ("speedup_sage_vs_khop", "sage_max_delta_100", "sage_khop_100"),
        ("speedup_mean_vs_khop", "gcn_mean_delta_100", "gcn_khop_100"), ("speedup_gin_vs_khop", "gin64_max_delta_1", "gin64_khop_1"),
        ("speedup_vs_sampled", "gcn_max_delta_100", "gcn_sampled"), ("speedup_vs_full", "gcn_max_delta_100", "gcn_full"), ("speedup_of_pruning", "gcn_max_delta_100", "gcn_max_increment_100"),
    ):
        ratios[name] = round(times[other] / times[own], 2)
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "ratios": ratios, "sf": os.path.basename(d.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
