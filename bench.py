"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

Every strategy runs the default point (two words, ten answers, trees of up to
five) under OR and AND; tuple sets are built once beforehand and timed apart, as
the experiments do. Counters stand beside the seconds, since at this size a
query's time is mostly the latency of Spark's jobs."""

from __future__ import annotations

import json
import os
import time


def main() -> None:
    from pyspark.sql import SparkSession

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
             .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    from kwtrees import workloads as W
    from kwtrees.operators import search
    from kwtrees.plans import estimate as E
    from kwtrees.sources import files
    from kwtrees.sources.index import build_index

    seconds: dict[str, float] = {}
    counters: dict[str, dict] = {}

    def clock(name, run):
        began = time.perf_counter()
        out = run()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    clock("warm_up", lambda: W.flagship(spark, sf).collect())
    index = clock("index_build", lambda: build_index(W.TPCH.bind(spark, sf), files.scratch(spark), W.RELS, buckets=8))
    clock("index_lookup", lambda: index.scored("part", W.q_or()).count())
    plain = {k: v for k, v in search.STRATEGIES.items() if k not in ("single", "single_sym")}
    for label, preset, query, rels, strategies in (
        ("or_m5", "tpch", W.q_or(most=5), W.RELS, plain),
        ("or_m4_all", "tpch", W.q_or(most=4), W.RELS, search.STRATEGIES),
        ("and_m4", "tpch", W.q_and(most=4), W.RELS, plain),
        ("authors_and_m5", "biblio", W.q_suppliers(), ("supplier",), plain),
        ("notes_and_m3", "complaints", W.q_notes("and"), ("notes", "part"), plain),
    ):
        ctx = clock(f"{label}_sets", lambda: W.context(spark, sf, preset, query, rels))
        E.relation_rows(ctx.catalog)
        for name, strategy in strategies.items():
            result = clock(f"{label}_{name}", lambda: (lambda r: (r, r.rows.collect()))(strategy(ctx)))[0]
            counters[f"{label}_{name}"] = {k: v for k, v in result.counters.items() if isinstance(v, (int, float, str))}
    report = clock("estimate_quality", lambda: W.estimator_report(W.context(spark, sf, "tpch", W.q_or(most=4), W.RELS)).collect())
    ratios = sorted(r.qerror for r in report if r.qerror)
    total = round(sum(v for k, v in seconds.items() if k != "warm_up"), 3)
    print(json.dumps({"metric": "headline_total", "value": total, "unit": "sec", "queries": seconds, "sf": sf, "counters": counters, "qerror_median": ratios[len(ratios) // 2] if ratios else None}))
    spark.stop()


if __name__ == "__main__":
    main()
