"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.path.dirname(os.path.abspath(__file__)) + os.pathsep + os.environ.get("PYTHONPATH", "")

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession

    from quadlets.operators import baselines, prob
    from quadlets.operators import enumerate as en
    from quadlets.plans import counts
    from quadlets.sources.recipes import BIPARTITE, graph

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", str(3 * int(CPUS))).config("spark.driver.memory", "16g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    rates: dict[str, float] = {}

    def timed(name: str, run):
        began = time.time()
        out = run()
        took[name] = round(time.time() - began, 3)
        return out

    def total(df) -> int:
        return sum(r.n for r in df.collect())

    loaded = {}
    for name in ("co_supply48", "co_supply45", "co_event10", "doc_lines", "supp_part48", "web_links"):
        loaded[name] = graph(spark, SF, name).persist()
        timed(f"graph_{name}", loaded[name].count)
    total(en.graphlets(loaded["co_supply48"], 4, emit="counts"))  # starts the Python workers
    for name in loaded:
        how = "hash" if name in BIPARTITE else "mod"
        n = timed(f"quads_{name}", lambda: total(en.graphlets(loaded[name], 6, emit="counts", coloring=how)))
        rates[name] = round(n / took[f"quads_{name}"])
    timed("k4_doc_lines", lambda: total(en.cliques(loaded["doc_lines"], 4, 6, "counts")))
    timed("closed_form_co_event10", lambda: counts.closed_form(loaded["co_event10"]).collect())
    timed("group_raw_co_supply48", lambda: baselines.group_partition(loaded["co_supply48"], 6).count())
    timed("group_matcher_k4_doc_lines", lambda: baselines.group_partition(loaded["doc_lines"], 6, "matcher", pattern="k4").count())
    timed("one_type_at_a_time_co_supply45", lambda: total(baselines.one_type_at_a_time(loaded["co_supply45"], 6)))
    p = prob.assign(loaded["co_supply45"]).persist()
    p.count()
    for g in (100, 500):
        timed(f"prob_pruned_g{g // 10}_co_supply45", lambda: total(prob.run(p, g, "pruned", 6)))
    timed("prob_postfilter_co_supply45", lambda: total(prob.post_filter(p, 500, 6)))
    print(json.dumps({"metric": "seconds of all headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "graphlets_per_second": rates, "sf": SF, "cpus": int(CPUS)}))
    spark.stop()


if __name__ == "__main__":
    main()
