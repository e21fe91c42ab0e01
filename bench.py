"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one line of JSON."""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from tidemine.baselines import miners
    from tidemine.functions.schedule import constant
    from tidemine.functions.storage import stored
    from tidemine.operators import firstpass, measures
    from tidemine.operators.lattice import likely_large
    from tidemine.plans.miner import mine
    from tidemine.sources.workloads import WORKLOADS

    seconds: dict[str, float] = {}
    measured: dict[str, dict] = {}
    tables = {}

    def timed(name, run):
        begin = time.time()
        out = run()
        seconds[name] = round(time.time() - begin, 2)
        return out

    for w in ("w1", "w3", "w4", "w7"):
        tables[w] = timed(f"baskets_{w}", lambda w=w: stored(WORKLOADS[w](spark, SF_DIR)))
    for w, s in (("w1", 0.01), ("w3", 0.02), ("w4", 0.0008), ("w7", 0.2)):
        b, own = tables[w], {}
        for mode in ("block", "segment"):
            r = timed(f"mine_{mode}_{w}", lambda b=b, s=s, mode=mode: (lambda x: (x, x.frequent.count()))(mine(b, s, mode)))
            own[mode] = {"large": r[1], "scans": round(r[0].scans, 3), "counted": round(r[0].counted, 3), "peak": r[0].itemsets_peak}
        level = timed(f"levelwise_{w}", lambda b=b, s=s: (lambda x: (x, x.frequent.count()))(miners.levelwise(b, s)))
        own["levelwise"] = {"large": level[1], "scans": level[0].scans, "allocated": level[0].itemsets_allocated}
        own["transactions"] = level[0].n
        own["transactions_per_second"] = round(level[0].n / seconds[f"mine_segment_{w}"])
        measured[w] = own | {"threshold": s}
    inter = timed("interleaved_w1", lambda: miners.interleaved(tables["w1"], 0.01))
    measured["w1"]["interleaved"] = {"scans": round(inter.scans, 3), "allocated": inter.itemsets_allocated}
    n = tables["w1"].count()
    snapshots = timed("trace_w1", lambda: stored(firstpass.trace(tables["w1"], constant(0.01), at=(n // 5, 2 * n // 5))))
    large = mine(tables["w1"], 0.01).frequent
    measured["convergence_w1"] = {
        "recall": {r.at_tx: round(r.recall, 4) for r in measures.recall_by_prefix(snapshots, large).collect()},
        "filtered": {r.at_tx: [round(r.recall, 4), round(r.size_share, 4)] for r in measures.recall_filtered(snapshots, large).collect()},
        "width": {r.at_tx: [round(r.mean_width, 6), round(r.median_width, 6)] for r in measures.width(likely_large(snapshots), ["at_tx"]).collect()},
        "eventually_small": {r.at_tx: round(r.share_small, 4) for r in measures.eventually_small(snapshots, large).collect()},
    }
    try:
        from tidemine.llm.queries import queries as llm
    except ImportError:
        llm = dict
    for name, query in llm().items():
        timed(name, lambda query=query: query(spark, SF_DIR).write.format("noop").mode("overwrite").save())
    print(json.dumps({"metric": "seconds over the headline queries", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1], "measures": measured}))


if __name__ == "__main__":
    main()
