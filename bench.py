"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from gapmine.functions import metrics
from gapmine.queries import mining, workloads
from gapmine.session import local_session


def planted(name: str, **options):
    """Seconds of the miner on a planted workload, and its NDCG@5."""

    def run(spark, sf_dir):
        found, truth, seconds, t_ms = workloads.run_setting(spark, sf_dir, name, **options)
        ndcg = metrics.ndcg(found.patterns, truth, 5).first()["ndcg"]
        return seconds, {"ndcg_at_5": round(ndcg, 4), "data_seconds": t_ms / 1000, "kept": [s["kept"] for s in found.stats], "theta": [s["theta"] for s in found.stats], "posting_rows": max(s["posting_rows"] for s in found.stats), "level_seconds": [round(s["seconds"], 2) for s in found.stats]}

    return run


def query(name: str):
    def run(spark, sf_dir):
        began = time.time()
        mining.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        return time.time() - began, None

    return run


HEADLINE = {
    "mine_pairs_events": query("mine_pairs_events"),
    "mine_triples_events": query("mine_triples_events"),
    "mine_quads_events": query("mine_quads_events"),
    "windows_postings": query("windows_postings"),
    "planted_s1": planted("s1"),
    "planted_s2_20ms": planted("s2_20"),
    "planted_s2_20ms_disjoint": planted("s2_20", match="disjoint"),
    "planted_s4": planted("s4"),
    "planted_s5": planted("s5"),
}


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = local_session(cpus, partitions=int(cpus) * 2 if cpus.isdigit() else 16)
    query("start_postings")(spark, sf_dir)
    seconds, details = {}, {}
    for name in sys.argv[1:] or HEADLINE:
        took, more = HEADLINE[name](spark, sf_dir)
        seconds[name] = round(took, 3)
        if more:
            details[name] = more
        spark.catalog.clearCache()
        print(name, seconds[name], more or "", file=sys.stderr, flush=True)
    print(json.dumps({"metric": "total seconds of headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")), "details": details}))


if __name__ == "__main__":
    main()
