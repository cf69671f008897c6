"""Times the headline queries and prints one JSON line. BENCH_SF_DIR and BENCH_CPUS choose tables and cores."""

import json
import os
import sys
import time
from fractions import Fraction

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, os.environ.get("PYTHONPATH", "")])

from nearset.operators import baselines, compare, miner, textprep  # noqa: E402
from nearset.plans.workloads import Q, seq_of  # noqa: E402
from nearset.sources.tables import load  # noqa: E402
from pyspark.sql import SparkSession  # noqa: E402


def cases() -> dict:
    """The reference's kind of run (one long text, thresholds as far as the alphabet allows), and the queries around it."""

    def mine(table, min_sup, c, m):
        return lambda spark, sf: miner.mine_cohesive(seq_of(spark, sf, table), min_sup, c, m)

    def corpus(spark, sf):
        """About twice the reference's text, stemmed, at its largest size and least support: the smaller tables' documents."""
        docs = load(spark, os.path.join(os.path.dirname(sf.rstrip("/")), "sf0.01"), "documents").where("lang = 'en'")
        return miner.mine_cohesive(textprep.corpus_sequence(docs, stems=True), 5, Fraction(1, 20), 5)

    return {
        "mine_documents_m2": mine("documents", 1000, Fraction(1, 10), 2),
        "mine_documents_m3": mine("documents", 1000, Fraction(1, 2), 3),
        "mine_events_m5": mine("events_type", 1, Fraction(11, 20), 5),
        "mine_brands_m2": mine("lineitem_brand", 1, Fraction(7, 50), 2),
        "mine_window_freq": lambda spark, sf: baselines.mine_windows(seq_of(spark, sf, "documents"), "window_freq", 15, 5000, 2),
        "mine_weighted_freq": lambda spark, sf: baselines.mine_windows(seq_of(spark, sf, "documents"), "weighted_freq", 15, 150, 2),
        "mine_corpus_m5": corpus,
        "corpus_stats": Q["corpus_stats"],
        "item_support": Q["item_support"],
        "cohesion_triples": Q["cohesion_triples"],
    }


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()
    only = sys.argv[1:]
    seconds = {}
    for name, f in cases().items():
        if only and name not in only:
            continue
        began = time.time()
        compare.timed(lambda f=f: f(spark, sf))
        seconds[name] = round(time.time() - began, 2)
        print(name, seconds[name], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf.rstrip("/"))}))


if __name__ == "__main__":
    main()
