"""Headline queries and the four phases of two audits; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from leakscope import queries as own
from leakscope.plans import experiments

QUERIES = ("q_attribute_edges", "q_graph_stats", "q_rates", "q_jaccard_pairs", "q_hamming_rate", "q_select_relevant", "q_quota", "q_transitions", "q_discrimination", "q_walks_short", "q_walks_weighted", "q_cosine_rank", "q_auc", "q_naive_bayes")


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    own.load()
    seconds: dict[str, float] = {}
    for name in QUERIES:
        began = time.perf_counter()
        own.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    measures: dict[str, dict] = {}
    for name, audit in (("political", experiments.political), ("language", experiments.language)):
        report = audit(spark, sf_dir)
        for phase, s in report.seconds.items():
            seconds[f"{name}:{phase}"] = round(s, 3)
        measures[name] = {k: (round(v, 4) if isinstance(v, float) else v) for k, v in report.measures.items()}
        # words of the corpus times passes over them, and words walked, a second
        measures[name]["trained_words_a_second"] = round(report.measures["words"] * experiments.SMALL["epochs"] / report.seconds["embedding"])
        measures[name]["walked_words_a_second"] = round(report.measures["words"] / report.seconds["random walk"])
    print(json.dumps({"metric": "total seconds of headline queries and audit phases", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "measures": measures, "sf": os.path.basename(sf_dir)}))


if __name__ == "__main__":
    main()
