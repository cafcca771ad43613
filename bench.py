"""Times the headline queries and both training methods on stored tables; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, os.environ.get("PYTHONPATH", "")])

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from disttrain.plans import registry, workloads  # noqa: E402
from disttrain.sources import corpus  # noqa: E402

QUERIES = ["sentence_stats", "ngram_counts_documents", "ngram_counts_documents_order5", "ngram_pruned_documents_20", "ngram_counts_lineitem", "ngram_usage_documents", "lm_arcs_documents", "lm_states_lineitem", "tag_dictionary_text", "majority_tag_accuracy", "benchmark_overlap", "merged_domain_ngrams", "em_trace_roles", "vem_bound_trace", "fast_tag_events"]
TAGS = [f"t{i:02d}" for i in range(17)]


def measured(items: int, ngrams: int, em: float, dist: float) -> dict:
    return {
        "tokens": items,
        "ngrams": ngrams,
        "compression": round(items / ngrams, 2),
        "em_seconds_per_iteration": round(em, 3),
        "distribution_seconds_per_iteration": round(dist, 3),
        "speed_up": round(em / dist, 2),
        "em_words_per_second": round(items / em),
        "distribution_ngrams_per_second": round(ngrams / dist),
    }


def symbols(name: str, copies: int):
    """Both trainings on a symbol corpus, its sequences repeated: the distribution's iterations should not feel the copies."""

    def run(spark: SparkSession, sf_dir: str) -> dict:
        s = corpus.CORPORA[name](spark, sf_dir).withColumn("copy", F.explode(F.expr(f"sequence(1, {copies})")))
        c = workloads.compare(spark, s, TAGS, 5, 3 * copies, 3)
        return measured(c["tokens"], c["ngrams"], c["em_seconds"], c["vem_seconds"])

    return run


def text(spark: SparkSession, sf_dir: str) -> dict:
    """Both trainings on text with the cutoff that goes with its size."""
    log = workloads.train_text(spark, sf_dir, workloads.CUTOFFS.get(os.path.basename(sf_dir), 20), iters=3, score=False)
    both = {m: sorted(r["seconds"] for r in log if r["method"] == m)[1] for m in ("sentences", "distribution")}
    return measured(log[0]["train_words"], log[0]["ngrams"], both["sentences"], both["distribution"])


PARTS = {"lineitem": symbols("lineitem", 1), "documents": text, "lineitem_x10": symbols("lineitem", 10), "events": symbols("events", 1)}
SECONDS = 120


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1").rstrip("/")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    seconds = {}
    registry.queries()["sentence_stats"](spark, sf_dir).write.format("noop").mode("overwrite").save()
    for name in QUERIES:
        began = time.time()
        registry.queries()[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    training, skipped = {}, []
    began = time.time()
    for name, run in PARTS.items():
        # A part that would begin late is named in the output instead of run.
        if time.time() - began > SECONDS:
            skipped.append(name)
        else:
            training[name] = run(spark, sf_dir)
    for name, m in training.items():
        seconds[f"em_iteration_{name}"], seconds[f"distribution_iteration_{name}"] = m["em_seconds_per_iteration"], m["distribution_seconds_per_iteration"]
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "training": training, "skipped": skipped, "sf": os.path.basename(sf_dir)}))
    spark.stop()


if __name__ == "__main__":
    main()
