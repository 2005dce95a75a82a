"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one line of JSON.

Each query runs once unmeasured, so that code is compiled, and then once measured, to a sink that
keeps nothing. Accuracy and counters stand beside the times, and the stream length over the seconds.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tallystream.operators import chernoff_items, exact, itemsets, lossy_items, measures
from tallystream.sources import baskets, streams
from tallystream.sources.arrivals import cut

S_ITEMS, S_SETS, DELTA = 0.001, 0.01, 0.1


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName("bench")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.ui.enabled", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    zipf = cut(streams.zipf(spark, sf_dir, 1.0))
    words = cut(streams.words(spark, sf_dir))
    sentences = cut(baskets.sentences(spark, sf_dir).select("seq", "items"))
    n_zipf, n_words, n_sets = zipf.count(), words.count(), sentences.count()
    eps = S_ITEMS / 10
    runs = {
        "chernoff_items_segmented_zipf": lambda: chernoff_items.chernoff_items(zipf, S_ITEMS, DELTA, total=n_zipf),
        "chernoff_items_scheduled_zipf": lambda: chernoff_items.chernoff_items(zipf, S_ITEMS, DELTA, "scheduled", total=n_zipf),
        "lossy_items_zipf": lambda: lossy_items.lossy_items(zipf, S_ITEMS, eps, n_zipf),
        "sticky_items_zipf": lambda: lossy_items.sticky_items(zipf, S_ITEMS, eps, DELTA, total=n_zipf),
        "chernoff_items_segmented_words": lambda: chernoff_items.chernoff_items(words, S_ITEMS, DELTA, total=n_words),
        "chernoff_items_sharded_words": lambda: chernoff_items.chernoff_items(words, S_ITEMS, DELTA, "sharded", total=n_words),
        "lossy_items_words": lambda: lossy_items.lossy_items(words, S_ITEMS, eps, n_words),
        "exact_items_words": lambda: exact.exact_items(words, S_ITEMS, n_words),
        "exact_itemsets_sentences": lambda: exact.exact_itemsets(sentences, S_SETS, 3, n_sets),
        "chernoff_itemsets_levelwise": lambda: itemsets.chernoff_itemsets(sentences, S_SETS, DELTA, max_len=3, total=n_sets),
        "chernoff_itemsets_arrow": lambda: itemsets.chernoff_itemsets(sentences, S_SETS, DELTA, max_len=3, local="arrow", total=n_sets),
        "batch_lossy_itemsets": lambda: itemsets.batch_lossy_itemsets(sentences, S_SETS, S_SETS / 10, 50_000, 3, total=n_sets),
    }
    took: dict[str, float] = {}
    for name, make in runs.items():
        make().write.format("noop").mode("overwrite").save()
        start = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - start, 3)
        print(name, took[name], file=sys.stderr, flush=True)

    truth = cut(runs["exact_itemsets_sentences"]())
    accuracy = {}
    for name in ("chernoff_itemsets_arrow", "batch_lossy_itemsets"):
        a = measures.accuracy(truth, runs[name](), "items").first()
        accuracy[name] = {"recall": a.recall, "precision": a.precision}
    pools = itemsets.segment_itemsets(sentences, S_SETS, DELTA, max_len=3, local="arrow", total=n_sets)
    counters = {
        "chernoff_itemsets": pools.agg(F.count_distinct("items")).first()[0],
        "batch_lossy_itemsets": itemsets.batch_lossy_entries(sentences, S_SETS, S_SETS / 10, 50, 3, n_sets).count(),
    }
    print(
        json.dumps(
            {
                "metric": "seconds of all headline queries",
                "value": round(sum(took.values()), 3),
                "unit": "sec",
                "queries": took,
                "sf": os.path.basename(sf_dir.rstrip("/")),
                "baskets_per_second": round(n_sets / took["chernoff_itemsets_arrow"]),
                "arrivals_per_second": round(n_zipf / took["chernoff_items_segmented_zipf"]),
                "accuracy": accuracy,
                "counters": counters,
            }
        )
    )
    spark.stop()


if __name__ == "__main__":
    main()
