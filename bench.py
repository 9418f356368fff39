"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Every kind of run is warmed up on a few queries first, so no timing holds the start of the JVM or of Python workers. For the
trie's runs the cells filled by interval are counted apart, untimed, and given per second.
"""

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).parent))
os.environ.setdefault("OMP_NUM_THREADS", "2")
os.environ["PYTHONPATH"] = f"{Path(__file__).parent}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

from approxsub.operators import counting  # noqa: E402
from approxsub.sources import corpus  # noqa: E402
from approxsub.workloads import experiments, methods, relational  # noqa: E402

#: Percent of the role's queries, where it is not that of the labelling queries with twins.
ABLATION_DNA = 0.05


def headline(spark, d):
    """``(name, run, cells)``: ``cells`` counts a run's filled cells, or is None."""
    # a table here is one file of one row group, so a scan alone would keep one core busy
    spread = lambda df: df.repartition(spark.sparkContext.defaultParallelism)
    held, counted = {}, {}

    def count_cells(name, mode):
        if (name, mode) not in counted:
            counted[name, mode] = counting.stats(*of_role(name), "trie", cap=3, mode=mode).first()["cells"]
        return counted[name, mode]

    def of_role(name, percent=None):
        if name not in held:
            held[name] = spread(corpus.strings(spark, d, name)).persist()
            held[name].count()
        return held[name], corpus.queries(spark, d, name, experiments.RATE[name] if percent is None else percent)

    def label(name, method, mode):
        # the bit planes do the same work by other means: the trie's cells are theirs
        cells = (lambda: count_cells(name, mode)) if method in ("trie", "bits") else None
        return f"label_{mode}_{name}_{method}", lambda: counting.count(*of_role(name), method, cap=3, mode=mode), cells

    for name in corpus.ROLES:
        of_role(name)
    for method in counting.METHODS:
        few = corpus.queries(spark, d, "biblio", 1.0)
        counting.count(held["biblio"], few, method, cap=3).count()
    for method in ("trie", "bits"):
        yield label("ency", method, "base")
        yield label("ency", method, "prefix")
    for name in ("film", "biblio", "dna"):
        for method in ("trie", "sorted", "bits"):
            yield label(name, method, "prefix")
    for method in ("piece", "gram"):
        yield label("biblio", method, "base")
    for name, percent in (("biblio", None), ("dna", ABLATION_DNA)):
        for method in ("nested", "share_only", "prune_only", "trie"):
            yield f"ablation_{name}_{method}", lambda r=name, p=percent, m=method: counting.stats(*of_role(r, p), m, cap=3, mode="prefix"), None
    yield "dataset_stats", lambda: methods.QUERIES["wk_dataset_stats"](spark, d), None
    yield "search", lambda: relational.QUERIES["wk_search"](spark, d), None
    yield "packed_biblio", lambda: experiments.trials(spark, {"biblio": experiments.instances(spark, d, "biblio")}, [experiments.Job((), "biblio", "rnn_packed")]), None


def main():
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took, rate = {}, {}
    for name, make, cells in headline(spark, d):
        began = time.perf_counter()
        try:
            made = make()
            if hasattr(made, "write"):
                made.write.format("noop").mode("overwrite").save()
            took[name] = round(time.perf_counter() - began, 3)
            if cells:
                rate[name] = round(cells() / took[name])
            print(f"{name} {took[name]} {rate.get(name, '')}", file=sys.stderr, flush=True)
        except Exception as e:  # a failed query is reported, the others still run
            took[name] = None
            print(f"{name}: {str(e)[:300]}", file=sys.stderr)
    total = round(sum(v for v in took.values() if v is not None), 3)
    print(json.dumps({"metric": "headline queries, wall seconds", "value": total, "unit": "sec", "queries": took, "cells_per_second": rate, "sf": Path(d).name}))


if __name__ == "__main__":
    main()
