"""Experiments that measure time: ``python -m series_pyramid.experiments [SF_DIR] [cache|ablation|scaling|quality]...``"""

from __future__ import annotations

import sys
import time

from .plans import frontier, interact, measures, series
from .plans.acceleration import SETTINGS, TreeCache
from .plans.columns import View
from .sources.store import PyramidStore
from .workload import synthetic
from .workload.views import hybrid

BUDGETS = (0, 50_000, 200_000, 1_000_000, 3_000_000)


def play(chart, steps):
    """Seconds, visited nodes and rows moved of a session's steps."""
    began, nodes, rows = time.perf_counter(), 0, 0
    for name, *rest in steps:
        answer = getattr(chart, name)(*rest)
        nodes, rows = nodes + answer.visited, rows + answer.counters.rows
    return time.perf_counter() - began, nodes, rows


def cache_sweep(spark, store, series_id: str, count: int = 100, budgets=BUDGETS):
    """A script of mixed interactions by bytes of tree cache; no answer is kept."""
    out = []
    for budget in budgets:
        cache = TreeCache(budget)
        chart = interact.Session(store, series_id, 600, cache=cache, keep=False)
        took, _, rows = play(chart, hybrid(chart.info["n"], count))
        out.append((budget, rows, cache.hits, cache.misses, round(took, 3), round(took / count, 4)))
    return spark.createDataFrame(out, "budget bigint, rows bigint, hits bigint, misses bigint, seconds double, response double")


def ablation(spark, store, series_id: str, count: int = 50):
    """The same mixed interactions by ablation setting, and how much quicker each is than none of them."""
    out, first = [], None
    for name, on in SETTINGS.items():
        chart = interact.Session(store, series_id, 200, cache=TreeCache() if on["cache"] else None, prune=on["prune"], prefetch=on["prefetch"], merge=on["merge"])
        took, nodes, rows = play(chart, hybrid(chart.info["n"], count, seed=7))
        first = first or took
        out.append((name, nodes, rows, round(took, 3), round(measures.speedup(first, took), 3)))
    return spark.createDataFrame(out, "setting string, visited bigint, rows bigint, seconds double, speedup double")


def stored_bytes(store) -> int:
    path = store.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(store.path)
    return path.getFileSystem(store.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(path).getLength()


def scaling(spark, sf_dir, powers=range(10, 21, 2)):
    """Build time and bytes, and a view's time, rows and reduction, by length of a synthetic series."""
    out = []
    for k in powers:
        own = synthetic.build(spark, sf_dir, "quadratic", 1000, 1, k).persist()
        n = own.count()
        began = time.perf_counter()
        store = PyramidStore.write(own)
        built = time.perf_counter()
        info = frontier.info_of(store, "quadratic")
        asked = time.perf_counter()
        answer = frontier.query(store, View(0, "quadratic", 0, None, 600), info=info)
        done = time.perf_counter()
        out.append((n, round(built - began, 3), stored_bytes(store), round(done - asked, 3), answer.counters.rows, measures.reduction(2 * answer.counters.rows, n)))
        own.unpersist()
    return spark.createDataFrame(out, "n bigint, build_seconds double, bytes bigint, query_seconds double, rows bigint, reduction double")


def quality(spark, store, view: View):
    """When each level's answer was there, the part of the columns it knows, and the rows moved by then."""
    info, began, out = frontier.info_of(store, view.series_id), time.perf_counter(), []
    for answer in frontier.progressive(store, view, reach=1, info=info):
        out.append((answer.level, round(time.perf_counter() - began, 4), len(answer.ranges) / view.w, answer.counters.rows))
    return spark.createDataFrame(out, "level int, seconds double, known double, rows bigint")


def main(args: list[str]) -> None:
    from pyspark.sql import SparkSession

    sf = next((a for a in args if "/" in a), "/root/testdata/sf0.01")
    names = [a for a in args if "/" not in a] or ["cache", "ablation", "scaling", "quality"]
    spark = SparkSession.builder.getOrCreate()
    store = PyramidStore.write(series.events(spark, sf))
    runs = {"cache": lambda: cache_sweep(spark, store, "ev"), "ablation": lambda: ablation(spark, store, "ev"), "scaling": lambda: scaling(spark, sf), "quality": lambda: quality(spark, store, View(0, "ev", 0, None, 1000))}
    for name in names:
        print(name)
        runs[name]().show(100, False)


if __name__ == "__main__":
    main(sys.argv[1:])
