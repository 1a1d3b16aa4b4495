"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one line of JSON. Times are medians of three runs but for builds."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path
from statistics import median

sys.path.insert(0, str(Path(__file__).resolve().parent))
SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")


def main() -> None:
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "4g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from series_pyramid import experiments
    from series_pyramid.baselines import direct, trees
    from series_pyramid.plans import box, columns, frontier, interact, lineagg, measures, raster, series
    from series_pyramid.plans.acceleration import TreeCache
    from series_pyramid.plans.columns import View
    from series_pyramid.sources.store import PlainStore, PyramidStore

    took, facts = {}, {}

    def timed(name, f, times=3):
        runs = []
        for _ in range(times):
            t = time.perf_counter()
            out = f()
            runs.append(time.perf_counter() - t)
        took[name] = round(median(runs), 3)
        return out

    def noop(df):
        df.write.format("noop").mode("overwrite").save()

    source = series.events(spark, SF).persist()
    n = source.count()
    store = timed("build_pyramid", lambda: PyramidStore.write(source), 1)
    info = frontier.info_of(store, "ev")
    view = View(0, "ev", 0, None, 1000)
    ask = lambda **more: frontier.query(store, view, info=info, **more)
    ask()
    answer = timed("pyramid", ask)
    exhaustive = timed("pyramid_noprune", lambda: ask(prune=False))
    threaded = timed("pyramid_two_threads", lambda: ask(threads=True, reach=1))
    placed = columns.place(source, [View(0, "ev", 0, n, 1000)])
    axis = raster.extremes(placed)
    timed("pyramid_drawn", lambda: noop(raster.pixels(frontier.to_frame(spark, view, ask()), axis)))
    timed("line_segments_direct", lambda: noop(lineagg.aggregate(placed)))
    timed("four_point_direct", lambda: noop(direct.four_point_direct(placed)))
    timed("four_point_join", lambda: noop(direct.four_point_join(placed)))
    timed("minmax_only", lambda: noop(direct.minmax_only(placed)))
    timed("average_wavelet_view", lambda: noop(trees.wavelet_view(source, 1000)))
    plain = PlainStore.write(source)
    plain_info = frontier.info_of(plain, "ev")
    plain_answer = timed("plain_pyramid", lambda: frontier.query(plain, view, info=plain_info))

    # Interactions, each three times in sessions that have seen the whole series (and, for pan and back, half of it).
    def session(step, *before):
        runs = []
        for _ in range(3):
            chart = interact.Session(store, "ev", 1000, cache=TreeCache())
            chart.answer()
            for earlier in before:
                earlier(chart)
            t = time.perf_counter()
            step(chart)
            runs.append(time.perf_counter() - t)
        return round(median(runs), 3)

    half = lambda c: c.zoom(n // 4, 3 * n // 4)
    took["zoom"] = session(half)
    took["pan"] = session(lambda c: c.pan(n // 20), half)
    took["resize"] = session(lambda c: c.resize(600))
    took["zoom_out_cached"] = session(lambda c: c.back(), half)
    nations = PyramidStore.write(series.nations(spark, SF), block=8)
    timed("box_all_nations", lambda: noop(box.select(nations, 0, 2500, 0, 20000)))

    facts["visited_pruned"], facts["visited_exhaustive"] = answer.visited, exhaustive.visited
    facts["pruning_ratio"] = round(1 - answer.visited / exhaustive.visited, 3)
    # Two numbers a row that the search moved, of the two numbers a sample.
    facts["reduction_ratio"] = measures.reduction(2 * answer.counters.rows, n)
    facts["reduction_ratio_plain"] = measures.reduction(2 * plain_answer.counters.rows, n)
    facts["rounds"], facts["rows_fetched"], facts["rows_two_threads"], facts["rows_plain"] = answer.counters.rounds, answer.counters.rows, threaded.counters.rows, plain_answer.counters.rows
    facts["bytes_pyramid"], facts["bytes_plain"] = experiments.stored_bytes(store), experiments.stored_bytes(plain)
    # Cache size against response, and ablation with speed-ups: short scripts; ``series_pyramid.experiments`` has the whole ones.
    facts["cache"] = [r.asDict() for r in experiments.cache_sweep(spark, store, "ev", 6, (0, 1_000_000, 3_000_000)).collect()]
    facts["ablation"] = [r.asDict() for r in experiments.ablation(spark, store, "ev", 4).collect()]
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "facts": facts, "sf": SF.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
