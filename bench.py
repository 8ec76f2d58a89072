"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

Counters are timed in the process on fetched lists, the mean of ten runs, as step counts of cells are measured on a list
that is already there; the rest is wall clock of a whole query whose rows are counted.
"""

from __future__ import annotations

import json
import os
import time

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from areasearch import workloads
from areasearch.model import Query
from areasearch.operators import areas as A
from areasearch.operators import baselines as B
from areasearch.operators import counting as K
from areasearch.operators import index as I
from areasearch.operators import ranking as R
from areasearch.plans import planner
from areasearch.sources.posts import load_posts
from areasearch.sources.scratch import cut, fresh_path
from areasearch.workloads.measures import query_terms

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def timed(fn) -> float:
    start = time.perf_counter()
    fn()
    return round(time.perf_counter() - start, 4)


def counters(length: int, cells: int) -> dict[str, float]:
    """Milliseconds per counter on a sorted list of that many posts in that many cells, and looks of each."""
    cuts = np.sort(np.random.default_rng(length).integers(0, cells, length))
    out = {}
    for name, kernel in K.KERNELS.items():
        runs = []
        for _ in range(10):
            start = time.perf_counter()
            looks = kernel(cuts)[2]
            runs.append(time.perf_counter() - start)
        out[f"count_{name}_{length}_ms"] = round(1000 * sum(runs) / len(runs), 3)
        out[f"count_{name}_{length}_looks"] = looks
    return out


def curves(index) -> dict[str, list[float]]:
    """Lengths and cells of the stored lists of 50 words from rare to dense, and milliseconds and looks of each counter on
    them, the mean of ten runs."""
    words = query_terms(index)
    lists: dict[str, list] = {w: [] for w in words}
    for r in index.postings.where(F.col("term").isin(words)).select("term", "cell", "n").collect():
        lists[r.term].append((r.cell, r.n))
    arrays = sorted((np.repeat(*map(np.array, zip(*sorted(own)))) for own in lists.values()), key=len)
    out: dict[str, list[float]] = {"length": [len(a) for a in arrays], "cells": [len(np.unique(a)) for a in arrays]}
    for name, kernel in K.KERNELS.items():
        out[f"{name}_ms"], out[f"{name}_looks"] = [], []
        for a in arrays:
            start = time.perf_counter()
            for _ in range(10):
                looks = kernel(a)[2]
            out[f"{name}_ms"].append(round(100 * (time.perf_counter() - start), 3))
            out[f"{name}_looks"].append(looks)
    return out


def main() -> None:
    builder = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
    spark = builder.config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    times: dict[str, float] = {}
    posts = cut(load_posts(spark, SF_DIR, "O"), "posts")
    path = fresh_path(spark, "index")
    times["index_build"] = timed(lambda: I.write_index(I.build_index(posts, keep=True), path))
    index = I.read_index(spark, path)
    for name, words in (("rare", ("brand17", "nation3", "red")), ("one", ("brand17",)), ("two", ("red", "widget")), ("dense", ("small",))):
        q = Query(words)
        planner.search(q, posts, index).count()
        times[f"search_index_{name}"] = timed(lambda q=q: planner.search(q, posts, index).collect())
        times[f"search_scan_{name}"] = timed(lambda q=q: planner.search(q, posts).collect())
        times[f"naive_cells_{name}"] = timed(lambda q=q: B.naive_cells(posts, q).collect())
        times[f"naive_search_{name}"] = timed(lambda q=q: A.ranked_cells(R.cells_of(B.naive_cells(posts, q), I.cell_counts(posts)), q).collect())
    for method in ("merge", "skip", "group"):
        from areasearch.operators.retrieve import intersect_terms

        times[f"intersect_{method}"] = timed(lambda m=method: intersect_terms(index, ("brand17", "nation3"), m).count())
    for name in ("search_cells", "search_areas", "score_bt", "w1_event_precision", "w2_location_precision", "w8_counts"):
        times[name] = timed(lambda n=name: workloads.queries()[n](spark, SF_DIR).count())
    e = load_posts(spark, SF_DIR, "E")
    times["areas_two_steps"] = timed(lambda: A.search_areas(e, Query(("purchase",))).collect())
    for length in (200, 75_000, 1_000_000):
        times |= counters(length, min(650, length // 5))
    dense = index.postings.where(F.col("term") == "small").agg(F.sum("n")).first()[0]
    total = sum(v for k, v in times.items() if not k.endswith(("_ms", "_looks")))
    print(json.dumps({"metric": "total seconds of headline queries", "value": round(total, 3), "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf"), "posts": posts.count(), "densest_list": dense, "counting_curves": curves(index)}))


if __name__ == "__main__":
    main()
