"""Worked examples, equal algorithms, invariants, costs, plans and edge cases."""

import math
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from areasearch import workloads
from areasearch.functions import geometry as G
from areasearch.functions.scores import log_p_value, score
from areasearch.functions.time import dyadic_cover
from areasearch.model import SUNDAY_MORNING, Query, TimeWindow
from areasearch.operators import areas as A
from areasearch.operators import baselines as B
from areasearch.operators import cluster as C
from areasearch.operators import counting as K
from areasearch.operators import index as I
from areasearch.operators import ranking as R
from areasearch.operators import retrieve as V
from areasearch.plans import planner
from areasearch.sources.posts import load_posts
from areasearch.sources.scratch import cut
from areasearch.workloads import relational


def rows(df):
    return sorted(tuple(r) for r in df.collect())


# worked examples


def test_scores_of_the_three_cells(spark):
    df = spark.createDataFrame([(1, 3.0, 9.0), (3, 1.0, 2.0), (8, 6.0, 32.0)], "cell int, k double, n double")
    own = df.select("cell", *(score(m, F.col("k"), F.col("n"), F.lit(10.0), F.lit(200.0)).alias(m) for m in ("gr", "lr", "hm"))).collect()
    by = {r.cell: r for r in own}
    assert [round(by[c].gr, 3) for c in (1, 3, 8)] == [0.3, 0.1, 0.6]
    assert [round(by[c].lr, 4) for c in (1, 3, 8)] == [0.3333, 0.5, 0.1875]
    assert [round(by[c].hm, 4) for c in (1, 3, 8)] == [0.3158, 0.1667, 0.2857]


def test_binomial_examples(spark):
    df = spark.createDataFrame([(100.0, 5.0, 0.564), (100.0, 10.0, 0.028), (10.0, 5.0, 6e-5)], "n double, k double, p double")
    for r in df.select("p", F.exp(log_p_value(F.col("k"), F.col("n"), F.lit(50.0), F.lit(1000.0))).alias("got")).collect():
        assert abs(r.got - r.p) < 0.001


def exact_tail(k, n, p):
    terms = [math.lgamma(n + 1) - math.lgamma(j + 1) - math.lgamma(n - j + 1) + j * math.log(p) + (n - j) * math.log1p(-p) for j in range(k, n + 1)]
    top = max(terms)
    return top + math.log(sum(math.exp(t - top) for t in terms))


def test_binomial_tail_against_the_sum(spark):
    random.seed(2)
    cases = [(20_000, 4_100, 0.2), (512, 222, 0.2), (5_000, 1, 0.001), (3, 3, 0.5), (1, 1, 0.25), (1000, 10, 0.2)]
    cases += [(n, random.randint(1, n), random.random() * 0.9 + 0.01) for n in random.choices(range(2, 3000), k=40)]
    df = spark.createDataFrame([(float(n), float(k), p) for n, k, p in cases], "n double, k double, p double")
    got = df.select(log_p_value(F.col("k"), F.col("n"), F.col("p") * 1e6, F.lit(1e6)).alias("v")).collect()
    for (n, k, p), r in zip(cases, got):
        want = exact_tail(k, n, p)
        assert abs(r.v - want) <= 1e-8 * max(1.0, abs(want)) + 1e-10, (n, k, p)


def test_binomial_special_cases(spark):
    df = spark.createDataFrame([(0.0, 5.0, 3.0, 9.0), (0.0, 0.0, 3.0, 9.0), (2.0, 2.0, 9.0, 9.0), (0.0, 4.0, 0.0, 9.0)], "k double, n double, t double, whole double")
    assert [r[0] for r in df.select(score("bt", F.col("k"), F.col("n"), F.col("t"), F.col("whole"))).collect()] == [0.0] * 4


def test_p_values_below_the_least_are_ordered_by_cell(spark):
    cells = spark.createDataFrame([(3, 5000, 5000, 9000, 90_000), (7, 4000, 4000, 9000, 90_000), (9, 60, 100, 9000, 90_000)], "cell int, k long, n long, tot long, total long")
    own = R.top_cells(R.scored(cells, "bt"), 3).collect()
    assert [r.cell for r in own] == [3, 7, 9] and own[0].tie == own[1].tie > own[2].tie > 0
    swapped = cells.withColumn("cell", 10 - F.col("cell"))
    assert [r.cell for r in R.top_cells(R.scored(swapped, "bt"), 3).collect()] == [3, 7, 1]


def test_mass_rule(spark):
    df = spark.createDataFrame([(i, s) for i, s in enumerate((0.35, 0.28, 0.22, 0.07, 0.03, 0.01))], "cell int, score double")
    assert R.keep_mass(df).count() == 3
    assert R.keep_mass(spark.createDataFrame([(1, 0.82), (2, 0.18)], "cell int, score double")).count() == 1


# counting

lists = st.lists(st.integers(1, 40), min_size=0, max_size=300).map(sorted)


@settings(max_examples=200, deadline=None)
@given(lists)
def test_counters_agree_and_keep_their_bounds(cells):
    cells = np.array(cells, dtype=np.int64)
    want, sizes = np.unique(cells, return_counts=True)
    n, k = len(cells), len(want)
    looks = {}
    for name, kernel in K.KERNELS.items():
        found, counted, looks[name] = kernel(cells)
        assert found == want.tolist() and counted == sizes.tolist()
    assert looks["lc"] == n
    if n:
        assert looks["bc"] <= k * (math.ceil(math.log2(n)) + 2)
        assert looks["ibc"] <= k * (1 + math.log2(n / k)) + 2
        assert looks["ibc"] <= looks["bc"] + 1


def test_mass_rule_by_case(spark):
    df = spark.createDataFrame([("a", 1, 0.82), ("a", 2, 0.18), *(("b", i, s) for i, s in enumerate((0.35, 0.28, 0.22, 0.07, 0.03, 0.01)))], "case_id string, cell int, score double")
    assert rows(R.keep_mass(df, by="case_id").groupBy("case_id").count()) == [("a", 1), ("b", 3)]


def test_improved_count_needs_far_fewer_looks():
    cells = np.repeat(np.arange(1, 301), 2000)
    looks = {name: kernel(cells)[2] for name, kernel in K.KERNELS.items()}
    assert looks["ibc"] < looks["bc"] < looks["lc"] / 10
    assert looks["ibc"] < 0.7 * looks["bc"]


# equal algorithms


def test_index_paths_agree_with_the_scan(spark, sf):
    posts = load_posts(spark, sf, "O")
    index = I.build_index(posts)
    for terms in (("brand17",), ("brand17", "nation3"), ("red", "widget"), ("nowhere", "red")):
        q = Query(terms, min_relevant=1)
        want = rows(B.naive_cells(posts, q))
        assert rows(V.cell_counts_of(index, q)) == want
        assert rows(B.plain_index_cells(B.plain_postings(posts), posts, terms)) == want
        for method in ("merge", "skip", "group"):
            assert V.intersect_terms(index, terms, method).count() == sum(k for _, k in want)
        assert rows(planner.search(q, posts, index)) == rows(planner.search(q, posts))


def test_window_on_the_index_equals_the_scan(spark, sf):
    posts = load_posts(spark, sf, "E")
    index = I.build_index(posts)
    for window in (SUNDAY_MORNING, TimeWindow.weekly(6 * 1440 + 1380, 120), TimeWindow.hours(1320, 60)):
        q = Query(("error",), window, min_relevant=1)
        assert rows(V.cell_counts_of(index, q)) == rows(B.naive_cells(posts, q))


def test_absolute_window_is_planned_as_a_scan(spark, sf):
    posts = load_posts(spark, sf, "E")
    q = Query(("error",), TimeWindow.absolute("2024-01-03 00:00:00", "2024-01-05 00:00:00"), min_relevant=1)
    index = I.build_index(posts)
    assert planner.plan(q, index).path == "scan" and planner.plan(Query(("nowhere",)), index).path == "nothing"
    assert planner.search(q, posts, index).count() > 0
    with pytest.raises(ValueError):
        V.lookup(index, "error", q.window)


def test_invariants_of_step_one(spark, sf):
    posts = load_posts(spark, sf, "E")
    cells = R.with_totals(A.scan_cells(posts, Query(("purchase",))))
    for m in ("gr", "lr", "hm", "bt"):
        own = R.scored(cells, m)
        assert own.where("score < 0 or score > 1").count() == 0
    gr = R.scored(cells, "gr").agg(F.sum("score")).first()[0]
    assert abs(gr - 1) < 1e-9
    both = R.scored(cells, "hm").withColumn("g", F.col("k") / F.col("tot")).withColumn("l", F.col("k") / F.col("n"))
    assert both.where("score < least(g, l) - 1e-12 or score > 2 * least(g, l) + 1e-12").count() == 0


def test_batch_equals_single_searches(spark, sf):
    posts = load_posts(spark, sf, "E")
    words = {w: Query((w,), min_relevant=2) for w in ("click", "view")}
    batch = A.search_batch(posts, words, ("hm", "lr"))
    for w in words:
        for m in ("hm", "lr"):
            single = A.search_cells(posts, Query((w,), measure=m, min_relevant=2))
            assert rows(batch.where((F.col("query_id") == w) & (F.col("measure") == m)).select("cell", "k", "n")) == rows(single.select("cell", "k", "n"))


# time


@given(st.integers(0, 10_079), st.integers(1, 10_080))
@settings(max_examples=200, deadline=None)
def test_cover_is_the_range(low, size):
    high = min(low + size, 10_080)
    inside = sorted(v for p, n in dyadic_cover(low, high) for v in range(p << (14 - n), (p + 1) << (14 - n)))
    assert inside == list(range(low, high))
    assert len(dyadic_cover(low, high)) <= 2 * 14


# geometry and clustering


@given(st.lists(st.tuples(st.integers(0, 30), st.integers(0, 30)), min_size=1, max_size=60))
@settings(max_examples=200, deadline=None)
def test_hull_is_convex_and_holds_its_points(points):
    ring = G.hull(np.array(points, dtype=float))
    if len(ring) > 2:
        turns = [G._turn(ring[i], ring[(i + 1) % len(ring)], ring[(i + 2) % len(ring)]) for i in range(len(ring))]
        assert min(turns) > 0
        for p in points:
            assert all(G._turn(ring[i], ring[(i + 1) % len(ring)], p) >= -1e-9 for i in range(len(ring)))
    assert {tuple(p) for p in ring} <= {tuple(map(float, p)) for p in points}


def test_centroids_of_small_rings_far_from_the_origin(spark):
    boxes = spark.createDataFrame([(299_999, 299_997, 300_000, 299_998), (123_457, 7, 123_459, 12)], "x0 int, y0 int, x1 int, y1 int")
    own = boxes.select("*", G.centroid(G.rect_ring(*map(F.col, ("x0", "y0", "x1", "y1")))).alias("c")).collect()
    assert all((r.c.x, r.c.y) == ((r.x0 + r.x1) / 2, (r.y0 + r.y1) / 2) for r in own)


def test_convex_test_equals_general_test():
    random.seed(4)
    for _ in range(200):
        r, s = (G.hull(np.array([(random.randint(0, 20), random.randint(0, 20)) for _ in range(6)], dtype=float) + shift) for shift in (0, random.randint(0, 18)))
        if len(r) < 3 or len(s) < 3:
            continue
        apart = lambda a, b: any(all(G._turn(a[i], a[(i + 1) % len(a)], p) < 0 for p in b) for i in range(len(a)))
        assert G.rings_intersect(r, s) == (not apart(r, s) and not apart(s, r))


def slow_optics(points, min_points, eps):
    far = np.sqrt(((points[:, None] - points[None]) ** 2).sum(-1))
    core = np.array([np.sort(d[d <= eps])[min_points - 1] if (d <= eps).sum() >= min_points else np.inf for d in far])
    return core


def test_core_distances_and_planted_clusters():
    rng = np.random.default_rng(3)
    points = np.concatenate([rng.normal(0, 5, (60, 2)), rng.normal(200, 5, (60, 2)), rng.uniform(-400, 600, (10, 2))])
    order, reach, core = C.optics(points, 4, 40.0)
    assert sorted(order) == list(range(len(points)))
    assert np.allclose(core, slow_optics(points, 4, 40.0), equal_nan=True)
    level, members = C.best_level(points, order, reach, 4)
    assert level >= 0 and members and all(len(m) >= 4 for m in members)
    assert all(len({int(i) // 60 for i in m if i < 120}) <= 1 for m in members)
    assert not set(members[0]) & set().union(*map(set, members[1:])) if len(members) > 1 else True


def test_core_distances_of_groups_equal_the_walk(spark):
    rng = np.random.default_rng(5)
    points = np.concatenate([rng.integers(0, 90, (150, 2)), rng.integers(300, 303, (40, 2)), [[900, 900]]])
    frame = spark.createDataFrame([(g, 1000 * g + i, int(x), int(y), 12.5) for g in (1, 2) for i, (x, y) in enumerate(points)], "group_id int, post_id long, x int, y int, eps double")
    whole = slow_optics(points.astype(float), 4, 12.5)
    expected = {1000 * g + i: c for g in (1, 2) for i, c in enumerate(whole) if np.isfinite(c)}
    found = {r.post_id: r.core_distance for r in C.core_distances(frame).collect()}
    assert found.keys() == expected.keys() and all(math.isclose(found[i], expected[i]) for i in found)


def test_core_distances_of_cells_above_the_cap_equal_sql(spark, tmp_path):
    import duckdb
    import pandas as pd

    from conftest import same_rows

    ids = pd.Series(range(14_000))
    pd.DataFrame({"doc_id": ids, "text": "und so weiter", "lang": "de", "source": "src0"}).to_parquet(tmp_path / "documents.parquet")
    pd.DataFrame({"event_id": ids[:10], "ts": pd.Timestamp("2024-01-01")}).astype({"ts": "datetime64[us]"}).to_parquet(tmp_path / "events.parquet")
    con = duckdb.connect()
    for t in ("documents", "events"):
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet'")
    name = "optics_core_distance"
    expected = con.execute(workloads.oracle_sql()[name]).df()
    assert len(expected) > 4 * Query().cell_cap
    assert same_rows(workloads.queries()[name](spark, str(tmp_path)).toPandas(), expected)


def test_clusters_of_few_or_equal_points():
    for points in (np.zeros((1, 2)), np.zeros((10, 2)), np.array([[0, 0], [1, 0], [2, 0], [3, 0]], dtype=float)):
        order, reach, _ = C.optics(points, 4, 10.0)
        assert sorted(order) == list(range(len(points)))
        C.best_level(points, order, reach, 4)
    assert G.ring_area(G.hull(np.array([[0, 0], [1, 1], [2, 2]], dtype=float))) == 0


def test_areas_are_found_in_the_planted_spot(spark, sf):
    from areasearch.sources.posts import gold

    areas = A.search_areas(load_posts(spark, sf, "E"), Query(("purchase",), min_relevant=2)).collect()
    box = gold(spark).where("query_id = 'purchase'").first()
    assert areas and any(box.x0 <= p.x < box.x1 and box.y0 <= p.y < box.y1 for a in areas for p in a.ring)


# edges


def test_empty_and_odd_posts(spark):
    from areasearch.sources.posts import POST

    empty = spark.createDataFrame([], POST)
    assert A.search_cells(empty, Query(("x",))).count() == 0
    assert A.search_batch(empty, {"x": Query(("x",))}, ("hm", "bt")).count() == 0
    odd = spark.createDataFrame([(1, None, 5, 5, None), (2, "", 2999, 2999, None), (3, "A a a", 3000, 0, None)], POST)
    assert rows(B.naive_cells(odd, Query(("a",)))) == [(2, 1)]
    assert rows(B.heat_map(odd)) == [(1, 2), (2, 1)]
    assert V.relevant_posts(odd, Query()).count() == 3
    assert V.relevant_posts(odd, Query(window=SUNDAY_MORNING)).count() == 0
    assert I.build_index(odd).postings.count() == 1


def test_repeated_query_words_count_once(spark, sf):
    posts = load_posts(spark, sf, "E")
    assert rows(B.naive_cells(posts, Query(("Click", "click")))) == rows(B.naive_cells(posts, Query(("click",))))


# plans


def plan_text(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, sf, tmp_path):
    posts = load_posts(spark, sf, "E")
    text = plan_text(A.search_cells(posts, Query(("purchase",))))
    assert "CartesianProduct" not in text and "Python" not in text and "MapIn" not in text
    path = str(tmp_path / "index")
    I.write_index(I.build_index(posts, keep=True), path)
    looked = plan_text(V.lookup(I.read_index(spark, path), "error").groupBy("cell").agg(F.sum("n")))
    assert "PartitionFilters: [isnotnull(tbucket" in looked and "EqualTo(term,error)" in looked and "seqs" not in looked.split("ReadSchema")[1]
    heat = plan_text(B.heat_map(posts))
    assert "props" not in heat


def test_echoes_meet_by_cell_and_span(spark):
    from areasearch.streaming import posts_stream as T

    rng = random.Random(4)
    places = [(i, rng.choice((10, 4000)), rng.choice((0, 60, 120, 3600, 7200, rng.randint(0, 20_000)))) for i in range(300)]
    posts = spark.createDataFrame(places, "post_id long, x int, s long").select("post_id", "x", F.lit(5).alias("y"), F.timestamp_seconds("s").alias("t"))
    left, right = posts.where("post_id % 2 = 0"), posts.where("post_id % 2 = 1")
    found = T.echoes(left, right, 60)
    expected = sorted((a, b) for a, xa, ta in places for b, xb, tb in places if a % 2 == 0 and b % 2 == 1 and xa == xb and ta < tb <= ta + 3600)
    assert rows(found) == expected
    keys = [line for line in plan_text(found).splitlines() if "Join" in line]
    assert keys and all("sa#" in line and "sb#" in line for line in keys[-1:])


def test_stored_index_survives_compaction(spark, sf, tmp_path):
    posts = load_posts(spark, sf, "E")
    path = str(tmp_path / "index")
    I.write_index(I.build_index(posts, keep=True), path)
    I.compact(spark, path, str(tmp_path / "compact"))
    one, two = (I.read_index(spark, str(tmp_path / p)).postings for p in ("index", "compact"))
    assert rows(one.select("term", "cell", "seg", "n")) == rows(two.select("term", "cell", "seg", "n"))


def test_late_posts_are_dropped_past_the_watermark(spark):
    from areasearch.sources.posts import POST
    from areasearch.sources.scratch import fresh_path
    from areasearch.streaming import posts_stream as T

    def rows_at(*days):
        return spark.createDataFrame([(i, "a", 1, 1, f"2024-01-{d:02d} 12:00:00") for i, d in enumerate(days)], "post_id long, content string, x int, y int, ts string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).to(POST)

    path, state, out = (fresh_path(spark, n) for n in ("feed", "state", "out"))
    for days in ((1, 1, 2, 9), (1, 2, 10), (20,)):
        rows_at(*days).coalesce(1).write.mode("append").parquet(path)
        stream = T.closed_windows(T.read_stream(spark, path, 1))
        stream.writeStream.format("parquet").option("checkpointLocation", state).outputMode("append").trigger(availableNow=True).start(out).awaitTermination()
    got = {(r.start.day, r.n) for r in spark.read.parquet(out).collect()}
    assert got == {(1, 2), (2, 1), (9, 1), (10, 1)}  # the second batch's posts of days 1 and 2 came too late


# areas of repeated posts, and indexes that grow


def test_repeated_posts_count_as_often_as_they_stand(spark, sf):
    posts = load_posts(spark, sf, "E")
    q = Query(("purchase",), min_relevant=2)
    cells = cut(A.search_cells(posts, q), "cells")
    areas = cut(A.search_areas(posts, q, cells=cells).select("area_id", "group_id", "posts", "area2", "ring"), "areas")
    once = {r.area_id: r for r in A.score_areas(areas, posts, cells, q).collect()}
    twice = {r.area_id: r for r in A.score_areas(areas, posts.unionByName(posts), cells, q).collect()}
    assert once and all((2 * r.k, 2 * r.n) == (twice[i].k, twice[i].n) and abs(r.score - twice[i].score) < 1e-12 for i, r in once.items())
    box = spark.createDataFrame([("all", 0, 0, 300_000, 300_000)], "query_id string, x0 int, y0 int, x1 int, y1 int")
    (r,) = A.rectangle_counts(posts.unionByName(posts), box, q).collect()
    assert (r.k, r.n) == (2 * V.relevant_posts(posts, q).count(), 2 * posts.count())


def test_areas_are_scored_within_region_and_window(spark, sf):
    from areasearch.model import Region

    posts = load_posts(spark, sf, "E")
    region, window = Region(0, 150_000, 300_000, 300_000), TimeWindow.weekdays(0, 1, 2)
    q = Query(("purchase",), window, region, "lr", min_relevant=2, denominator="window")
    cells = cut(A.search_cells(posts, q), "cells")
    inside = V.within(posts, region).where("weekday(ts) < 3")
    for a in A.search_areas(posts, q, cells=cells).collect():
        ring = [(p.x, p.y) for p in a.ring]
        own = [r for r in inside.select("x", "y", "content").collect() if all(G._turn(ring[i], ring[(i + 1) % len(ring)], (r.x, r.y)) >= 0 for i in range(len(ring)))]
        if len(ring) > 2:
            assert a.n == len(own) and a.k == sum("purchase" in r.content for r in own) and abs(a.score - a.k / a.n) < 1e-12


def test_points_outside_the_grid_are_in_no_cell(spark):
    from areasearch.operators.partition import GRID

    df = spark.createDataFrame([(300_000, 0), (-1, 3000), (0, 300_000), (None, 5), (299_999, 299_999), (0, 0)], "x int, y int")
    assert [r.cell for r in GRID.assign(df).collect()] == [None, None, None, None, 10_000, 1]
    assert GRID.outside(df).first().n == 4 and B.heat_map(df).count() == 2


def test_a_batch_of_unlike_queries_is_refused(spark, sf):
    posts = load_posts(spark, sf, "E")
    for other in (Query(("view",), k=3), Query(("view",), denominator="window")):
        with pytest.raises(ValueError):
            A.search_batch(posts, {"a": Query(("click",)), "b": other}, ("hm",))


def test_late_repeated_and_failed_batches(spark, sf, tmp_path, monkeypatch):
    posts = load_posts(spark, sf, "E")
    path = str(tmp_path / "index")
    odd, even = posts.where("post_id % 2 = 1"), posts.where("post_id % 2 = 0")
    I.write_index(I.build_index(even, keep=True), path)
    plain = I.stats_of
    monkeypatch.setattr(I, "stats_of", lambda df: 1 / 0)
    with pytest.raises(ZeroDivisionError):
        I.append_segment(spark, path, odd, "b1")  # fails after lists and posts are written
    assert I.read_index(spark, path).posts.count() == even.count()
    monkeypatch.setattr(I, "stats_of", plain)
    I.append_segment(spark, path, odd, "b1")
    I.append_segment(spark, path, odd, "b1")
    I.append_segment(spark, path, posts)
    grown, whole = I.read_index(spark, path), I.build_index(posts)
    count = lambda ix: rows(ix.postings.groupBy("term", "cell", "seg").agg(F.sum("n")))
    assert count(grown) == count(whole) and rows(grown.cell_stats) == rows(whole.cell_stats)
    assert grown.posts.select("cell", "seg", "seq").distinct().count() == posts.count()
    for terms in (("error",), ("click", "u7")):
        q = Query(terms, min_relevant=1)
        assert rows(V.cell_counts_of(grown, q)) == rows(B.naive_cells(posts, q))
    I.compact(spark, path, str(tmp_path / "compact"))
    small = I.read_index(spark, str(tmp_path / "compact"))
    assert small.postings.groupBy("term", "cell", "seg").count().where("count > 1").isEmpty() and count(small) == count(whole)
    assert rows(small.term_stats) == rows(whole.term_stats)


def test_bitmaps_of_more_posts_than_one_holds(spark):
    ids = spark.range(100_000).select(F.col("id").alias("post_id"))
    hits = ids.select("post_id", F.lit("a").alias("term")).unionByName(ids.where("post_id % 3 = 0").select("post_id", F.lit("b").alias("term")))
    assert relational._with_both(hits, blocks=1).first().n == 33_334


def test_hull_areas_of_every_cell(spark, sf):
    points = {}
    for r in relational.e_cells(spark, sf).select("cell", "x", "y").collect():
        points.setdefault(r.cell, set()).add((r.x, r.y))

    def half(ps):
        out = []
        for p in ps:
            while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) <= (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]):
                out.pop()
            out.append(p)
        return out[:-1]

    def area(ps):
        ring = half(sorted(ps)) + half(sorted(ps, reverse=True))
        return abs(sum(a[0] * b[1] - b[0] * a[1] for a, b in zip(ring, ring[1:] + ring[:1]))) / 2

    got = {r.cell: r.area for r in workloads.queries()["geo_hull_area_aggregate"](spark, sf).collect()}
    assert got == pytest.approx({c: area(ps) for c, ps in points.items()}) and len(got) > 4
