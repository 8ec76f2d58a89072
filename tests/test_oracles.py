"""Every registered query of the engine itself equals its SQL twin on the smallest tables."""

import json
import math

import pytest
from areasearch import workloads
from areasearch.operators.cluster import level_score
from pyspark.errors import AnalysisException

from conftest import same_rows

QUERIES, SQL = workloads.queries(), workloads.oracle_sql()


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, sf, duck, name):
    got = QUERIES[name](spark, sf).toPandas()
    assert same_rows(got, duck.execute(SQL[name]).df())


def one_walk(found):
    """Each group's posts stand at the places 0 to its size, once each; a point that is reached is so from a core."""
    groups = {}
    for r in found:
        groups.setdefault(r.group_id, []).append(r)
    whole = all(sorted(r.position for r in own) == list(range(len(own))) and len({r.post_id for r in own}) == len(own) for own in groups.values())
    return whole and all(min(own, key=lambda r: r.position).reach is None for own in groups.values())


def polygon(line):
    feature = json.loads(line)
    (ring,) = feature["geometry"]["coordinates"]
    return feature["geometry"]["type"] == "Polygon" and ring[0] == ring[-1] and 0 <= feature["properties"]["score"] <= 1


#: What has to hold of the rows of queries that SQL cannot state.
INVARIANTS = {
    "area_precision": lambda rows: all(0 <= r.hits <= r.returned and r.precision == r.hits / r.returned for r in rows),
    "choose_level": lambda rows: rows and all(r.posts >= 4 and r.level >= 0 and r.area2 >= 0 for r in rows),
    "cluster_levels": lambda rows: all(r.posts >= 4 for r in rows) and len({(r.group_id, r.cluster) for r in rows}) == len(rows),
    "geo_hull_area_aggregate": lambda rows: rows and all(0 <= r.area <= 9_000_000 for r in rows),
    "level_objective": lambda rows: rows and len({r.group_id for r in rows}) == len(rows) and all(math.isclose(r.value, level_score(r.posts, r.area, r.clusters)) for r in rows),
    "optics_all_points": lambda rows: rows and one_walk(rows),
    "optics_reachability": lambda rows: rows and one_walk(rows),
    "probe_bound": lambda rows: {r.method for r in rows} == {"lc", "bc", "ibc"} and all(r.kept for r in rows),
    "search_areas": lambda rows: all(0 <= r.k <= r.n and r.k <= r.posts + r.n and 0 <= r.score <= 1 and r.posts >= 4 for r in rows),
    "sink_geojson": lambda rows: all(polygon(r.value) for r in rows),
    "w14_embedding_clusters": lambda rows: rows and all(r.core <= r.points and r.reached <= r.points for r in rows),
}


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_query_without_sql_keeps_its_invariants(spark, sf, name):
    larger = name in ("choose_level", "level_objective", "optics_all_points", "optics_reachability")  # too few posts on the smallest tables
    assert INVARIANTS[name](QUERIES[name](spark, "/root/testdata/sf0.01" if larger else sf).collect())


#: Queries over a given table whose rows once stood in the code.
READ_TABLES = (
    "ex_binomial",
    "ex_fig5",
    "ex_index",
    "ex_mass",
    "filter_null_and_empty",
    "geo_convex_intersects",
    "geo_measures",
    "geo_polygon_intersects",
    "geo_rect_overlap",
    "geo_wkt",
    "join_j7_cross",
    "lenient_precision",
)


@pytest.mark.parametrize("name", READ_TABLES)
def test_query_reads_a_given_table(spark, tmp_path, name):
    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()


def test_no_sql_without_a_query():
    assert set(SQL) <= set(QUERIES)
