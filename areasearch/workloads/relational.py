"""One query per relational operator that a user of the methods meets: projections, filters, joins, aggregates, windows,
sorts, set operations, scalar functions, sources and geometry."""

from __future__ import annotations

import math

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import geometry as G
from ..functions.text import contains_all, contains_any, contains_none, phrase, terms, tokens
from ..functions.time import dyadic_cover, in_window, minute_of_week
from ..model import SUNDAY_MORNING, Query, Region, TimeWindow
from ..operators import areas as A
from ..operators import baselines as B
from ..operators import ranking as R
from ..operators import retrieve as V
from ..operators.index import cell_counts
from ..operators.partition import GRID
from ..sources import posts as P
from ..sources.posts import gold, load_posts, table
from ..sources.scratch import cut, fresh_path
from . import sqltext as S
from .registry import query

EV, EVT = f"with {S.posts('E', terms=False)}", f"with {S.posts('E')}"
DO = f"with {S.posts('D')}"


def e_posts(s, d):
    return load_posts(s, d, "E")


def e_cells(s, d):
    return GRID.assign(e_posts(s, d))


# projections and filters

query("proj_columns", f"{EV} select post_id, x, y from p")(lambda s, d: e_posts(s, d).select("post_id", "x", "y"))
query("proj_display_degrees", f"{EV} select post_id, round(-74.06 + x / 1e6::double, 6) as lon, round(40.60 + y / 1e6::double, 6) as lat from p")(
    lambda s, d: e_posts(s, d).select("post_id", F.round(F.col("x") / 1e6 - 74.06, 6).alias("lon"), F.round(F.col("y") / 1e6 + 40.60, 6).alias("lat"))
)
query("proj_terms", f"{DO} select post_id, len(terms)::int as n_terms from p")(lambda s, d: load_posts(s, d, "D").select("post_id", F.size(terms(F.col("content"))).alias("n_terms")))
for _name, _fn, _sql in (
    ("all", contains_all, "list_contains(terms, 'click') and list_contains(terms, 'u7')"),
    ("any", contains_any, "list_contains(terms, 'click') or list_contains(terms, 'u7')"),
    ("none", contains_none, "not (list_contains(terms, 'click') or list_contains(terms, 'u7'))"),
):
    query(f"filter_keywords_{_name}", f"{EVT} select post_id from p where {_sql}")(lambda s, d, fn=_fn: e_posts(s, d).where(fn(terms(F.col("content")), ("click", "u7"))).select("post_id"))
query("filter_phrase", f"with {S.posts('O', terms=False)} select post_id from p where contains(' ' || content || ' ', ' red widget ')")(
    lambda s, d: load_posts(s, d, "O").where(phrase(F.col("content"), "red widget")).select("post_id")
)
query("filter_bbox", f"{EV} select post_id from p where x >= 100000 and x < 200000 and y >= 100000 and y < 200000")(
    lambda s, d: V.within(e_posts(s, d), Region(100_000, 100_000, 200_000, 200_000)).select("post_id")
)
query("filter_time_union", f"{EV} select post_id from p where mow >= 8640 or (ts >= '2024-01-10' and ts < '2024-01-11')")(
    lambda s, d: e_posts(s, d).where(in_window(F.col("ts"), TimeWindow.weekdays(6).union(TimeWindow.absolute("2024-01-10 00:00:00", "2024-01-11 00:00:00")))).select("post_id")
)
query("filter_threshold", f"{EV} select cell, count(*) as n from p group by cell having count(*) >= 20")(lambda s, d: B.heat_map(e_posts(s, d)).where("n >= 20"))
query("filter_isin", "select event_id from events where event_type in ('click', 'view')")(lambda s, d: table(s, d, "events").where(F.col("event_type").isin("click", "view")).select("event_id"))
query("filter_half_plane", f"{EV} select post_id from p where 2::bigint * x - y + 1000 >= 0")(lambda s, d: e_posts(s, d).where(2 * F.col("x") - F.col("y") + 1000 >= 0).select("post_id"))
query(
    "filter_null_and_empty",
    f"""{EV}, t as (select post_id, case post_id % 4 when 0 then null when 1 then '' when 2 then '...' when 3 then upper(content) || ' ' || content end as content from p)
    select post_id, len({S.TERMS})::int as n_terms from t""",
)(
    lambda s, d: e_posts(s, d).select(
        "post_id",
        F.size(terms(F.when(F.col("post_id") % 4 == 1, "").when(F.col("post_id") % 4 == 2, "...").when(F.col("post_id") % 4 == 3, F.concat(F.upper("content"), F.lit(" "), "content")))).alias("n_terms"),
    )
)
query(
    "filter_absent_term", f"{EVT} select cell, count(*) as k from p where {S.has('nowhere')} group by cell"
)(lambda s, d: B.naive_cells(e_posts(s, d), Query(("nowhere",))))

# joins

CELLN = "c as (select cell, count(*) as n from p group by cell)"
PUR = f"k as (select cell, count(*) as k from p where {S.has('purchase')} group by cell)"


def _k(s, d):
    return B.naive_cells(e_posts(s, d), Query(("purchase",)))


def _n(s, d):
    return cell_counts(e_posts(s, d)).withColumnRenamed("n_posts", "n")


query("join_j1_broadcast", f"{EVT}, {CELLN}, {PUR} select cell, k, n from k join c using (cell)")(lambda s, d: _n(s, d).join(F.broadcast(_k(s, d)), "cell"))
_TWO = f"with {S.posts('O')}, a as (select post_id from p where {S.has('brand17')}), b as (select post_id from p where {S.has('nation3')}) select post_id from a join b using (post_id)"
for _key, _hint in (("join_j2_merge", "merge"), ("join_j3_shuffled_hash", "shuffle_hash")):

    @query(_key, _TWO)
    def _(s, d, hint=_hint):
        posts = load_posts(s, d, "O")
        one, two = (V.relevant_posts(posts, Query((t,))).select("post_id") for t in ("brand17", "nation3"))
        return one.join(two.hint(hint), "post_id")


query("join_j4_semi", f"{EVT}, {PUR} select post_id from p where cell in (select cell from k where k >= 5)")(
    lambda s, d: e_cells(s, d).join(_k(s, d).where("k >= 5"), "cell", "left_semi").select("post_id")
)
query("join_j5_anti", f"{EVT}, {CELLN}, {PUR} select cell, n from c where cell not in (select cell from k where k >= 5)")(
    lambda s, d: _n(s, d).join(_k(s, d).where("k >= 5"), "cell", "left_anti")
)
query(
    "join_j6_range", f"{EV}, {S.GOLD} select post_id, query_id, poly_id from p join gold on x >= x0 and x < x1 and y >= y0 and y < y1 where query_id in ('click', 'the', 'nation7')"
)(lambda s, d: _inside(e_posts(s, d), gold(s).where("query_id in ('click', 'the', 'nation7')")).select("post_id", "query_id", "poly_id"))


def _inside(posts, boxes):
    """Point in rectangle as an equi-join: a rectangle lists its cells, the bounds are tested inside."""
    cx = F.explode(F.sequence(F.floor(F.col("x0") / 3000), F.floor((F.col("x1") - 1) / 3000)))
    cy = F.explode(F.sequence(F.floor(F.col("y0") / 3000), F.floor((F.col("y1") - 1) / 3000)))
    cells = boxes.withColumn("cx", cx).withColumn("cy", cy).withColumn("cell", (F.col("cy") * 100 + F.col("cx") + 1).cast("int"))
    return GRID.assign(posts).join(F.broadcast(cells), "cell").where("x >= x0 and x < x1 and y >= y0 and y < y1")


def _touching(posts, boxes):
    """Posts beside the boxes (x0, y0, x1, y1) whose cells they are in, edges included."""
    cx = F.explode(F.sequence(F.floor(F.col("x0") / 3000), F.floor(F.col("x1") / 3000)))
    cy = F.explode(F.sequence(F.floor(F.col("y0") / 3000), F.floor(F.col("y1") / 3000)))
    cells = boxes.withColumn("cx", cx).withColumn("cy", cy).withColumn("cell", (F.col("cy") * 100 + F.col("cx") + 1).cast("int"))
    return GRID.assign(posts).join(F.broadcast(cells), "cell")


@query("join_j7_cross", "select e.t as event_type, m as measure from (select distinct event_type as t from events where event_type is not null) as e, (values ('gr'), ('lr'), ('hm'), ('bt')) as v(m)")
def _(s, d):
    """Every event word of the table beside every measure."""
    words = table(s, d, "events").where("event_type is not null").select("event_type").distinct()
    return words.crossJoin(F.broadcast(s.createDataFrame([("gr",), ("lr",), ("hm",), ("bt",)], "measure string")))


@query(
    "join_j8_neighbours",
    f"""with {S.posts('D', terms=False)} select a.post_id, count(*) as near from p a join p b on (a.x - b.x)::bigint * (a.x - b.x) + (a.y - b.y)::bigint * (a.y - b.y) <= 250000 group by a.post_id""",
)
def _(s, d):
    """Posts within 500 micro-degrees by squares of that side: one side lists nine squares, then the distance decides."""
    posts = load_posts(s, d, "D").select("post_id", "x", "y")
    here = posts.select(F.col("post_id").alias("other"), F.col("x").alias("ox"), F.col("y").alias("oy"), F.floor(F.col("x") / 500).alias("bx"), F.floor(F.col("y") / 500).alias("by"))
    steps = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)))
    around = posts.withColumn("s", F.explode(steps)).withColumns({"bx": F.floor(F.col("x") / 500) + F.col("s.i"), "by": F.floor(F.col("y") / 500) + F.col("s.j")})
    dx, dy = (F.col("x") - F.col("ox")).cast("long"), (F.col("y") - F.col("oy")).cast("long")
    return around.join(here, ["bx", "by"]).where(dx * dx + dy * dy <= 250_000).groupBy("post_id").agg(F.count(F.lit(1)).alias("near"))


query(
    "join_j9_adjacent",
    f"with {S.search('O', S.has('brand17'))} select a.cell, b.cell as other from r a join r b on a.cell <> b.cell and abs((a.cell - 1) % 100 - (b.cell - 1) % 100) <= 1 and abs((a.cell - 1) // 100 - (b.cell - 1) // 100) <= 1",
)(lambda s, d: R.adjacent_pairs(A.search_cells(load_posts(s, d, "O"), Query(("brand17",))).select("cell")))
query("join_j10_left_outer", f"{EVT}, {CELLN}, {PUR} select cell, n, coalesce(k, 0) as k from c left join k using (cell)")(lambda s, d: _n(s, d).join(_k(s, d), "cell", "left").na.fill(0, ["k"]))


@query(
    "join_j11_full_outer",
    f"""{EVT}, a as (with {S.scored('gr', S.has('purchase'), least=5)}, {S.kept()} select cell, k as gr from r),
    b as (with {S.scored('lr', S.has('purchase'), least=5)}, {S.kept()} select cell, k as lr from r) select cell, coalesce(gr, -1) as gr, coalesce(lr, -1) as lr from a full join b using (cell)""",
)
def _(s, d):
    both = A.search_batch(e_posts(s, d), {"purchase": Query(("purchase",))}, ("gr", "lr"))
    gr, lr = (both.where(F.col("measure") == m).select("cell", F.col("k").alias(m)) for m in ("gr", "lr"))
    return gr.join(lr, "cell", "outer").na.fill(-1, ["gr", "lr"])


@query(
    "join_j12_interval",
    f"""{EV}, w as (select * from (values ('a', timestamp '2024-01-05 06:00:00', timestamp '2024-01-06 07:30:00'), ('b', timestamp '2024-01-06 00:00:00', timestamp '2024-01-06 12:00:00')) as v(query_id, lo, hi))
    select query_id, post_id from p join w on ts >= lo and ts < hi""",
)
def _(s, d):
    """Posts in windows of a batch: a window lists its days, posts meet it by day, the bounds are tested inside."""
    w = s.createDataFrame([("a", "2024-01-05 06:00:00", "2024-01-06 07:30:00"), ("b", "2024-01-06 00:00:00", "2024-01-06 12:00:00")], "query_id string, lo string, hi string")
    w = w.withColumns({"lo": F.col("lo").cast("timestamp_ntz"), "hi": F.col("hi").cast("timestamp_ntz")})
    days = w.withColumn("day", F.explode(F.sequence(F.to_date("lo"), F.to_date("hi"))))
    return e_posts(s, d).withColumn("day", F.to_date("ts")).join(F.broadcast(days), "day").where("ts >= lo and ts < hi").select("query_id", "post_id")


@query(
    "join_j13_as_of",
    f"""{EV}, i as (select unnest(generate_series(timestamp '2024-01-02', timestamp '2024-01-20', interval 6 day)) as instant)
    select cell, instant, arg_max(post_id, (ts, post_id)) as post_id from p join i on ts <= instant group by cell, instant""",
)
def _(s, d):
    """Latest post of each cell before each instant: instants and posts in one line per cell, last post carried on."""
    posts = e_cells(s, d).select("cell", "ts", "post_id")
    all_cells = posts.select("cell").distinct()
    first = F.lit("2024-01-02 00:00:00").cast("timestamp_ntz")
    instants = all_cells.withColumn("ts", F.explode(F.sequence(first, F.lit("2024-01-20 00:00:00").cast("timestamp_ntz"), F.expr("interval 6 day")))).withColumn("post_id", F.lit(None).cast("long"))
    line = Window.partitionBy("cell").orderBy("ts", F.col("post_id").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    seen = posts.unionByName(instants).withColumn("latest", F.last("post_id", ignorenulls=True).over(line))
    return seen.where("post_id is null and latest is not null").select("cell", F.col("ts").alias("instant"), F.col("latest").alias("post_id"))


@query(
    "join_j15_lateral",
    f"{EVT}, b as (select cell from p group by cell order by count(*) desc, cell limit 5), h as (select cell, term, count(*) as n from (select cell, unnest(terms) as term from p) group by cell, term) select b.cell, t.term, t.n from b, lateral (select term, n from h where h.cell = b.cell order by n desc, term limit 3) as t",
)
def _(s, d):
    posts = e_cells(s, d)
    best = B.heat_map(posts).orderBy(F.desc("n"), "cell").limit(5).select("cell")
    hist = posts.select("cell", F.explode(terms(F.col("content"))).alias("term")).groupBy("cell", "term").agg(F.count(F.lit(1)).alias("n"))
    best.createOrReplaceTempView("area_best")
    hist.createOrReplaceTempView("area_hist")
    return s.sql("select b.cell, t.term, t.n from area_best b, lateral (select term, n from area_hist h where h.cell = b.cell order by n desc, term limit 3) as t")


# aggregates

query("agg_a1_hash", f"{EV} select cell, count(*) as n from p group by cell")(lambda s, d: B.heat_map(e_posts(s, d)))
query("agg_a2_collect", f"{EV} select cell, list_sort(list(post_id))[1] as first_id, len(list(post_id))::int as n from p group by cell")(
    lambda s, d: e_cells(s, d).groupBy("cell").agg(F.array_sort(F.collect_list("post_id")).alias("ids")).select("cell", F.col("ids")[0].alias("first_id"), F.size("ids").alias("n"))
)
query("agg_a3_distinct", f"{EVT}, w as (select unnest(terms) as term, cell from p) select count(distinct term) as n_terms, count(distinct cell) as n_cells from w")(
    lambda s, d: e_cells(s, d).select("cell", F.explode(terms(F.col("content"))).alias("term")).agg(F.count_distinct("term").alias("n_terms"), F.count_distinct("cell").alias("n_cells"))
)


@query("agg_a4_sketches", f"{EV}, t as (select count(distinct cell)::double as n from p) select n::bigint as n, true as hll_close, true as theta_close, true as approx_close from t")
def _(s, d):
    """Distinct cells, and by three sketches, each within a tenth of the true number."""
    cells = e_cells(s, d)
    own = cells.agg(
        F.count_distinct("cell").alias("n"), F.hll_sketch_estimate(F.hll_sketch_agg("cell")).alias("hll"), F.theta_sketch_estimate(F.theta_sketch_agg("cell")).alias("theta"), F.approx_count_distinct("cell").alias("approx")
    )
    close = lambda c: (F.abs(F.col(c) - F.col("n")) <= 0.1 * F.col("n")).alias(f"{c}_close")
    return own.select("n", close("hll"), close("theta"), close("approx"))


@query("agg_a5_top_terms", f"{EVT}, w as (select unnest(terms) as term from p) select term, count(*) as n from w where term in ('click', 'error', 'purchase', 'signup', 'view') group by term")
def _(s, d):
    """Heavy terms by a sketch of more counters than terms, whose counts are then exact."""
    words = e_posts(s, d).select(F.explode(terms(F.col("content"))).alias("term"))
    top = words.agg(F.expr("approx_top_k(term, 5, 10000)").alias("t")).select(F.explode("t").alias("t"))
    return top.select("t.item", "t.count").toDF("term", "n")


query("agg_a6_quantiles", f"{EV} select round(quantile_cont(x, 0.5), 3) as median, min(x) as low, max(x) as high from p")(
    lambda s, d: e_posts(s, d).agg(F.round(F.percentile("x", 0.5), 3).alias("median"), F.min("x").alias("low"), F.max("x").alias("high"))
)


@query("agg_a6_kll", f"{EV} select count(*) as n, quantile_cont(x, 0.5) as median, true as close from p")
def _(s, d):
    q = e_posts(s, d).agg(F.kll_sketch_agg_bigint(F.col("x").cast("long")).alias("k"), F.percentile("x", 0.5).alias("median"))
    close = F.abs(F.kll_sketch_get_quantile_bigint("k", F.lit(0.5)) - F.col("median")) <= 15_000
    return q.select(F.kll_sketch_get_n_bigint("k").alias("n"), "median", close.alias("close"))


_DIMS = "coalesce(cell, -1) as cell, coalesce(weekday, -1) as weekday, coalesce(hour, -1) as hour, n"
_CUBE = "from (select cell, (isodow(ts) - 1)::int as weekday, hour(ts)::int as hour, count(*) as n from p group by {})"


def _slots(s, d):
    return e_cells(s, d).select("cell", F.weekday("ts").alias("weekday"), F.hour("ts").alias("hour"))


def _filled(df):
    return df.agg(F.count(F.lit(1)).alias("n")).na.fill(-1, ["cell", "weekday", "hour"])


for _form in ("cube", "rollup"):
    query(f"agg_a7_{_form}", f"{EV} select {_DIMS} {_CUBE.format(f'{_form}(cell, weekday, hour)')}")(lambda s, d, form=_form: _filled(getattr(_slots(s, d), form)("cell", "weekday", "hour")))
query("agg_a7_grouping_sets", f"{EV} select {_DIMS} {_CUBE.format('grouping sets ((cell, weekday), (hour), ())').replace('hour(ts)::int as hour', 'hour(ts)::int as hour')}")(
    lambda s, d: _filled(_slots(s, d).groupingSets([[F.col("cell"), F.col("weekday")], [F.col("hour")], []], "cell", "weekday", "hour"))
)
query(
    "agg_a7_slot_cube",
    f"{EVT}, w as (select unnest(terms) as term, cell, mow // 60 as slot from p) select term, cell, slot::int as slot, count(*) as n from w group by term, cell, slot",
)(
    lambda s, d: e_cells(s, d)
    .select("cell", F.floor(minute_of_week(F.col("ts")) / 60).cast("int").alias("slot"), F.explode(terms(F.col("content"))).alias("term"))
    .groupBy("term", "cell", "slot")
    .agg(F.count(F.lit(1)).alias("n"))
)
query(
    "agg_a8_pivot",
    "select event_type, count(*) filter (where isodow(ts) = 6) as sat, count(*) filter (where isodow(ts) = 7) as sun from events where isodow(ts) >= 6 group by event_type",
)(
    lambda s, d: table(s, d, "events").where(F.weekday("ts") >= 5).select("event_type", F.when(F.weekday("ts") == 5, "sat").otherwise("sun").alias("d")).groupBy("event_type").pivot("d", ["sat", "sun"]).count().na.fill(0)
)
query("agg_a9_max_by", f"{EV} select cell, arg_max(post_id, (ts, post_id)) as latest, arg_min(post_id, (ts, post_id)) as earliest from p group by cell")(
    lambda s, d: e_cells(s, d).groupBy("cell").agg(F.max_by("post_id", F.struct("ts", "post_id")).alias("latest"), F.min_by("post_id", F.struct("ts", "post_id")).alias("earliest"))
)


def _with_both(hits, blocks=64):
    """Number of posts with two terms from (post_id, term): bitmaps of row numbers per block and bucket, joined by bitwise and."""
    own = hits.distinct().withColumn("block", F.pmod(F.xxhash64("post_id"), F.lit(blocks)))
    ids = own.withColumn("nth", F.dense_rank().over(Window.partitionBy("block").orderBy("post_id"))).withColumn("bucket", F.bitmap_bucket_number("nth"))
    maps = ids.groupBy("block", "bucket", "term").agg(F.bitmap_construct_agg(F.bitmap_bit_position("nth")).alias("bits"))
    both = maps.groupBy("block", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count(F.lit(1)).alias("terms")).where("terms = 2")
    return both.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).alias("n"))


@query("agg_a10_bitmap", f"with {S.posts('O')} select count(*) as n from p where {S.has('brand17', 'nation3')}")
def _(s, d):
    """Posts with both terms from bitmaps of row numbers."""
    posts = load_posts(s, d, "O").select("post_id", terms(F.col("content")).alias("terms"))
    return _with_both(posts.select("post_id", F.explode(F.array_intersect("terms", F.array(F.lit("brand17"), F.lit("nation3")))).alias("term")))


query("agg_a11_filtered", f"{EVT} select cell, count(*) filter (where {S.has('purchase')}) as k, count(*) as n from p group by cell")(lambda s, d: A.scan_cells(e_posts(s, d), Query(("purchase",))))
query("agg_a12_boxes", f"{EV} select cell, min(x) as x0, min(y) as y0, max(x) as x1, max(y) as y1, round(avg(x), 6) as cx, round(avg(y), 6) as cy from p group by cell")(
    lambda s, d: e_cells(s, d).groupBy("cell").agg(F.min("x").alias("x0"), F.min("y").alias("y0"), F.max("x").alias("x1"), F.max("y").alias("y1"), F.round(F.avg("x"), 6).alias("cx"), F.round(F.avg("y"), 6).alias("cy"))
)
query(
    "agg_a13_listagg",
    f"{EVT}, h as (select cell, split_part(content, ' ', 1) as term, count(*) as n from p group by all) select cell, string_agg(term || ':' || n, ',' order by term) as histogram from h group by cell",
)(
    lambda s, d: e_cells(s, d)
    .groupBy("cell", terms(F.col("content"))[0].alias("term"))
    .agg(F.count(F.lit(1)).alias("n"))
    .groupBy("cell")
    .agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws(":", "term", "n"))), ",").alias("histogram"))
)
query("agg_a13_map", f"{EVT}, h as (select cell, split_part(content, ' ', 1) as term, count(*) as n from p group by all) select cell, coalesce(sum(n) filter (where term = 'click'), 0)::bigint as click from h group by cell")(
    lambda s, d: e_cells(s, d)
    .groupBy("cell", terms(F.col("content"))[0].alias("term"))
    .agg(F.count(F.lit(1)).alias("n"))
    .groupBy("cell")
    .agg(F.map_from_entries(F.collect_list(F.struct("term", "n"))).alias("m"))
    .select("cell", F.coalesce(F.element_at("m", "click"), F.lit(0)).alias("click"))
)

# windows

_W = {
    "win_n1_row_number": ("row_number() over (partition by cell order by ts, post_id)::int", lambda w: F.row_number().over(w)),
    "win_n4_lag": ("coalesce(lag(post_id) over (partition by cell order by ts, post_id), -1)", lambda w: F.coalesce(F.lag("post_id").over(w), F.lit(-1))),
    "win_n7_trailing": (
        "count(*) over (partition by cell order by epoch(ts)::bigint range between 86400 preceding and current row)",
        lambda w: F.count(F.lit(1)).over(Window.partitionBy("cell").orderBy(F.unix_seconds(F.col("ts").cast("timestamp"))).rangeBetween(-86400, 0)),
    ),
    "win_n8_first_last": (
        "first_value(post_id) over (partition by cell order by post_id rows between unbounded preceding and unbounded following) + last_value(post_id) over (partition by cell order by post_id rows between unbounded preceding and unbounded following)",
        lambda w: F.first("post_id").over(Window.partitionBy("cell").orderBy("post_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
        + F.last("post_id").over(Window.partitionBy("cell").orderBy("post_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)),
    ),
}
for _key, (_sql, _fn) in _W.items():
    _sql = _sql.replace("epoch(ts)::bigint", "epoch(date_trunc('second', ts))::bigint")
    query(_key, f"{EV} select post_id, {_sql} as value from p")(lambda s, d, fn=_fn: e_cells(s, d).select("post_id", fn(Window.partitionBy("cell").orderBy("ts", "post_id")).alias("value")))
_RANKED = f"{EVT}, {S.scored('hm', S.has('purchase'))}"


def _hm(s, d):
    return R.scored(R.with_totals(A.scan_cells(e_posts(s, d), Query(("purchase",)))), "hm").withColumn("score", F.round("score", 9))


query(
    "win_n2_ranks",
    f"{_RANKED}, z as (select cell, round(score, 9) as score from s) select cell, rank() over w as rank, dense_rank() over w as dense, round(percent_rank() over w, 9) as percent from z window w as (order by score desc)",
)(
    lambda s, d: (
        lambda w: _hm(s, d).select("cell", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.round(F.percent_rank().over(w), 9).alias("percent"))
    )(Window.orderBy(F.desc("score")))
)
query("win_n3_running", f"with {S.search('O', S.has('brand17'))} select cell, round(coalesce(ahead, 0), 9) as ahead from r")(
    lambda s, d: A.search_cells(load_posts(s, d, "O"), Query(("brand17",))).select("cell", F.round(F.col("running") - F.col("score"), 9).alias("ahead"))
)
query(
    "win_n5_islands",
    f"{EV}, b as (select distinct cell, ts::date as day from p), g as (select cell, day, day - (row_number() over (partition by cell order by day))::int as island from b) select cell, min(day) as first_day, max(day) as last_day, count(*) as days from g group by cell, island",
)(
    lambda s, d: e_cells(s, d)
    .select("cell", F.to_date("ts").alias("day"))
    .distinct()
    .withColumn("island", F.date_sub("day", F.row_number().over(Window.partitionBy("cell").orderBy("day"))))
    .groupBy("cell", "island")
    .agg(F.min("day").alias("first_day"), F.max("day").alias("last_day"), F.count(F.lit(1)).alias("days"))
    .drop("island")
)
query("win_n6_ntile", f"{EV}, {CELLN} select cell, ntile(4) over (order by n, cell)::int as quarter from c")(lambda s, d: _n(s, d).select("cell", F.ntile(4).over(Window.orderBy("n", "cell")).alias("quarter")))
query("win_n9_cume_dist", f"{_RANKED}, z as (select cell, round(score, 9) as score from s) select cell, round(cume_dist() over (order by score desc), 9) as share from z")(
    lambda s, d: _hm(s, d).select("cell", F.round(F.cume_dist().over(Window.orderBy(F.desc("score"))), 9).alias("share"))
)

# sorts and sets

query("sort_t1_global", f"{EV} select post_id, cell from p")(lambda s, d: e_cells(s, d).select("post_id", "cell").repartitionByRange("cell", "post_id").sortWithinPartitions("cell", "post_id"))
query("sort_t2_within", f"{EV} select post_id, cell from p")(lambda s, d: e_cells(s, d).select("post_id", "cell").repartition("cell").sortWithinPartitions("cell", "post_id"))
query("sort_t3_top", f"{EV}, {CELLN} select cell, n from c order by n desc, cell limit 7")(lambda s, d: _n(s, d).orderBy(F.desc("n"), "cell").limit(7))
query("sort_t4_top_per_group", f"{EV} select post_id, cell from (select *, row_number() over (partition by cell order by ts desc, post_id) as place from p) where place <= 2")(
    lambda s, d: e_cells(s, d).withColumn("place", F.row_number().over(Window.partitionBy("cell").orderBy(F.desc("ts"), "post_id"))).where("place <= 2").select("post_id", "cell")
)
query("sort_t5_paging", f"{EV}, {CELLN} select cell, n from c order by n desc, cell limit 10 offset 20")(lambda s, d: _n(s, d).orderBy(F.desc("n"), "cell").offset(20).limit(10))
query("sort_t6_ties", f"{EV}, {CELLN} select cell, n, row_number() over (order by n desc, cell)::int as place from c")(
    lambda s, d: _n(s, d).withColumn("place", F.row_number().over(Window.orderBy(F.desc("n"), "cell")))
)
_SA, _SB = f"select cell from p where {S.has('purchase')}", f"select cell from p where {S.has('view')}"


def _cells_with(s, d, term):
    return GRID.assign(V.relevant_posts(e_posts(s, d), Query((term,)))).select("cell")


for _key, _op, _fn in (
    ("set_o1_intersect", "intersect", lambda a, b: a.intersect(b)),
    ("set_o2_union", "union all", lambda a, b: a.unionByName(b)),
    ("set_o3_except", "except", lambda a, b: a.distinct().subtract(b)),
    ("set_o3_except_all", "except all", lambda a, b: a.exceptAll(b)),
    ("set_o5_intersect_all", "intersect all", lambda a, b: a.intersectAll(b)),
):
    query(_key, f"{EVT} {_SA} {_op} {_SB}")(lambda s, d, fn=_fn: fn(_cells_with(s, d, "purchase"), _cells_with(s, d, "view")))
query("set_o4_distinct", f"{EVT} select distinct cell from p where {S.has('purchase')}")(lambda s, d: _cells_with(s, d, "purchase").distinct())
query("set_o4_reingested", f"{EV} select post_id, cell from p")(lambda s, d: e_cells(s, d).unionByName(e_cells(s, d)).dropDuplicates(["post_id"]).select("post_id", "cell"))

# scalar functions

query(
    "fn_string",
    "select doc_id, lower(substr(source, 1, 4)) as head, length(text)::int as chars, replace(source, 's', 'S') as swapped, trim('  ' || lang || ' ') as lang, regexp_replace(source, '[0-9]+', '#') as masked from documents",
)(
    lambda s, d: table(s, d, "documents").select(
        "doc_id", F.lower(F.substring("source", 1, 4)).alias("head"), F.length("text").alias("chars"), F.translate("source", "s", "S").alias("swapped"),
        F.trim(F.concat(F.lit("  "), "lang", F.lit(" "))).alias("lang"), F.regexp_replace("source", "[0-9]+", "#").alias("masked"),
    )
)
query(
    "fn_date",
    "select event_id, hour(ts)::int as h, minute(ts)::int as m, (isodow(ts) - 1)::int as wd, date_trunc('hour', ts)::timestamp as hour_start, ts::date as day, ts + interval 90 minute as later from events",
)(
    lambda s, d: table(s, d, "events").select(
        "event_id", F.hour("ts").alias("h"), F.minute("ts").alias("m"), F.weekday("ts").alias("wd"), F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour_start"), F.to_date("ts").alias("day"),
        (F.col("ts") + F.expr("interval 90 minutes")).alias("later"),
    )
)
query(
    "fn_math",
    f"""{EV} select post_id, x // 7 as q, x % 7 as r, round(ln(x + 1), 9) as l, round(sqrt(y), 9) as s, greatest(x, y) as g, least(x, y) as m, (x >> 3) as sh, round(power(x / 1000.0::double, 2), 6) as p2,
    round(sqrt(power((x - 150000) * 0.111320 * cos(radians(40.75)), 2) + power((y - 150000) * 0.110540, 2)), 6) as metres from p""",
)(
    lambda s, d: e_posts(s, d).select(
        "post_id", F.expr("cast(x div 7 as int)").alias("q"), (F.col("x") % 7).alias("r"), F.round(F.log(F.col("x") + 1.0), 9).alias("l"), F.round(F.sqrt("y"), 9).alias("s"), F.greatest("x", "y").alias("g"),
        F.least("x", "y").alias("m"), F.shiftright("x", 3).alias("sh"), F.round(F.pow(F.col("x") / 1000.0, F.lit(2.0)), 6).alias("p2"),
        F.round(F.sqrt(F.pow((F.col("x") - 150_000) * 0.111320 * math.cos(math.radians(40.75)), F.lit(2.0)) + F.pow((F.col("y") - 150_000) * 0.110540, F.lit(2.0))), 6).alias("metres"),
    )
)
query(
    "fn_haversine",
    f"""{EV} select post_id, round(2 * 6371000 * asin(sqrt(power(sin(radians((y - 150000) / 1e6::double) / 2), 2) + cos(radians(40.6 + y / 1e6::double)) * cos(radians(40.75::double)) * power(sin(radians((x - 150000) / 1e6::double) / 2), 2))), 4) as metres from p""",
)(
    lambda s, d: e_posts(s, d).select(
        "post_id",
        F.round(
            2 * 6371000 * F.asin(F.sqrt(F.pow(F.sin(F.radians((F.col("y") - 150_000) / 1e6) / 2), F.lit(2.0)) + F.cos(F.radians(F.col("y") / 1e6 + 40.6)) * math.cos(math.radians(40.75)) * F.pow(F.sin(F.radians((F.col("x") - 150_000) / 1e6) / 2), F.lit(2.0)))),
            4,
        ).alias("metres"),
    )
)
query(
    "fn_array",
    f"{EVT} select post_id, len(terms)::int as n, list_contains(terms, 'click') as click, len(list_intersect(terms, ['click', 'u7']))::int as common, list_sort(terms)[1] as first_term, list_sum(list_transform(terms, lambda t: length(t)))::int as chars, len(list_filter(terms, lambda t: t[1] = 'u'))::int as users from p",
)(
    lambda s, d: e_posts(s, d).select("post_id", terms(F.col("content")).alias("t")).select(
        "post_id", F.size("t").alias("n"), F.array_contains("t", "click").alias("click"), F.size(F.array_intersect("t", F.array(F.lit("click"), F.lit("u7")))).alias("common"), F.array_sort("t")[0].alias("first_term"),
        F.aggregate("t", F.lit(0), lambda a, x: a + F.length(x)).alias("chars"), F.size(F.filter("t", lambda x: x.startswith("u"))).alias("users"),
    )
)
query("fn_json", "select event_id, json_extract_string(props, '$.k')::int as k, '{\"k\":' || json_extract_string(props, '$.k') || '}' as again from events")(
    lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k int").alias("p")).select("event_id", "p.k", F.to_json("p").alias("again"))
)
query("fn_tokens", f"{DO} select post_id, len(list_filter(string_split_regex(lower(content), '[^\\p{{L}}\\p{{N}}]+'), lambda t: t <> ''))::int as n from p")(
    lambda s, d: load_posts(s, d, "D").select("post_id", F.size(tokens(F.col("content"))).alias("n"))
)

# sources and sinks

query("source_pages", "select page_id as post_id, ((page_id * 7919 + 101) % 300000)::int as x from pages")(lambda s, d: P.page_posts(s, d).select("post_id", "x"))
_MARKUP = r"(?is)<script\b.*?</script>|<style\b.*?</style>|<!--.*?-->|<[^>]*>"
query("source_page_text", f"select page_id as post_id, trim(regexp_replace(regexp_replace(html, '{_MARKUP}', ' ', 'g'), '\\s+', ' ', 'g')) as content from pages")(lambda s, d: P.page_posts(s, d).select("post_id", "content"))
query("source_conversations", "select conv_id as post_id, string_agg(text, chr(10) order by turn, text) as content from conversations group by conv_id")(lambda s, d: P.conversation_posts(s, d).select("post_id", "content"))
for _form in ("json", "csv"):

    @query(f"source_feed_{_form}", f"{EV} select post_id, content, x, y from p")
    def _(s, d, form=_form):
        """Posts written as a feed and read back with the post schema."""
        path = fresh_path(s, "feed")
        own = e_posts(s, d)
        (own.write.option("header", True).csv(path) if form == "csv" else own.write.json(path))
        return P.read_feed(s, path, form).where("_corrupt is null").select("post_id", "content", "x", "y")


@query("source_view", f"{EV} select cell, count(*) as n from p where x < 150000 group by cell")
def _(s, d):
    e_cells(s, d).createOrReplaceTempView("area_posts")
    return s.sql("select cell, count(*) as n from area_posts where x < 150000 group by cell")


@query("sink_geojson")
def _(s, d):
    areas = A.search_areas(e_posts(s, d), Query(("purchase",)))
    path = fresh_path(s, "areas")
    P.write_geojson_lines(areas, path)
    return s.read.text(path)


@query("source_index_format", f"{EVT} select cell, count(*) as n from p where {S.has('error')} group by cell")
def _(s, d):
    """The stored index as a data source: the term of the query is pushed to its reader."""
    from ..operators.index import build_index, write_index
    from ..sources.index_source import register

    path = fresh_path(s, "index")
    write_index(build_index(e_posts(s, d), keep=True), path)
    register(s)
    return s.read.format("area_index").option("path", path).load().where("term = 'error'").groupBy("cell").agg(F.sum("n").alias("n"))


# geometry

_RECT = "((cell - 1) % 100) * 3000 as x0, ((cell - 1) // 100) * 3000 as y0"
query("geo_cell_rect", f"{EV}, {CELLN} select cell, {_RECT}, ((cell - 1) % 100) * 3000 + 3000 as x1, ((cell - 1) // 100) * 3000 + 3000 as y1 from c")(
    lambda s, d: _n(s, d).select("cell", *(v.alias(k) for k, v in G.cell_rect(F.col("cell")).items()))
)


def _rings(s):
    return gold(s).select("query_id", "poly_id", G.rect_ring(F.col("x0"), F.col("y0"), F.col("x1"), F.col("y1")).alias("ring"), "x0", "y0", "x1", "y1")


query("geo_measures", f"{EV}, {S.BOXES} select query_id, poly_id, 2.0 * (x1 - x0) * (y1 - y0) as area2, 2.0 * ((x1 - x0) + (y1 - y0)) as around, (x0 + x1) / 2.0::double as cx, (y0 + y1) / 2.0::double as cy from boxes")(
    lambda s, d: _boxes(s, d).select("query_id", "poly_id", G.twice_area(F.col("ring")).alias("area2"), G.perimeter(F.col("ring")).alias("around"), G.centroid(F.col("ring"))["x"].alias("cx"), G.centroid(F.col("ring"))["y"].alias("cy"))
)
_TOUCH = "a.x0 <= b.x1 and b.x0 <= a.x1 and a.y0 <= b.y1 and b.y0 <= a.y1"
_PAIR = f"{EV}, {S.BOXES} select a.query_id as a, b.query_id as b, a.poly_id as i, b.poly_id as j from boxes a join boxes b on a.query_id < b.query_id and {{}}"


def _boxes(s, d):
    """Boxes around each event word's posts in each cell, upper bounds open."""
    words = e_cells(s, d).where("content is not null and cell is not null").groupBy(F.substring_index("content", " ", 1).alias("query_id"), F.col("cell").alias("poly_id"))
    boxes = words.agg(F.min("x").alias("x0"), F.min("y").alias("y0"), (F.max("x") + 1).alias("x1"), (F.max("y") + 1).alias("y1"))
    return boxes.withColumn("ring", G.rect_ring(F.col("x0"), F.col("y0"), F.col("x1"), F.col("y1")))


def _pairs(s, d, test):
    """Pairs of two words' boxes that pass the test: boxes meet in the cells that they touch, a pair in the first it shares."""
    first = lambda c: F.floor(F.col(c) / 3000)
    sides = ("x0", "y0", "x1", "y1")
    listed = cut(_boxes(s, d), "boxes").withColumn("cx", F.explode(F.sequence(first("x0"), first("x1")))).withColumn("cy", F.explode(F.sequence(first("y0"), first("y1"))))
    one = listed.select("cx", "cy", F.col("query_id").alias("a"), F.col("poly_id").alias("i"), F.col("ring").alias("ra"), *(F.col(c).alias(f"a_{c}") for c in sides))
    two = listed.select("cx", "cy", F.col("query_id").alias("b"), F.col("poly_id").alias("j"), F.col("ring").alias("rb"), *(F.col(c).alias(f"b_{c}") for c in sides))
    shared = (F.col("cx") == F.greatest(first("a_x0"), first("b_x0"))) & (F.col("cy") == F.greatest(first("a_y0"), first("b_y0")))
    return one.join(two, ["cx", "cy"]).where("a < b").where(shared).where(test).select("a", "b", "i", "j")


query("geo_convex_intersects", _PAIR.format(_TOUCH))(lambda s, d: _pairs(s, d, G.convex_intersects(F.col("ra"), F.col("rb"))))
query("geo_polygon_intersects", _PAIR.format(_TOUCH))(lambda s, d: _pairs(s, d, G.polygons_intersect(F.col("ra"), F.col("rb"))))
query("geo_rect_overlap", _PAIR.format("a.x0 < b.x1 and b.x0 < a.x1 and a.y0 < b.y1 and b.y0 < a.y1"))(
    lambda s, d: _pairs(s, d, G.rect_overlap({c: F.col(f"a_{c}") for c in ("x0", "y0", "x1", "y1")}, {c: F.col(f"b_{c}") for c in ("x0", "y0", "x1", "y1")}))
)
query("geo_point_in_convex", f"{EV}, {S.GOLD} select query_id, poly_id, count(*) as n from p join gold on x >= x0 and x <= x1 and y >= y0 and y <= y1 group by all")(
    lambda s, d: _touching(e_posts(s, d), _rings(s)).where(G.point_in_convex(F.col("ring"), F.col("x"), F.col("y"))).groupBy("query_id", "poly_id").agg(F.count(F.lit(1)).alias("n"))
)
query("geo_wkt", f"{EV}, {S.BOXES} select query_id, poly_id, printf('POLYGON((%d.0 %d.0, %d.0 %d.0, %d.0 %d.0, %d.0 %d.0, %d.0 %d.0))', x0, y0, x1, y0, x1, y1, x0, y1, x0, y0) as wkt from boxes")(
    lambda s, d: _boxes(s, d).select("query_id", "poly_id", G.to_wkt(F.col("ring")).alias("wkt"))
)
query("geo_hull_area_aggregate")(lambda s, d: e_cells(s, d).groupBy("cell").agg(G.hull_area_of("x", "y").alias("area")))

# functions callable from SQL


@query("udf_dyadic_cover", f"select * from (values {', '.join(str(c) for c in dyadic_cover(9000, 9300))}) as v(prefix, length)")
def _(s, d):
    from ..functions.udtf import register

    register(s)
    lo, hi = SUNDAY_MORNING.minutes()[0]
    return s.sql(f"select prefix, length from dyadic_cover({lo}, {hi})")


@query("udf_tokens", f"{EV}, w as (select post_id, list_filter(string_split_regex(lower(content), '[^\\p{{L}}\\p{{N}}]+'), lambda t: t <> '') as found from p) select post_id, unnest(found) as term, unnest(range(len(found)))::int as at from w")
def _(s, d):
    from ..functions.udtf import register

    register(s)
    e_posts(s, d).createOrReplaceTempView("area_posts")
    return s.sql("select post_id, term, at from area_posts, lateral post_tokens(content)")


_FOUR = ", ".join(f"{v if m == 'bt' else f'round({v}, 9)'} as {m}" for m, v in S.SCORES.items())


@query("udf_sql_scores", f"{EVT}, {S.scored('bt', S.has('purchase'))} select cell, {_FOUR} from s0")
def _(s, d):
    """The three ratios as SQL functions, the binomial test as a column of a view."""
    from ..functions.udtf import register, score_view

    register(s)
    score_view(R.with_totals(A.scan_cells(e_posts(s, d), Query(("purchase",)))))
    return s.sql("""select cell, round(global_ratio(k, tot), 9) as gr, round(local_ratio(k, n), 9) as lr, round(harmonic_mean(k, n, tot), 9) as hm, bt
        from area_scores""")


@query("udf_search", f"{EVT}, {S.scored('hm', S.has('purchase', 'k7'))} select cell, k, n, round(score, 9) as score from s")
def _(s, d):
    """A search of two words as a table function."""
    from ..functions.udtf import register_search

    register_search(e_cells(s, d))
    return s.sql("select cell, k, n, round(score, 9) as score from area_search(array('purchase', 'k7'), 1)")
