"""One query per streaming operator, run over a bounded stream to its end; each equals its batch twin in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.text import contains_all, terms
from ..operators.index import cell_counts, read_index
from ..sources.posts import load_posts
from ..sources.scratch import fresh_path
from ..streaming import posts_stream as T
from . import sqltext as S
from .registry import query

EV, EVT = f"with {S.posts('E', terms=False)}", f"with {S.posts('E')}"


def _stream(spark, d, files=None):
    return T.read_stream(spark, T.write_feed(load_posts(spark, d, "E")), files)


def _naive(*columns):
    return [F.col(c).cast("timestamp_ntz").alias(c) for c in columns]


@query("stream_st1_segments", f"{EVT}, w as (select unnest(terms) as term, cell from p) select term, cell, count(*) as n from w group by term, cell")
def _(spark, d):
    """Batches of two files, of which every second one brings posts of days that are there already."""
    path, feed = fresh_path(spark, "index"), fresh_path(spark, "feed")
    posts = load_posts(spark, d, "E").withColumn("late", (F.col("post_id") % 7 == 0).cast("int"))
    posts.repartitionByRange(6, "late", "ts").sortWithinPartitions("late", "ts").drop("late").write.parquet(feed)
    T.index_segments(T.read_stream(spark, feed, 2), path)
    return read_index(spark, path).postings.groupBy("term", "cell").agg(F.sum("n").alias("n"))


@query("stream_st2_watermark", f"{EV} select date_trunc('day', ts)::timestamp as start, count(*) as n from p group by 1 having date_trunc('day', ts)::timestamp + interval 1 day <= (select max(ts) - interval 1 hour from p)")
def _(spark, d):
    return T.finish(T.closed_windows(_stream(spark, d))).select(*_naive("start"), "n")


@query("stream_st3_tumbling", f"{EVT}, w as (select unnest(terms) as term, cell, ts from p) select date_trunc('day', ts)::timestamp as start, cell, term, count(*) as n from w group by all")
def _(spark, d):
    return T.finish(T.tumbling(_stream(spark, d)), "complete").select(*_naive("start"), "cell", "term", "n")


@query("stream_st4_sliding", f"{EV} select date_trunc('hour', ts)::timestamp - h * interval 1 hour as start, cell, count(*) as n from p, range(6) as q(h) group by all")
def _(spark, d):
    return T.finish(T.sliding(_stream(spark, d)), "complete").select(*_naive("start"), "cell", "n")


@query(
    "stream_st5_sessions",
    f"""{EV}, g as (select cell, ts, coalesce((ts - lag(ts) over (partition by cell order by ts) >= interval 30 minute)::int, 1) as new from p),
    s as (select *, sum(new) over (partition by cell order by ts, new desc rows unbounded preceding) as nth from g)
    select min(ts)::timestamp as start, (max(ts) + interval 30 minute)::timestamp as "end", cell, count(*) as n from s group by cell, nth""",
)
def _(spark, d):
    return T.finish(T.sessions(_stream(spark, d)), "complete").select(*_naive("start", "end"), "cell", "n")


@query("stream_st6_late", f"{EV} select date_trunc('day', ts)::timestamp as start, count(*) as n from p group by all")
def _(spark, d):
    """Posts that come out of order are counted, as nothing has been closed yet: whole results without a watermark."""
    posts = load_posts(spark, d, "E")
    late = posts.withColumn("late", (F.col("post_id") % 7 == 0).cast("int"))
    path = fresh_path(spark, "feed")
    late.repartitionByRange(6, "late", "ts").sortWithinPartitions("late", "ts").drop("late").write.parquet(path)
    stream = T.read_stream(spark, path, 2)
    counted = stream.groupBy(F.window("t", "1 day")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "n")
    return T.finish(counted, "complete").select(*_naive("start"), "n")


@query("stream_st7_dedup", f"{EV} select post_id from p")
def _(spark, d):
    posts = load_posts(spark, d, "E")
    return T.finish(T.first_seen(T.read_stream(spark, T.write_feed(posts.unionByName(posts)))).select("post_id"))


_BURSTS = f"""{EVT}, g as (
      select cell, to_timestamp(floor(epoch(ts) / 21600) * 21600)::timestamp as start, count(*) filter (where {S.has('purchase')}) as k, count(*) as n from p group by all),
    h as (select *, coalesce(sum(k) over w, 0)::bigint as past_k, coalesce(sum(n) over w, 0)::bigint as past_n from g
      window w as (partition by cell order by start rows between unbounded preceding and 1 preceding)),
    i as (select *, past_k::double as tot, past_n::double as total from h),
    j as (select *, case when k <= 0 or tot <= 0 or tot >= total then 1.0 else {S.TAIL} end as tail from i)
    select cell, start, k, n, past_k, past_n, {S.SCORES['bt']} as score from j"""


@query("stream_st8_bursts", _BURSTS)
def _(spark, d):
    found = T.finish(T.bursts(_stream(spark, d), contains_all(terms(F.col("content")), ("purchase",))))
    return found.select("cell", *_naive("start"), "k", "n", "past_k", "past_n", "score")


@query("stream_st9_standing", f"""{EVT}, {S.scored('hm', S.has('purchase'), least=0)}
    select cell, k, n, {', '.join(f"round({S.SCORES[m]}, 9) as {m}" for m in ('gr', 'lr', 'hm'))} from s0""")
def _(spark, d):
    """The scores of a query that stands, renewed with every batch."""
    counts = T.standing_counts(_stream(spark, d, 3), contains_all(terms(F.col("content")), ("purchase",)))
    kept = T.finish(counts, "complete", T.standing_scores)
    return kept.select("cell", "k", "n", *(F.round(m, 9).alias(m) for m in ("gr", "lr", "hm")))


@query("stream_st10_static_join", f"{EV}, c as (select cell, count(*) as n_posts from p group by cell) select post_id, cell, n_posts from p join c using (cell)")
def _(spark, d):
    return T.finish(T.with_cell_stats(_stream(spark, d), cell_counts(load_posts(spark, d, "E"))).select("post_id", "cell", "n_posts"))


@query("stream_st10_interval_join", f"{EVT} select a.post_id as a, b.post_id as b from p a join p b on a.cell = b.cell and b.ts > a.ts and b.ts <= a.ts + interval 60 minute where list_contains(a.terms, 'click') and list_contains(b.terms, 'view')")
def _(spark, d):
    posts = load_posts(spark, d, "E")
    one, two = (T.write_feed(posts.where(contains_all(terms(F.col("content")), (w,)))) for w in ("click", "view"))
    return T.finish(T.echoes(T.read_stream(spark, one), T.read_stream(spark, two), 60))
