"""Mixing sources to target weights by systematic sampling, DataFrame functions only.

Every document of a source has the same expected number of copies, target / size of the source. Documents stand in a
line of size classes; the line's running sum of expected copies starts at one random offset, and a document is taken
once for each whole number that its own share of the line crosses. The line is made of keys and sizes only; texts are
shuffled once, to meet the number of their copies.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, documents, word_count

#: Weights by place of the source in code-point order, repeating; no source passes CAP times its size.
WEIGHTS = (1, 2, 3)
CAP = 3
#: Lanes per size class, at least; and rows of the table per lane, so that a class which holds most rows is many groups.
LANES, LANE_ROWS = 64, 1_000_000


def size_class(size: Column) -> Column:
    """Sizes below 16 apart; above, the leading four bits and the number of bits."""
    bits = F.length(F.bin(size))
    return F.when(size < 16, size).otherwise(bits * 16 + F.call_function("shiftright", size, bits - 4))


def targets(totals: DataFrame, cap: int = CAP, weights: tuple = WEIGHTS) -> DataFrame:
    """``totals`` (source, source_size) with place, weight and target.

    Shares by weight, stopped at ``cap`` times the size, the excess shared again, end at min(cap * size, level * weight)
    for one level. In order of cap * size / weight the stopped sources come first, so running sums find the level.
    """
    w = F.lit(None).cast("int")
    ranked = totals.withColumn("place", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    for i, value in enumerate(weights):
        w = F.when((F.col("place") - 1) % len(weights) == i, value).otherwise(w)
    line = Window.orderBy(F.col("limit") / F.col("weight"), "place")
    before = line.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    level = (F.sum("source_size").over(everything) - F.coalesce(F.sum("limit").over(before), F.lit(0))) / (
        F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    )
    levelled = (
        ranked.withColumn("weight", w)
        .withColumn("limit", F.lit(cap) * F.col("source_size"))
        .withColumn("level", level)
        .withColumn("free", F.col("level") * F.col("weight") <= F.col("limit"))
        .withColumn("level", F.first(F.when(F.col("free"), F.col("level")), ignorenulls=True).over(line.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    )
    return levelled.select(
        "source",
        "source_size",
        "place",
        "weight",
        F.when(F.col("source_size") == 0, F.lit(0.0)).otherwise(F.least(F.col("limit").cast("double"), F.col("level") * F.col("weight"))).alias("target"),
    )


def _keys(docs: DataFrame) -> tuple[Column, Column]:
    """Two independent hashes of a whole row; rows that are alike in both are the same."""
    return F.xxhash64(*docs.columns), F.xxhash64(F.lit(1), *docs.columns)


def planned(docs: DataFrame, seed: int = 7) -> DataFrame:
    """doc_id, size, key_a, key_b, rows, source_size, target, rate, offset, ahead of each distinct row of ``docs``: its
    ``rows`` repetitions stand at ahead + 1 to ahead + rows in its source's line, which starts at ``offset``.

    A null text has no words, a null source is a source, a null doc_id is one more id. An empty table gives no rows.
    """
    key_a, key_b = _keys(docs)
    mark = F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.coalesce(F.col("text"), F.lit(""))).cast("binary"))
    slim = docs.select("doc_id", "source", word_count().alias("size"), mark.alias("mark"), key_a.alias("key_a"), key_b.alias("key_b"))
    sized = cut(slim.groupBy(*slim.columns).agg(F.count(F.lit(1)).alias("rows")), "sized")
    total = sized.agg(F.sum("rows")).first()[0] or 0
    lanes = max(LANES, total // LANE_ROWS)
    spread = F.conv(F.substring("mark", 1, 8), 16, 10).cast("long") % lanes
    laned = sized.withColumns({"class": size_class(F.col("size")), "lane": spread.cast("int")})
    counts = laned.groupBy("source", "class", "lane").agg(F.sum("rows").alias("n"), F.sum(F.col("size") * F.col("rows")).alias("words"))
    shares = targets(counts.groupBy("source").agg(F.sum("words").alias("source_size")))
    before = Window.partitionBy("source").orderBy("class", "lane").rowsBetween(Window.unboundedPreceding, -1)
    line = counts.select(F.col("source").alias("line_source"), F.col("class").alias("line_class"), F.col("lane").alias("line_lane"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("so_far"))
    named = shares.select(F.col("source").alias("share_source"), "source_size", "target", "place")
    group = Window.partitionBy("source", "class", "lane").orderBy("size", F.col("doc_id").asc_nulls_last(), "mark", "key_a", "key_b").rowsBetween(Window.unboundedPreceding, -1)
    same = F.col("source").eqNullSafe(F.col("line_source")) & (F.col("class") == F.col("line_class")) & (F.col("lane") == F.col("line_lane"))
    return (
        laned.withColumn("in_lane", F.coalesce(F.sum("rows").over(group), F.lit(0)))
        .join(line, same)
        .join(named, F.col("source").eqNullSafe(F.col("share_source")))
        .withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
        .withColumn("offset", F.pmod((F.col("place") * 5 + seed) * 0.618034, F.lit(1.0)))
        .select("doc_id", "size", "key_a", "key_b", "rows", "source_size", "target", "rate", "offset", (F.col("so_far") + F.col("in_lane")).alias("ahead"))
    )


def _crossed(start: Column, end: Column) -> Column:
    """Whole numbers that the line crosses between two positions."""
    return (F.floor(end * F.col("rate") + F.col("offset")) - F.floor(start * F.col("rate") + F.col("offset"))).cast("long")


def mix(docs: DataFrame, seed: int = 7) -> DataFrame:
    """The mixed corpus: each row of ``docs`` as often as it is taken; repetitions of a row are counted together. A null
    text has no words; an empty table stays empty."""
    taken = planned(docs, seed).select(F.col("key_a").alias("__a"), F.col("key_b").alias("__b"), _crossed(F.col("ahead"), F.col("ahead") + F.col("rows")).alias("__copies"))
    key_a, key_b = _keys(docs)
    # grouping by the keys first merges repetitions before the shuffle, and leaves rows where the join wants them
    whole = docs.select(key_a.alias("__a"), key_b.alias("__b"), F.struct(*docs.columns).alias("__row")).groupBy("__a", "__b").agg(F.first("__row").alias("__row"))
    found = whole.join(taken.where("__copies > 0"), ["__a", "__b"])
    return found.withColumn("__nth", F.explode(F.sequence(F.lit(1).cast("long"), F.col("__copies")))).select("__row.*")


def op4_mixing(spark, sf_dir: str) -> DataFrame:
    """One row per document; repeated rows are listed one by one, each with the copies of its own place in the line."""
    one = planned(documents(spark, sf_dir).select("doc_id", "text", "source")).withColumn("nth", F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows"))))
    at = F.col("ahead") + F.col("nth")
    return one.select("doc_id", "size", "source_size", "target", (_crossed(at - 1, at) * F.col("size")).alias("taken"))


OP4_SQL = r"""
with d as (
  select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size,
         md5(coalesce(doc_id::varchar, '') || coalesce(text, '')) as mark
  from documents),
c as (
  select *, case when size < 16 then size else length(bin(size)) * 16 + (size >> (length(bin(size)) - 4)) end as cls,
         ('0x' || substr(mark, 1, 8))::bigint % (select greatest(64, count(*) // 1000000) from d) as lane
  from d),
s as (
  select source, sum(size)::bigint as source_size, row_number() over (order by source nulls last) as place,
         (row_number() over (order by source nulls last) - 1) % 3 + 1 as weight
  from c group by source),
v as (
  select *, (sum(source_size) over () - coalesce(sum(3 * source_size) over w, 0))::double
            / (sum(weight) over () - coalesce(sum(weight) over w, 0))::double as level
  from s window w as (order by 3 * source_size / weight, place rows between unbounded preceding and 1 preceding)),
f as (
  select source, source_size, place, case when source_size = 0 then 0.0 else
         least((3 * source_size)::double, weight * (select min_by(level, 3 * source_size / weight) from v where level * weight <= 3 * source_size)) end as target
  from v),
n as (
  select c.*, row_number() over (partition by c.source order by cls, lane, size, doc_id nulls last, mark) as place_in_line from c),
r as (
  select n.doc_id, n.size, f.source_size, f.target, place_in_line as spot,
         case when f.source_size > 0 then f.target / f.source_size else 0.0 end as rate,
         (f.place * 5 + 7) * 0.618034::double - floor((f.place * 5 + 7) * 0.618034::double) as u
  from n join f on n.source is not distinct from f.source)
select doc_id, size, source_size, target,
       ((floor(spot * rate + u) - floor((spot - 1) * rate + u)) * size)::bigint as taken
from r
"""

