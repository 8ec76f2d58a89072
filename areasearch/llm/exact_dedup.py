"""Exact deduplication in three skew-safe merges, DataFrame functions only.

Texts are equal when they are identical without white space (null counts as empty). Of equal texts the row with the
most code points stays, then the smallest doc_id (null last), then any one of fully repeated rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE, cut, documents, fresh, id_map, marked_by, partitions, text_or_empty


def _keyed(docs: DataFrame, salts: int) -> DataFrame:
    norm = F.regexp_replace(text_or_empty(), f"{SPACE}+", "")
    return docs.withColumn("norm", norm).select(
        "*",
        F.sha2("norm", 256).alias("digest"),
        F.xxhash64("norm").alias("second"),
        F.length(text_or_empty()).cast("long").alias("chars"),
        F.pmod(F.xxhash64(F.lit(11), "doc_id"), F.lit(salts)).cast("int").alias("salt"),
    )


def winners(docs: DataFrame, salts: int) -> DataFrame:
    """One row per distinct normalised text: digest, second, keep_id, keep_chars, group_size, salts.

    The group key holds the whole normalised text at every stage, so two texts of one digest never merge. Stage one is
    the aggregate's map-side half, stage two merges what a digest has within one salt, stage three merges at most
    ``salts`` rows of each text.
    """
    rows = _keyed(docs.select("doc_id", "text"), salts)
    salted = rows.groupBy("digest", "second", "norm", "salt", "chars").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("least"))
    rank = F.struct(F.col("chars"), F.col("least").isNotNull(), -F.col("least"))
    return (
        salted.groupBy("digest", "second", "norm")
        .agg(
            F.max_by("least", rank).alias("keep_id"),
            F.max("chars").alias("keep_chars"),
            F.sum("n").alias("group_size"),
            F.collect_set("salt").alias("salts"),
        )
        .drop("norm")
    )


def _judged(docs: DataFrame, best: DataFrame, salts: int) -> DataFrame:
    """doc_id, keep_id, group_size, kept and digest of each row, from the winners. Rows that are alike in id and text are
    counted before they are matched and listed again afterwards."""
    spread = best.withColumn("salt", F.explode("salts")).drop("salts")
    slim = _keyed(docs.select("doc_id", "text"), salts).groupBy("doc_id", "digest", "second", "chars", "salt").agg(F.count(F.lit(1)).alias("rows"))
    is_best = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("chars") == F.col("keep_chars"))
    joined = slim.join(spread, ["digest", "second", "salt"]).withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows"))))
    return joined.select("doc_id", "keep_id", "group_size", (is_best & (F.col("copy") == 1)).alias("kept"), "digest")


def exact_groups(docs: DataFrame, salts: int | None = None) -> DataFrame:
    """Per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    A null text counts as empty, and all empty texts are equal. Of fully repeated rows one is kept. A null doc_id loses
    ties; an empty table gives no rows.
    ``salts`` splits the rows of one text over so many keys, in the merge and in the way back; default: the session's
    shuffle partitions.
    """
    salts = salts or max(8, partitions(docs.sparkSession))
    return _judged(docs, winners(docs, salts), salts).withColumnRenamed("digest", "text_sha256")


def keep_distinct(docs: DataFrame, salts: int | None = None) -> DataFrame:
    """The rows of ``docs`` that stay, all columns.

    Rows whose id is not in the bit map of dropped ids stay where they are; only the others are matched with the winners.
    """
    salts = salts or max(8, partitions(docs.sparkSession))
    digest, second, copy, suspect = fresh(docs, "digest", "second", "copy", "suspect")
    best = cut(winners(docs, salts), "winners")
    dropped = cut(_judged(docs, best, salts).where("not kept").select("doc_id"), "dropped")
    marked = marked_by(docs, id_map(dropped), suspect)
    norm = F.regexp_replace(text_or_empty(), f"{SPACE}+", "")
    keyed = marked.where(F.col(suspect)).select(*docs.columns).withColumns({digest: F.sha2(norm, 256), second: F.xxhash64(norm)})
    first = best.select(F.col("digest").alias("__d"), F.col("second").alias("__s"), F.col("keep_id").alias("__k"), F.col("keep_chars").alias("__c"))
    same = (F.col(digest) == F.col("__d")) & (F.col(second) == F.col("__s")) & F.col("doc_id").eqNullSafe(F.col("__k")) & (F.length(text_or_empty()) == F.col("__c"))
    one = Window.partitionBy("doc_id", digest, second).orderBy(F.lit(1))
    held = keyed.join(first, same, "left_semi").withColumn(copy, F.row_number().over(one)).where(F.col(copy) == 1)
    return marked.where(~F.col(suspect)).select(*docs.columns).unionByName(held.select(*docs.columns))


def op9_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return exact_groups(documents(spark, sf_dir))


OP9_SQL = r"""
with t as (
  select doc_id, length(coalesce(text, '')) as chars,
         regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g') as norm
  from documents),
r as (
  select *, row_number() over (partition by norm order by chars desc, doc_id nulls last) as place,
         first_value(doc_id) over (partition by norm order by chars desc, doc_id nulls last) as keep_id,
         count(*) over (partition by norm) as group_size
  from t)
select doc_id, keep_id, group_size, place = 1 as kept, sha256(norm) as text_sha256 from r
"""
