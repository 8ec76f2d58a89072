"""Functions and views callable from SQL: covers, tokens, searches and scores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from .scores import score
from .text import tokens
from .time import dyadic_cover

MEASURES = ("gr", "lr", "hm", "bt")


class DyadicCover:
    def eval(self, low: int, high: int):
        yield from dyadic_cover(low, high)


class PostTokens:
    def eval(self, content: str):
        import re

        words = re.findall(r"[^\W_]+", (content or "").lower())
        yield from ((w, i) for i, w in enumerate(words))


def register(spark: SparkSession) -> None:
    """dyadic_cover(low, high), post_tokens(content); global_ratio, local_ratio, harmonic_mean of counts."""
    spark.udtf.register("dyadic_cover", udtf(DyadicCover, returnType="prefix: int, length: int"))
    spark.udtf.register("post_tokens", udtf(PostTokens, returnType="term: string, at: int"))
    for name, args, body in (
        ("global_ratio", "k double, tot double", "if(tot > 0, k / tot, 0d)"),
        ("local_ratio", "k double, n double", "if(n > 0, k / n, 0d)"),
        ("harmonic_mean", "k double, n double, tot double", "if(k > 0 and n > 0 and tot > 0, 2 * k / (n + tot), 0d)"),
    ):
        spark.sql(f"create or replace temporary function {name}({args}) returns double return {body}")


def score_view(cells: DataFrame, name: str = "area_scores") -> None:
    """View of ``cells`` (k, n, tot, total and others) with a column for each measure, the binomial test included."""
    k, n, tot, total = (F.col(c).cast("double") for c in ("k", "n", "tot", "total"))
    cells.withColumns({m: score(m, k, n, tot, total) for m in MEASURES}).createOrReplaceTempView(name)


def register_search(posts: DataFrame, name: str = "area_search") -> None:
    """Table function name(words, at_least): the cells of ``posts`` (cell, content) that hold that many posts with all words
    of the array, with their counts and harmonic means. It is SQL throughout, so filters and sorts around it are planned with it."""
    posts.where("cell is not null").select("cell", tokens(F.col("content")).alias("tokens")).createOrReplaceTempView(f"{name}_posts")
    posts.sparkSession.sql(f"""
        create or replace temporary function {name}(words array<string>, at_least bigint) returns table (cell int, k bigint, n bigint, score double)
        return with marked as (select cell, size(array_except({name}.words, tokens)) = 0 as hit from {name}_posts),
          counts as (select cell, count_if(hit) as k, count(*) as n from marked group by cell),
          summed as (select cell, k, n, sum(k) over () as tot from counts)
        select cell, k, n, if(k > 0, 2d * k / (n + tot), 0d) from summed where k >= {name}.at_least""")
