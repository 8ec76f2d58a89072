"""Posts as a stream: daily index segments, windowed counts, sessions, late and repeated posts, bursts, standing queries.

Times of the given tables have no zone; event time is their cast to a timestamp, in UTC sessions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scores import bt_of, log_p_value, score_gr, score_hm, score_lr
from ..functions.text import terms
from ..operators.index import append_segment, build_index, write_index
from ..operators.partition import GRID
from ..sources.posts import POST
from ..sources.scratch import fresh_path


def write_feed(posts: DataFrame, days_per_file: int = 3) -> str:
    """Posts as a folder of files in order of time, a stand-in for a feed; returns its path."""
    path = fresh_path(posts.sparkSession, "feed")
    lined = posts.withColumn("__part", F.floor(F.unix_date(F.col("ts").cast("date")) / days_per_file))
    lined.repartitionByRange(8, "__part").sortWithinPartitions("ts", "post_id").drop("__part").write.parquet(path)
    return path


def read_stream(spark: SparkSession, path: str, files_per_batch: int | None = None) -> DataFrame:
    """A stream of posts with event time ``t``."""
    reader = spark.readStream.schema(POST)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    return reader.parquet(path).withColumn("t", F.col("ts").cast("timestamp"))


def finish(stream: DataFrame, mode: str = "append", renew=lambda batch: batch) -> DataFrame:
    """Run a bounded stream to its end. Appended rows go to files; whole results to a table of the last batch, after
    ``renew`` worked on it."""
    spark = stream.sparkSession
    out, state = fresh_path(spark, "out"), fresh_path(spark, "state")
    if mode == "append":
        stream.writeStream.format("parquet").option("checkpointLocation", state).outputMode("append").trigger(availableNow=True).start(out).awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def keep(batch: DataFrame, batch_id: int) -> None:
        renew(batch).write.mode("overwrite").parquet(f"{out}/{batch_id:09d}")
        done.append(batch_id)

    done: list[int] = []
    stream.writeStream.foreachBatch(keep).option("checkpointLocation", state).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    last = done[-1:] if mode == "complete" else done
    if not done:
        return renew(spark.createDataFrame([], stream.schema))
    return spark.read.parquet(*(f"{out}/{i:09d}" for i in last))


def index_segments(posts: DataFrame, path: str) -> None:
    """Keep an index up to date from a stream, late posts included. A batch is named by its number: run again, it changes
    nothing, and a failed one is written anew."""
    spark = posts.sparkSession
    empty = spark.createDataFrame([], POST)
    write_index(build_index(empty), path)
    state = fresh_path(spark, "state")

    def add(batch: DataFrame, batch_id: int) -> None:
        append_segment(spark, path, batch.select(*POST.names), f"stream-{batch_id}")

    posts.writeStream.foreachBatch(add).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()


def tumbling(posts: DataFrame, length: str = "1 day") -> DataFrame:
    wide = GRID.assign(posts).select("t", "cell", F.explode(terms(F.col("content"))).alias("term"))
    return wide.groupBy(F.window("t", length), "cell", "term").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "cell", "term", "n")


def sliding(posts: DataFrame, length: str = "6 hours", step: str = "1 hour") -> DataFrame:
    counted = GRID.assign(posts).groupBy(F.window("t", length, step), "cell").agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("window.start").alias("start"), "cell", "n")


def sessions(posts: DataFrame, gap: str = "30 minutes") -> DataFrame:
    counted = GRID.assign(posts).groupBy(F.session_window("t", gap), "cell").agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "cell", "n")


def closed_windows(posts: DataFrame, delay: str = "1 hour", length: str = "1 day") -> DataFrame:
    """Counts of windows that the watermark has passed; later posts for them are dropped."""
    counted = posts.withWatermark("t", delay).groupBy(F.window("t", length)).agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("window.start").alias("start"), "n")


def first_seen(posts: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each post once, as long as repeats come within the delay."""
    return posts.withWatermark("t", delay).dropDuplicatesWithinWatermark(["post_id"])


def standing_counts(posts: DataFrame, hit) -> DataFrame:
    """(cell, k, n) of a query that stands while posts come in."""
    return GRID.assign(posts).groupBy("cell").agg(F.count_if(hit).alias("k"), F.count(F.lit(1)).alias("n"))


def standing_scores(counts: DataFrame) -> DataFrame:
    """``standing_counts`` of one batch with the scores gr, lr and hm of every cell; the sum runs over one row per cell."""
    k, n, tot = F.col("k").cast("double"), F.col("n").cast("double"), F.col("tot").cast("double")
    summed = counts.withColumn("tot", F.sum("k").over(Window.partitionBy()))
    return summed.select("cell", "k", "n", score_gr(k, tot).alias("gr"), score_lr(k, n).alias("lr"), score_hm(k, n, tot).alias("hm"))


def with_cell_stats(posts: DataFrame, cell_stats: DataFrame) -> DataFrame:
    """Stream posts beside the stored number of posts of their cell."""
    return GRID.assign(posts).join(cell_stats, "cell")


def echoes(left: DataFrame, right: DataFrame, minutes: int = 5) -> DataFrame:
    """Pairs of posts of two streams in one cell, the right one up to ``minutes`` after the left one.

    Posts meet by cell and span of twice the minutes: a left post lists the one or two spans that its minutes touch, a
    right post stands in one, so no pair is found twice and a busy cell is spread over its spans.
    """
    span = lambda t: F.floor(F.unix_seconds(t) / (120 * minutes))
    until = F.col("t") + F.expr(f"interval {minutes} minutes")
    a = GRID.assign(left).withWatermark("t", "1 hour").select(F.col("post_id").alias("a"), F.col("t").alias("ta"), F.col("cell").alias("ca"), F.explode(F.sequence(span(F.col("t")), span(until))).alias("sa"))
    b = GRID.assign(right).withWatermark("t", "1 hour").select(F.col("post_id").alias("b"), F.col("t").alias("tb"), F.col("cell").alias("cb"), span(F.col("t")).alias("sb"))
    near = (F.col("ca") == F.col("cb")) & (F.col("sa") == F.col("sb")) & (F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr(f"interval {minutes} minutes"))
    return a.join(b, near).select("a", "b")


def bursts(posts: DataFrame, hit, hours: int = 6) -> DataFrame:
    """(cell, start, k, n, score): windows of a cell scored by the binomial test against all earlier posts of that cell.

    State per cell: relevant and all posts so far. A batch's windows are taken in order of time.
    """
    from pyspark.sql.streaming import StatefulProcessor

    spark = posts.sparkSession
    provider = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", provider)

    class History(StatefulProcessor):
        def init(self, handle) -> None:
            self.past = handle.getValueState("past", "k long, n long")

        def handleInputRows(self, key, rows, timer_values):
            import pandas as pd

            own = pd.concat(list(rows)).sort_values("start")
            k0, n0 = self.past.get() if self.past.exists() else (0, 0)
            out = []
            for start, part in own.groupby("start"):
                k, n = int(part["hit"].sum()), len(part)
                out.append((key[0], start, k, n, k0, n0))
                k0, n0 = k0 + k, n0 + n
            self.past.update((k0, n0))
            yield pd.DataFrame(out, columns=["cell", "start", "k", "n", "past_k", "past_n"])

        def close(self) -> None:
            pass

    start = F.timestamp_seconds(F.floor(F.unix_seconds("t") / (hours * 3600)) * (hours * 3600))
    rows = GRID.assign(posts).select("cell", start.alias("start"), hit.cast("int").alias("hit"))
    walked = rows.groupBy("cell").transformWithStateInPandas(
        statefulProcessor=History(), outputStructType="cell int, start timestamp, k long, n long, past_k long, past_n long", outputMode="Append", timeMode="None"
    )
    k, n, tot, N = (F.col(c).cast("double") for c in ("k", "n", "past_k", "past_n"))
    return walked.withColumn("score", bt_of(log_p_value(k, n, tot, N)))
