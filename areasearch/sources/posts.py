"""Located posts (post_id, content, x, y, ts) derived from the given tables, and other inputs and outputs.

The tables hold no coordinates; integer arithmetic on keys gives each row a place in micro-degrees, the same in any
engine. 'D' makes posts of documents, 'E' of events, 'O' of order lines.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

POST = T.StructType(
    [
        T.StructField("post_id", T.LongType()),
        T.StructField("content", T.StringType()),
        T.StructField("x", T.IntegerType()),
        T.StructField("y", T.IntegerType()),
        T.StructField("ts", T.TimestampNTZType()),
    ]
)
COLUMNS = ("post_id", "content", "x", "y", "ts")
#: Event words in the order of their hot spots.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
LANGUAGES = ("en", "de", "fr")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _jx(i: Column, s: int) -> Column:
    return (i * 7919) % s + (i * 104729) % s


def _jy(i: Column, s: int) -> Column:
    return (i * 611953) % s + (i * 1299709) % s


def _background(i: Column) -> tuple[Column, Column]:
    return (i * 7919 + 101) % 300_000, (i * 15485863 + 977) % 300_000


def _posts(df: DataFrame, post_id: Column, content: Column, x: Column, y: Column, ts: Column) -> DataFrame:
    return df.select(post_id.cast("long").alias("post_id"), content.alias("content"), x.cast("int").alias("x"), y.cast("int").alias("y"), ts.alias("ts"))


def document_posts(spark: SparkSession, sf_dir: str) -> DataFrame:
    times = table(spark, sf_dir, "events").select("event_id", "ts")
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    i = F.col("doc_id")
    place = reduce(lambda acc, kv: F.when(F.col("lang") == kv[1], kv[0]).otherwise(acc), enumerate(LANGUAGES), F.lit(3))
    bx, by = _background(i)
    own = i % 4 != 0
    x = F.when(own, 45_000 + 60_000 * place + _jx(i, 3000)).otherwise(bx)
    y = F.when(own, 60_000 + 120_000 * (F.substring("source", 4, 9).cast("int") % 2) + _jy(i, 3000)).otherwise(by)
    return _posts(docs.join(times, docs["doc_id"] == times["event_id"], "left"), i, F.col("text"), x, y, F.col("ts"))


def event_posts(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "props")
    i = F.col("event_id")
    place = reduce(lambda acc, kv: F.when(F.col("event_type") == kv[1], kv[0]).otherwise(acc), enumerate(EVENT_TYPES), F.lit(None).cast("int"))
    bx, by = _background(i)
    x = F.when(i % 5 == 0, 147_000 + _jx(i, 3000)).when(i % 5 <= 2, 27_000 + 60_000 * place + _jx(i, 3000)).otherwise(bx)
    y = F.when(i % 5 == 0, 147_000 + _jy(i, 3000)).when(i % 5 <= 2, 237_000 + _jy(i, 3000)).otherwise(by)
    content = F.concat("event_type", F.lit(" k"), F.get_json_object("props", "$.k"), F.lit(" u"), (F.col("user_id") % 50).cast("string"))
    return _posts(e, i, content, x, y, F.col("ts"))


def order_posts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One post per order line; of two lines with one id the earlier shipped stays."""
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_type", "p_brand")
    df = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    brand = F.substring("p_brand", 7, 9).cast("long")
    order = F.col("l_orderkey")
    h = F.when(order % 4 == 0, brand - 1).otherwise(F.col("c_nationkey").cast("long"))
    x = 20_000 + 60_000 * (h % 5) + (F.col("l_suppkey") * 31 + order * 7919) % 9000 + (order * 104729) % 9000
    y = 20_000 + 60_000 * F.floor(h / 5) + (order * 611953) % 9000 + (order * 1299709 + F.col("l_partkey")) % 9000
    post_id = ((order * 8 + F.col("l_linenumber")) * 20_000 + F.col("l_partkey")) * 1000 + F.col("l_suppkey")
    content = F.concat_ws(" ", "p_name", F.lower("p_type"), F.concat(F.lit("brand"), brand), F.concat(F.lit("nation"), "c_nationkey"))
    posts = _posts(df, post_id, content, x, y, F.col("l_shipdate"))
    first = Window.partitionBy("post_id").orderBy("ts")
    return posts.withColumn("nth", F.row_number().over(first)).where("nth = 1").drop("nth")


def load_posts(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return {"D": document_posts, "E": event_posts, "O": order_posts}[kind](spark, sf_dir)


def page_posts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """HTML pages as posts: text without scripts, styles, comments and tags; placed like background events."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    bare = F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1>|<!--.*?-->|<[^>]*>", " ")
    bx, by = _background(F.col("page_id"))
    return _posts(pages, F.col("page_id"), F.trim(F.regexp_replace(bare, r"\s+", " ")), bx, by, F.lit(None).cast("timestamp_ntz"))


def conversation_posts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as posts: turns in order, joined by line ends."""
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "text")
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("turn", "text"))), lambda t: t["text"])
    whole = turns.groupBy("conv_id").agg(F.array_join(ordered, "\n").alias("text"))
    bx, by = _background(F.col("conv_id"))
    return _posts(whole, F.col("conv_id"), F.col("text"), bx, by, F.lit(None).cast("timestamp_ntz"))


def read_feed(spark: SparkSession, path: str, form: str = "json") -> DataFrame:
    """Post files of a feed as JSON lines or CSV with the post schema; lines that don't parse are kept in ``_corrupt``."""
    schema = T.StructType([*POST.fields, T.StructField("_corrupt", T.StringType())])
    reader = spark.read.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt")
    return reader.option("header", True).csv(path) if form == "csv" else reader.json(path)


def write_geojson_lines(areas: DataFrame, path: str) -> None:
    """One feature per line; ``areas`` has area_id, ring and score."""
    geojson(areas).select("feature").write.text(path)


def geojson(areas: DataFrame) -> DataFrame:
    ring = F.array(F.transform(F.concat("ring", F.slice("ring", 1, 1)), lambda p: F.array(p["x"], p["y"])))
    feature = F.struct(
        F.lit("Feature").alias("type"),
        F.struct(F.lit("Polygon").alias("type"), ring.alias("coordinates")).alias("geometry"),
        F.struct("area_id", "score").alias("properties"),
    )
    return areas.select("area_id", F.to_json(feature).alias("feature"))


def gold(spark: SparkSession) -> DataFrame:
    """Annotated rectangles: query_id, poly_id, x0, y0, x1, y1 of every word that the fixtures plant at hot spots."""
    rows = [(e, 0, 27_000 + 60_000 * i, 237_000, 33_000 + 60_000 * i, 243_000) for i, e in enumerate(EVENT_TYPES)]
    for word, place in (("the", 0), ("und", 1), ("les", 2), ("los", 3)):
        rows += [(word, j, 45_000 + 60_000 * place, y, 51_000 + 60_000 * place, y + 6000) for j, y in enumerate((60_000, 180_000))]
    for kind, first in (("nation", 0), ("brand", 1)):
        for h in range(25):
            x, y = 20_000 + 60_000 * (h % 5), 20_000 + 60_000 * (h // 5)
            rows.append((f"{kind}{h + first}", 0, x, y, x + 18_000, y + 18_000))
    return spark.createDataFrame(rows, "query_id string, poly_id int, x0 int, y0 int, x1 int, y1 int")


def points_of_interest(spark: SparkSession) -> DataFrame:
    """A gazetteer of named points, nations and the first 16 brands, at the centres of their hot spots."""
    names = [f"nation{h}" for h in range(25)] + [f"brand{h + 1}" for h in range(16)]
    rows = [(i, n, 29_000 + 60_000 * (i % 25 % 5), 29_000 + 60_000 * (i % 25 // 5)) for i, n in enumerate(names)]
    return spark.createDataFrame(rows, "poi_id int, name string, x int, y int")
