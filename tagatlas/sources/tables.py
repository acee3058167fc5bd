"""The given tables, and messages of one schema from them.

A message has ``msg_id, ts, user_id, place, region, nation, lon, lat, text, tags``. ``ts`` is a time
without zone in batch tables; streams cast it, since watermarks ask for that.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

MESSAGE = T.StructType([
    T.StructField("msg_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()),
    T.StructField("place", T.StringType()), T.StructField("region", T.StringType()), T.StructField("nation", T.IntegerType()),
    T.StructField("lon", T.DoubleType()), T.StructField("lat", T.DoubleType()), T.StructField("text", T.StringType()), T.StructField("tags", T.ArrayType(T.StringType())),
])

def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to nation, region and coordinates: a 5 by 5 grid of nations, spread by the customer's key."""
    nation = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    c, n = F.col("c_custkey"), F.col("n_nationkey")
    lon = (-144 + 72 * (n % 5) + ((c * 37) % 61 - 30)).cast("double")
    lat = (-72 + 36 * F.floor(n / 5) + ((c * 53) % 31 - 15)).cast("double")
    met = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(nation), F.col("c_nationkey") == n)
    return met.select(c.alias("user_id"), F.col("n_name").alias("place"), F.col("r_name").alias("region"), n.cast("int").alias("nation"), lon.alias("lon"), lat.alias("lat"))


def _planted_tags(msg: Column, ts: Column, region: Column) -> Column:
    between = lambda a, b: (ts >= F.lit(a).cast("timestamp_ntz")) & (ts < F.lit(b).cast("timestamp_ntz"))
    rules = {
        "planted_burst": between("2024-01-08", "2024-01-15") & (msg % 3 == 0),
        "planted_local": (region == "AMERICA") & (msg % 3 == 1),
        "planted_both": between("2024-01-15", "2024-01-22") & (region == "ASIA") & (msg % 2 == 0),
    }
    return F.array_compact(F.array(*(F.when(rule, F.lit(tag)) for tag, rule in rules.items())))


def messages_from_events(spark: SparkSession, sf_dir: str, with_text: bool = False, plant: bool = True, words: Callable[[Column], Column] | None = None) -> DataFrame:
    """One message per event row: its type and the key in ``props`` as tags, planted tags of known behaviour on demand.

    Messages are short, so the text is one sentence or line of a document: message i has the piece of number
    i div n, counted round, of document i mod n (n documents), so that all pieces serve. Without ``with_text``
    it is null and ``documents`` isn't read. ``words`` takes a piece to its words, once for all messages that have
    it; they come as a last column, empty where there is no text.
    """
    e = table(spark, sf_dir, "events").join(places(spark, sf_dir), "user_id")
    tags = F.array(F.col("event_type"), F.concat(F.lit("k"), F.get_json_object("props", "$.k")))
    if plant:
        tags = F.concat(tags, _planted_tags(F.col("event_id"), F.col("ts"), F.col("region")))
    text: Column = F.lit(None).cast("string")
    more = []
    if with_text:
        pieces = F.filter(F.split("text", r"[.!?]\s+|\n"), lambda x: F.trim(x) != "")
        docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("_doc"), "text")
        n = docs.count()
        # dealt by id, since a small file is one task; texts of one id are told apart by number
        docs = docs.repartition(2 * spark.sparkContext.defaultParallelism, "_doc").withColumn("_row", F.row_number().over(Window.partitionBy("_doc").orderBy("text")))
        docs = docs.select("_doc", "_row", pieces.alias("_pieces"))
        sizes = docs.select("_doc", "_row", F.size("_pieces").alias("_size"))
        e = e.join(sizes, F.col("event_id") % F.lit(n) == F.col("_doc"), "left")
        e = e.withColumn("_piece", F.when(F.col("_size") > 0, (F.floor(F.col("event_id") / n) % F.col("_size")).cast("int")))
        parts = docs.select("_doc", "_row", F.posexplode("_pieces").alias("_piece", "_text"))
        if words is not None:
            parts = parts.withColumn("words", words(F.col("_text")))
            more = [F.coalesce("words", F.array().cast("array<string>")).alias("words")]
        # a broadcast would leave all messages of a small file in one task
        e = e.join(parts.hint("merge"), ["_doc", "_row", "_piece"], "left")
        text = F.col("_text")
    return e.select(F.col("event_id").alias("msg_id"), "ts", "user_id", "place", "region", "nation", "lon", "lat", text.alias("text"), F.array_compact(tags).alias("tags"), *more)


def _order_tag(level: str) -> Column:
    kinds = {
        "brand": F.col("p_brand"), "name": F.col("p_name"), "name_brand": F.concat_ws("/", "p_name", "p_brand"), "part": F.col("p_partkey").cast("string"),
    }
    if level not in kinds:
        raise ValueError(f"level must be one of {', '.join(kinds)}")
    return kinds[level]


def messages_from_orders(spark: SparkSession, sf_dir: str, level: str = "brand") -> DataFrame:
    """One message per order: its parts' brands (or names, both, or keys) as tags, words of names and types as text.

    Orders without lines are messages without tags, so that they count among all messages.
    """
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey"))
    bodies = lines.groupBy("l_orderkey").agg(F.array_sort(F.collect_set(_order_tag(level))).alias("tags"), F.concat_ws(" ", F.array_sort(F.collect_list(F.concat_ws(" ", "p_name", "p_type")))).alias("body"))
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    o = o.join(places(spark, sf_dir).withColumnRenamed("user_id", "o_custkey"), "o_custkey").join(bodies, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return o.select(F.col("o_orderkey").alias("msg_id"), F.col("o_orderdate").alias("ts"), F.col("o_custkey").alias("user_id"), "place", "region", "nation", "lon", "lat", F.concat_ws(" ", "body", "o_orderpriority").alias("text"), F.coalesce("tags", F.array().cast("array<string>")).alias("tags"))


def planted_topics(spark: SparkSession, sf_dir: str, noise: int = 0) -> DataFrame:
    """Order messages with five planted topics: a brand's topic is (its number - 1) % 5.

    Each message has its first line's brand, another brand of that topic, and a word of the topic; every
    ``noise``-th message also has its second line's brand and words.
    """
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey"))
    ordered = lines.groupBy("l_orderkey").agg(F.slice(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey", "p_brand", "p_name", "p_type"))), 1, 2).alias("two"))
    number = lambda b: F.regexp_extract(b, r"(\d+)$", 1).cast("long")
    key, first, second = F.col("l_orderkey"), F.get("two", 0), F.get("two", 1)
    group = (number(first["p_brand"]) - 1) % 5
    other = F.concat(F.lit("Brand#"), (group + 5 * (key % 5) + 1).cast("string"))
    noisy = (key % noise == 0) & second.isNotNull() if noise else F.lit(False)
    words = F.concat_ws(" ", first["p_name"], first["p_type"], F.concat(F.lit("topic"), group.cast("string"), F.lit("w"), (key % 7).cast("string")), F.when(noisy, F.concat_ws(" ", second["p_name"], second["p_type"])))
    tags = F.array_sort(F.array_distinct(F.array_compact(F.array(first["p_brand"], other, F.when(noisy, second["p_brand"])))))
    bodies = ordered.select(key.alias("msg_id"), tags.alias("tags"), words.alias("text"))
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("msg_id"), F.col("o_orderdate").alias("ts"), F.col("o_custkey").alias("user_id"))
    return o.join(bodies, "msg_id").join(places(spark, sf_dir), "user_id").select([f.name for f in MESSAGE.fields])


def messages_from_documents(spark: SparkSession, sf_dir: str, least_df: int = 31, most_df: int = 100, least_chars: int = 8) -> DataFrame:
    """One message per document: its longer words of middling document frequency as tags, the language as region."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    words = docs.select("doc_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"([\p{L}]+)"), 1))).alias("w")).where(F.char_length("w") >= least_chars)
    usual = words.groupBy("w").agg(F.count("*").alias("df")).where(F.col("df").between(least_df, most_df)).select("w")
    tags = words.join(usual, "w").groupBy("doc_id").agg(F.array_sort(F.collect_set("w")).alias("tags"))
    d = docs.join(tags, "doc_id", "left")
    ts = F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(cast(doc_id % 30 AS int))")
    return d.select(F.col("doc_id").alias("msg_id"), ts.alias("ts"), F.col("doc_id").alias("user_id"), F.col("source").alias("place"), F.col("lang").alias("region"), F.lit(None).cast("int").alias("nation"), F.lit(None).cast("double").alias("lon"), F.lit(None).cast("double").alias("lat"), "text", F.coalesce("tags", F.array().cast("array<string>")).alias("tags"))


def messages_from_json(spark: SparkSession, path: str) -> DataFrame:
    """Messages from JSON lines under the fixed schema; tags missing in a row are taken from its text."""
    from ..functions.text import extract_tags

    m = spark.read.schema(MESSAGE).json(path)
    return m.withColumn("tags", F.coalesce("tags", extract_tags(F.col("text")), F.array().cast("array<string>")))


def messages_from_csv(spark: SparkSession, path: str) -> DataFrame:
    """Messages from CSV with a header; tags are separated by blanks, or taken from the text where there are none."""
    from ..functions.text import extract_tags

    flat = T.StructType([f if f.name != "tags" else T.StructField("tags", T.StringType()) for f in MESSAGE.fields])
    m = spark.read.schema(flat).csv(path, header=True, multiLine=True, escape='"')
    return m.withColumn("tags", F.coalesce(F.split("tags", " +"), extract_tags(F.col("text")), F.array().cast("array<string>")))


def distinct_messages(msgs: DataFrame) -> DataFrame:
    """One row per ``msg_id``: the earliest, ties by text; rows without an id stay."""
    order = F.row_number().over(Window.partitionBy("msg_id").orderBy("ts", "text"))
    return msgs.where("msg_id is not null").withColumn("_n", order).where("_n = 1").drop("_n").union(msgs.where("msg_id is null"))
