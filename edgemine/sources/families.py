"""Graph databases ("families") built from the given tables. Every builder is a plan of scans, joins and aggregates."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scratch import Scratch
from ..model import GraphDB, assemble

Parts = tuple[DataFrame, DataFrame, list[str]]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _near(means: DataFrame, key: list[str], close: float, wide: float) -> DataFrame:
    """Pairs of vertices whose means differ by at most `close` (label 1) or `wide` (label 2)."""
    left = means.select(*key, F.col("v").alias("a"), F.col("q").alias("qa"))
    right = means.select(*key, F.col("v").alias("b"), F.col("q").alias("qb"))
    gap = F.abs(F.col("qa") - F.col("qb"))
    return left.join(right, key).where((F.col("a") < F.col("b")) & (gap <= wide)).select(*key, "a", "b", F.when(gap <= close, "1").otherwise("2").alias("elabel"))


def _market(spark: SparkSession, sf_dir: str, kind: str, close: float, wide: float) -> Parts:
    key = ["p_brand", "p_type"]
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), *key)
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    customer = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment", "c_nationkey")
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_regionkey")
    sold = lines.join(part, "l_partkey").join(orders, "l_orderkey").join(customer, "o_custkey").join(nation, "c_nationkey")
    region = F.col("n_regionkey").cast("string")
    v = {"segment": F.col("c_mktsegment"), "region": region, "both": F.concat_ws("/", "c_mktsegment", region)}[kind]
    means = Scratch(spark).save(sold.groupBy(*key, v.alias("v")).agg(F.avg("l_quantity").alias("q")))  # read three times
    return means.select(*key, "v", F.col("v").alias("vlabel")), _near(means, key, close, wide), key


def market(spark: SparkSession, sf_dir: str) -> Parts:
    return _market(spark, sf_dir, "segment", 1, 3)


def market_region(spark: SparkSession, sf_dir: str) -> Parts:
    return _market(spark, sf_dir, "region", 1, 3)


def market_wide(spark: SparkSession, sf_dir: str) -> Parts:
    return _market(spark, sf_dir, "both", 0.5, 1)


def supply(spark: SparkSession, sf_dir: str) -> Parts:
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_quantity", F.date_format("l_shipdate", "yyyy-MM").alias("month"))
    supplier = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("v"))
    means = Scratch(spark).save(lines.where("month is not null").join(supplier, "l_suppkey").groupBy("month", "v").agg(F.avg("l_quantity").alias("q")))
    return means.select("month", "v", F.col("v").cast("string").alias("vlabel")), _near(means, ["month"], 0.25, 0.5), ["month"]


def _session(spark: SparkSession, sf_dir: str, hours: int) -> Parts:
    events = table(spark, sf_dir, "events").select("user_id", "event_id", "ts", F.concat(F.col("event_type"), F.lit("/"), F.floor(F.hour("ts") / hours).cast("string")).alias("v"))
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    steps = events.select("user_id", "v", F.lag("v").over(order).alias("was"), (F.col("ts") - F.lag("ts").over(order)).alias("gap"))
    moved = steps.where("was is not null and was <> v").select("user_id", F.least("v", "was").alias("a"), F.greatest("v", "was").alias("b"), F.when(F.col("gap") <= F.expr("interval 6 hours"), "1").otherwise("2").alias("elabel"))
    return events.select("user_id", "v", F.col("v").alias("vlabel")), moved, ["user_id"]


def session(spark: SparkSession, sf_dir: str) -> Parts:
    return _session(spark, sf_dir, 6)


def session_half(spark: SparkSession, sf_dir: str) -> Parts:
    return _session(spark, sf_dir, 12)


def order(spark: SparkSession, sf_dir: str) -> Parts:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("v"), F.col("l_returnflag").alias("elabel")).distinct()
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v"), F.col("p_type").alias("vlabel"))
    pairs = lines.withColumnRenamed("v", "a").join(lines.withColumnRenamed("v", "b"), ["l_orderkey", "elabel"]).where("a < b")
    return lines.select("l_orderkey", "v").distinct().join(part, "v").select("l_orderkey", "v", "vlabel"), pairs.select("l_orderkey", "a", "b", "elabel"), ["l_orderkey"]


def basket(spark: SparkSession, sf_dir: str) -> Parts:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("v"), "l_returnflag").distinct()
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v"), F.col("p_brand").alias("vlabel"))
    bought = lines.join(orders, "l_orderkey")
    other = lines.select("l_orderkey", F.col("v").alias("b"), F.col("l_returnflag").alias("flag"))
    pairs = bought.withColumnRenamed("v", "a").join(other, "l_orderkey").where("a < b")
    pairs = pairs.select("o_custkey", "a", "b", F.when(F.col("l_returnflag") == F.col("flag"), "1").otherwise("2").alias("elabel"))
    return bought.select("o_custkey", "v").distinct().join(part, "v").select("o_custkey", "v", "vlabel"), pairs, ["o_custkey"]


def page(spark: SparkSession, sf_dir: str) -> Parts:
    tags = table(spark, sf_dir, "pages").select("page_id", F.regexp_extract_all("html", F.lit("<([a-z0-9]+)"), F.lit(1)).alias("tags"))
    place = F.sequence(F.lit(1), F.size("tags") - 1)
    pairs = tags.where("size(tags) > 1").select("page_id", F.explode(F.transform(place, lambda k: F.struct(F.get("tags", k - 1).alias("a"), F.get("tags", k).alias("b")))).alias("p"))
    opened = tags.select("page_id", F.explode(F.array_distinct("tags")).alias("v"))
    return opened.select("page_id", "v", F.col("v").alias("vlabel")), pairs.where("p.a <> p.b").select("page_id", F.least("p.a", "p.b").alias("a"), F.greatest("p.a", "p.b").alias("b"), F.lit("1").alias("elabel")), ["page_id"]


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), r"[^\p{L}]+"), lambda t: F.length(t) >= 2)


def vocabulary(spark: SparkSession, sf_dir: str, most: int = 10) -> DataFrame:
    """(lang, word): the words of most documents of each language; ties go by word."""
    held = table(spark, sf_dir, "documents").select("lang", F.explode(F.array_distinct(words(F.col("text")))).alias("word")).groupBy("lang", "word").count()
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("count"), "word"))
    return held.withColumn("rank", rank).where(F.col("rank") <= most).select("lang", "word")


def _worded(texts: DataFrame, key: str, known: DataFrame, on: list[str], first: int | None = None, apart: int = 3) -> Parts:
    """Vocabulary words of each text, or of its `first` words, and those at most `apart` places apart."""
    told = words(F.col("text"))
    placed = texts.select(key, *[c for c in on if c != "word"], F.posexplode(told if first is None else F.slice(told, 1, first)).alias("place", "word"))
    told = placed.join(F.broadcast(known), on).select(key, "place", "word")
    later = told.select(key, F.col("place").alias("next"), F.col("word").alias("b"))
    pairs = told.join(later, key).where(f"next - place between 1 and {apart} and word <> b")
    pairs = pairs.select(key, F.least("word", "b").alias("a"), F.greatest("word", "b").alias("b"), F.lit("1").alias("elabel"))
    return told.select(key, F.col("word").alias("v"), F.col("word").alias("vlabel")).distinct(), pairs, [key]


def _doc(spark: SparkSession, sf_dir: str, first: int | None) -> Parts:
    texts = table(spark, sf_dir, "documents").select("doc_id", "lang", "text")
    return _worded(texts, "doc_id", vocabulary(spark, sf_dir), ["lang", "word"], first)


def _bench(spark: SparkSession, sf_dir: str, first: int | None) -> Parts:
    return _worded(table(spark, sf_dir, "benchmark").select("item_id", "text"), "item_id", vocabulary(spark, sf_dir).select("word").distinct(), ["word"], first)


def doc(spark: SparkSession, sf_dir: str) -> Parts:
    """The first 100 words of each document, as FIXTURES and the SQL define the family; doc_whole has all words."""
    return _doc(spark, sf_dir, 100)


def bench(spark: SparkSession, sf_dir: str) -> Parts:
    """The first 100 words of each item; bench_whole has all words."""
    return _bench(spark, sf_dir, 100)


def doc_whole(spark: SparkSession, sf_dir: str) -> Parts:
    return _doc(spark, sf_dir, None)


def bench_whole(spark: SparkSession, sf_dir: str) -> Parts:
    return _bench(spark, sf_dir, None)


def doc_shared(spark: SparkSession, sf_dir: str, most: int = 150) -> Parts:
    """Whole documents as graphs of the words that most documents of any language hold, joined where they are three places apart at most: what language a document is in builds none of them."""
    texts = table(spark, sf_dir, "documents").select("doc_id", "text")
    held = texts.select(F.explode(F.array_distinct(words(F.col("text")))).alias("word")).groupBy("word").count()
    known = held.orderBy(F.desc("count"), "word").limit(most).select("word")
    return _worded(texts, "doc_id", known, ["word"])


def neighbour(spark: SparkSession, sf_dir: str) -> Parts:
    group = F.floor(F.col("vec_id") / 10).cast("long")
    vectors = table(spark, sf_dir, "embeddings").select(group.alias("family"), F.col("vec_id").alias("v"), F.col("label").cast("string").alias("vlabel"), F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    vectors = vectors.withColumn("norm", F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, x: s + x * x)))
    left = vectors.select("family", F.col("v").alias("a"), F.col("x").alias("xa"), F.col("norm").alias("na"))
    right = vectors.select("family", F.col("v").alias("b"), F.col("x").alias("xb"), F.col("norm").alias("nb"))
    dot = F.aggregate(F.zip_with("xa", "xb", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    near = left.join(right, "family").where("a < b").where(F.round(dot / (F.col("na") * F.col("nb")), 6) >= 0.1)
    return vectors.select("family", "v", "vlabel"), near.select("family", "a", "b", F.lit("1").alias("elabel")), ["family"]


def dialogue(spark: SparkSession, sf_dir: str) -> Parts:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.col("role").alias("v"))
    was = F.lag("v").over(Window.partitionBy("conv_id").orderBy("turn"))
    steps = turns.withColumn("was", was).where("was <> v")
    pairs = steps.select("conv_id", F.least("v", "was").alias("a"), F.greatest("v", "was").alias("b"), F.lit("1").alias("elabel"))
    return turns.where("v is not null").select("conv_id", "v", F.col("v").alias("vlabel")), pairs, ["conv_id"]


FAMILIES: dict[str, Callable[[SparkSession, str], Parts]] = {
    f.__name__: f for f in (market, market_region, market_wide, session, session_half, order, basket, page, doc, supply, neighbour, dialogue, bench, doc_whole, bench_whole, doc_shared)
}


def parts(spark: SparkSession, sf_dir: str, name: str) -> Parts:
    """Vertices and edges of a family under their own keys, before ids are given."""
    return FAMILIES[name](spark, sf_dir)


def build(spark: SparkSession, sf_dir: str, name: str) -> GraphDB:
    """The database of a family."""
    vertices, edges, key = parts(spark, sf_dir, name)
    return assemble(vertices, edges, key, Scratch(spark))
