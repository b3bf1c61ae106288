"""Graph databases and patterns in files: long-form tables, transaction text, JSON patterns, bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scratch import Scratch
from ..model import EDGES, VERTICES, GraphDB, assemble


def write_db(db: GraphDB, path: str) -> None:
    for name in ("vertices", "edges", "vlabels", "elabels"):
        getattr(db, name).write.mode("overwrite").parquet(f"{path}/{name}")


def read_db(spark: SparkSession, path: str) -> GraphDB:
    kind = "label string, code int, prime long"
    return GraphDB(
        spark.read.schema(VERTICES).parquet(f"{path}/vertices"), spark.read.schema(EDGES).parquet(f"{path}/edges"), spark.read.schema(kind).parquet(f"{path}/vlabels"), spark.read.schema(kind).parquet(f"{path}/elabels")
    )


def read_long(spark: SparkSession, vertices: str, edges: str, form: str = "parquet") -> GraphDB:
    """A database from files of (graph, v, vlabel) and (graph, a, b, elabel), as Parquet, CSV with a header, or JSON lines."""
    v = spark.read.schema("graph long, v string, vlabel string").option("header", True).format(form).load(vertices)
    e = spark.read.schema("graph long, a string, b string, elabel string").option("header", True).format(form).load(edges)
    return assemble(v, e, ["graph"], Scratch(spark))


def write_transactions(db: GraphDB, path: str) -> None:
    """Text, a file line per graph's line: `t # id`, `v id label`, `e id id label`. Each graph is one value, so its lines stay together."""
    v = db.vertices.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("vid", "vlabel"))).alias("v"))
    e = db.edges.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("src", "dst", "elabel"))).alias("e"))
    line = lambda *parts: F.concat_ws(" ", *parts)
    lines = F.concat(
        F.array(line(F.lit("t #"), "graph_id")), F.transform("v", lambda x: line(F.lit("v"), x["vid"], x["vlabel"])), F.coalesce(F.transform("e", lambda x: line(F.lit("e"), x["src"], x["dst"], x["elabel"])), F.array().cast("array<string>"))
    )
    v.join(e, "graph_id", "left").select(F.array_join(lines, "\n").alias("value")).write.mode("overwrite").text(path)


def read_transactions(spark: SparkSession, path: str) -> GraphDB:
    """A database from such text; a file is split at its `t` lines, so graphs may lie in any task."""
    whole = spark.read.option("lineSep", "\nt").text(path).select(F.regexp_replace("value", r"^t?\s*", "").alias("g"))
    lines = whole.where("g <> ''").select(F.split("g", "\n").alias("x")).select(F.regexp_extract(F.col("x")[0], r"(-?\d+)", 1).cast("long").alias("graph"), F.explode("x").alias("line"))
    words = lines.select("graph", F.split(F.trim("line"), r"\s+").alias("w"))
    v = words.where("w[0] = 'v'").select("graph", F.col("w")[1].cast("int").alias("v"), F.col("w")[2].alias("vlabel"))
    e = words.where("w[0] = 'e'").select("graph", F.col("w")[1].cast("int").alias("a"), F.col("w")[2].cast("int").alias("b"), F.col("w")[3].alias("elabel"))
    return assemble(v, e, ["graph"], Scratch(spark))


def write_patterns(patterns: DataFrame, path: str) -> None:
    """Patterns by number of edges, so that readers of one size touch no other files."""
    patterns.write.mode("overwrite").partitionBy("n_edges").parquet(path)


def patterns_json(patterns: DataFrame) -> DataFrame:
    """One JSON object a pattern."""
    return patterns.select(F.to_json(F.struct(*patterns.columns)).alias("value"))


def save_bucketed(db: GraphDB, name: str, buckets: int) -> None:
    """Tables bucketed by graph, whose joins by graph need no shuffle."""
    db.vertices.write.mode("overwrite").bucketBy(buckets, "graph_id").sortBy("graph_id").saveAsTable(f"{name}_vertices")
    db.edges.write.mode("overwrite").bucketBy(buckets, "graph_id").sortBy("graph_id").saveAsTable(f"{name}_edges")


def register_views(db: GraphDB) -> None:
    db.vertices.createOrReplaceTempView("graph_vertices")
    db.edges.createOrReplaceTempView("graph_edges")
