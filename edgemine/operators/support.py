"""Supports: of patterns, of their edge types, without absent edges; and edge types of a database."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import GraphDB, MiningParams


def typed_edges(db: GraphDB) -> DataFrame:
    """(graph_id, a, b, l, x, y): each edge with its type; x has the label a, y the label b, a <= b."""
    v = db.vertices
    src = v.select("graph_id", F.col("vid").alias("src"), F.col("vlabel").alias("ls"))
    dst = v.select("graph_id", F.col("vid").alias("dst"), F.col("vlabel").alias("ld"))
    ends = db.edges.join(src, ["graph_id", "src"]).join(dst, ["graph_id", "dst"])
    ordered = F.col("ls") <= F.col("ld")
    return ends.select(
        "graph_id", F.least("ls", "ld").alias("a"), F.greatest("ls", "ld").alias("b"), F.col("elabel").alias("l"), F.when(ordered, F.col("src")).otherwise(F.col("dst")).alias("x"), F.when(ordered, F.col("dst")).otherwise(F.col("src")).alias("y")
    )


def edge_type_counts(db: GraphDB) -> DataFrame:
    """Edges of each type in each graph: (graph_id, a, b, l, n)."""
    return typed_edges(db).groupBy("graph_id", "a", "b", "l").agg(F.count("*").alias("n"))


def type_masks(edges: Column) -> Column:
    """For each distinct type of a pattern's edges (s, d, t), in order of first place, the bits of the places that have it."""
    types = F.array_distinct(F.transform(edges, lambda e: e["t"]))
    return F.transform(types, lambda t: F.aggregate(F.transform(edges, lambda e, i: F.when(e["t"] == t, F.call_function("shiftleft", F.lit(1).cast("long"), i)).otherwise(F.lit(0).cast("long"))), F.lit(0).cast("long"), lambda m, x: m.bitwiseOR(x)))


def full_types(absent: Column, masks: Column) -> Column:
    """Bits of the types of which an occurrence lacks no edge."""
    return F.aggregate(
        F.transform(masks, lambda m, i: F.when(absent.bitwiseAND(m) == 0, F.call_function("shiftleft", F.lit(1).cast("long"), i)).otherwise(F.lit(0).cast("long"))), F.lit(0).cast("long"), lambda s, x: s.bitwiseOR(x)
    )


def support_sets(occurrences: DataFrame, patterns: DataFrame, broadcast: bool = False) -> DataFrame:
    """(pid, graph_id, full_types, exact, least_absent): one row per pattern and supporting graph.

    Over occurrences bucketed by graph, with `broadcast` for patterns of a checked number, nothing is shuffled.

    Types count when some occurrence, not necessarily the same for all types, has all their edges.
    """
    masks = patterns.select("pid", type_masks(F.col("edges")).alias("masks"))
    marked = occurrences.join(F.broadcast(masks) if broadcast else masks, "pid").select("pid", "graph_id", full_types(F.col("absent"), F.col("masks")).alias("full"), F.bit_count("absent").alias("lacks"))
    return marked.groupBy("pid", "graph_id").agg(F.bit_or("full").alias("full_types"), F.min("lacks").cast("int").alias("least_absent"))


def supports(sets: DataFrame, most_types: int) -> DataFrame:
    """(pid, support, exact_support, type_support[]): type_support has `most_types` places, of which a pattern fills the first."""
    bits = [F.sum(F.call_function("shiftright", F.col("full_types"), F.lit(k)).bitwiseAND(F.lit(1).cast("long"))) for k in range(most_types)]
    return sets.groupBy("pid").agg(F.count("*").alias("support"), F.sum((F.col("least_absent") == 0).cast("long")).alias("exact_support"), F.array(*bits).alias("type_support"))


def frequent(counted: DataFrame, params: MiningParams) -> DataFrame:
    """Rows (…, support, type_support, n_types) that meet both conditions, with min_type_support."""
    least = F.array_min(F.slice("type_support", F.lit(1), F.col("n_types")))
    return counted.withColumn("min_type_support", least).where((F.col("support") >= params.gamma) & (F.col("min_type_support") >= params.least_type_support))
