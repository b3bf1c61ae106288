"""Reports over databases and mined patterns: pivots, cubes, samples, sketches, windows, set operations and the SQL surface."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from ..functions.canonical import canonical_code
from ..functions.ranking import dense_ids
from ..functions.scratch import Scratch
from ..model import GraphDB, MiningParams
from . import maximal
from .support import typed_edges

EDGE = "array<struct<s:int,d:int,t:int>>"


def type_pivot(db: GraphDB, labels: list[int]) -> DataFrame:
    """(a, b, e0, e1, ...): edges of each pair of vertex labels, a column per edge label code; the codes are given, so no pass looks for them."""
    wide = typed_edges(db).groupBy("a", "b").pivot("l", labels).agg(F.count(F.lit(1)))
    return wide.select("a", "b", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"e{k}") for k in labels])


def type_cube(db: GraphDB) -> DataFrame:
    """(a, l, edges, graphs): edges and graphs by lesser vertex label, edge label, both and neither."""
    return typed_edges(db).cube("a", "l").agg(F.count("*").alias("edges"), F.count_distinct("graph_id").alias("graphs"))


def type_sketches(db: GraphDB, error: float = 0.02) -> DataFrame:
    """(a, b, l, graphs, about, median): graphs of each edge type exactly and by a sketch, and the median number of such edges in them, about.

    The sketch is a screen for types far from frequent; what is near the threshold is counted.
    """
    each = typed_edges(db).groupBy("graph_id", "a", "b", "l").agg(F.count("*").alias("n"))
    return each.groupBy("a", "b", "l").agg(F.count("*").alias("graphs"), F.approx_count_distinct("graph_id", error).alias("about"), F.approx_percentile("n", 0.5, 10_000).alias("median"))


def sample_graphs(db: GraphDB, share: float) -> GraphDB:
    """About a share of the graphs, the same ones in every run: those whose number, spread over 2 ** 32 places, falls low."""
    low = F.pmod(db.vertices["graph_id"] * F.lit(2654435761), F.lit(1 << 32)) < int(share * (1 << 32))
    kept = db.vertices.where(low)
    of = F.pmod(F.col("graph_id") * F.lit(2654435761), F.lit(1 << 32)) < int(share * (1 << 32))
    return GraphDB(kept, db.edges.where(of), db.vlabels, db.elabels, db.keys)


def graph_entropy(vertices: DataFrame, key: list[str], scratch: Scratch) -> DataFrame:
    """(graph_id, entropy): how mixed the vertex labels of each graph are, in bits, from rows (key..., v, vlabel) alone; graph_id is the
    rank of the key. One shuffle, by the key, deals distinct vertices, label counts and sums; no graph has to fit a task.
    """
    named = vertices.dropna(subset=key).repartition(*key).distinct()
    counts = named.groupBy(*key, "vlabel").agg(F.count("vlabel").alias("n"))
    whole = F.sum("n")
    told = scratch.save(counts.groupBy(*key).agg((F.log2(whole) - F.sum(F.when(F.col("n") > 1, F.col("n") * F.log2("n")).otherwise(0.0)) / whole).alias("entropy")))
    return told.join(dense_ids(told.select(*key), "graph_id", scratch), key).where("entropy is not null").select("graph_id", "entropy")


def by_size(patterns: DataFrame) -> DataFrame:
    """(n_edges, patterns, so_far, share): patterns of each size, of at most that size, and their share of all."""
    counts = patterns.groupBy("n_edges").agg(F.count("*").alias("patterns"))
    running = Window.orderBy("n_edges").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # a row per size
    every = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing).orderBy("n_edges")
    return counts.withColumns({"so_far": F.sum("patterns").over(running), "share": F.round(F.sum("patterns").over(running) / F.sum("patterns").over(every), 9)})


def support_bands(patterns: DataFrame, bands: int, order: tuple[str, ...] = ("n_edges",)) -> DataFrame:
    """Patterns with `band` 1 to `bands` of their size, by falling support."""
    return patterns.withColumn("band", F.ntile(bands).over(Window.partitionBy(*order).orderBy(F.desc("support"), "pattern")))


def represented(patterns: DataFrame, params: MiningParams, alpha: int) -> DataFrame:
    """Patterns with `holds`: whether no pattern with an edge less stands for them, i.e. gamma - alpha graphs at least have all edges
    of each type. True of every pattern mined with that alpha; without the condition on types, patterns turn up of which it is not.
    """
    return patterns.withColumn("holds", F.col("min_type_support") >= params.gamma - alpha)


def in_both(left: DataFrame, right: DataFrame, column: str = "pattern") -> DataFrame:
    return left.select(column).intersect(right.select(column))


def only_in_first(left: DataFrame, right: DataFrame, column: str = "pattern") -> DataFrame:
    return left.select(column).exceptAll(right.select(column))


# --- SQL ---


@udtf(returnType="image array<int>, absent int")
class Embeddings:
    """SQL: LATERAL embeddings_of(host_labels, host_edges, vlabels, edges, beta): maps of a pattern into one packed graph with at most
    beta absent edges; edges are structs (s, d, l) of the ends' places and the label's code.
    """

    def eval(self, host_labels, host_edges, vlabels, edges, beta) -> Iterator[tuple]:
        there = {(e["s"], e["d"]): e["l"] for e in host_edges} | {(e["d"], e["s"]): e["l"] for e in host_edges}
        due = [[(min(e["s"], e["d"]), e["l"]) for e in edges if max(e["s"], e["d"]) == v] for v in range(len(vlabels))]
        stack: list[tuple[list[int], int]] = [([], 0)]
        while stack:
            image, lacks = stack.pop()
            v = len(image)
            if v == len(vlabels):
                yield image, lacks
                continue
            for x, label in enumerate(host_labels):
                if label == vlabels[v] and x not in image:
                    more = lacks + sum(there.get((image[u], x)) != l for u, l in due[v])
                    if more <= beta:
                        stack.append(([*image, x], more))


@udtf(returnType=f"vlabels array<int>, edges {EDGE}")
class Extensions:
    """SQL: LATERAL extensions_of(vlabels, edges, types): the patterns with an edge more, by types (t, a, b)."""

    def eval(self, vlabels, edges, types) -> Iterator[tuple]:
        vlabels, edges = list(vlabels), [(e["s"], e["d"], e["t"]) for e in edges]
        joined = {frozenset(e[:2]) for e in edges}
        n = len(vlabels)
        for kind in types:
            t, a, b = kind["t"], kind["a"], kind["b"]
            for v, label in enumerate(vlabels):
                for own, other in {(a, b), (b, a)}:
                    if label == own:
                        new = (v, n, t) if own == a else (n, v, t)
                        yield [*vlabels, other], [{"s": s, "d": d, "t": x} for s, d, x in [*edges, new]]
            for s in range(n):
                for d in range(n):
                    if (vlabels[s], vlabels[d]) == (a, b) and s != d and (a != b or s < d) and frozenset((s, d)) not in joined:
                        yield vlabels, [{"s": x, "d": y, "t": z} for x, y, z in [*edges, (s, d, t)]]


def register(spark: SparkSession, db: GraphDB | None = None, patterns: DataFrame | None = None) -> None:
    """Functions canonical_code(vlabels, edges) and n_connected_deletions(vlabels, edges), table functions connected_deletions,
    embeddings_of and extensions_of, and views graph_vertices, graph_edges, graph_types and graph_patterns of what is given.
    """
    spark.udf.register("canonical_code", canonical_code)
    spark.udf.register("n_connected_deletions", maximal.count_deletions)
    maximal.register(spark)
    spark.udtf.register("embeddings_of", Embeddings)
    spark.udtf.register("extensions_of", Extensions)
    if db is not None:
        db.vertices.createOrReplaceTempView("graph_vertices")
        db.edges.createOrReplaceTempView("graph_edges")
        typed_edges(db).createOrReplaceTempView("graph_types")
    if patterns is not None:
        patterns.createOrReplaceTempView("graph_patterns")
