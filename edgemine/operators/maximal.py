"""Maximal patterns, and patterns with an edge less."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from ..functions.canonical import bridges, canonical, connected_deletions, deletion_codes

EDGE = "array<struct<s:int,d:int,t:int>>"


def maximal(patterns: DataFrame) -> DataFrame:
    """The patterns that no other one of the table contains with an edge more. In a table closed under sub-patterns (as mined)
    these are the maximal ones: a larger frequent pattern implies one with a single edge more.
    """
    inner = patterns.where("n_edges > 1").select(F.explode(deletion_codes("vlabels", "edges")).alias("code")).distinct()
    return patterns.join(inner, "code", "left_anti")


def _sub_patterns(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        rows = []
        for vlabels, edges in zip(batch["vlabels"], batch["edges"], strict=True):
            for v, e in connected_deletions(list(vlabels), [(x["s"], x["d"], x["t"]) for x in edges]):
                rows.append((v, [{"s": a, "d": b, "t": t} for a, b, t in e], canonical(v, e)))
        yield pd.DataFrame(rows, columns=["vlabels", "edges", "code"])


def deletions(patterns: DataFrame) -> DataFrame:
    """(vlabels, edges, code) of the connected patterns with one edge less than some pattern, each once."""
    made = patterns.select("vlabels", "edges").mapInPandas(_sub_patterns, f"vlabels array<int>, edges {EDGE}, code string")
    return made.groupBy("code").agg(F.min_by(F.struct("vlabels", "edges"), F.struct("vlabels", F.col("edges").cast("string"))).alias("p")).select("p.vlabels", "p.edges", "code")


def recover_subpatterns(patterns: DataFrame, scratch, least_edges: int = 1) -> DataFrame:
    """All connected sub-patterns (vlabels, edges, code) of the given patterns, themselves included, from the largest down."""
    now = scratch.save(patterns.select("vlabels", "edges", "code").dropDuplicates(["code"]))
    top = now.agg(F.max(F.size("edges"))).first()[0] or 0
    for size in range(top, least_edges, -1):
        below = deletions(now.where(F.size("edges") == size))
        now = scratch.save(now.unionByName(below.join(now.select("code"), "code", "left_anti").select("vlabels", "edges", "code")))
    return now


@F.pandas_udf(T.IntegerType())
def count_deletions(vlabels: pd.Series, edges: pd.Series) -> pd.Series:
    """Number of connected one-edge deletions, counted by edge and not by structure: 2 for a path, m for a cycle."""
    return pd.Series([len(connected_deletions(list(a), [(x["s"], x["d"], x["t"]) for x in b])) for a, b in zip(vlabels, edges, strict=True)])


def n_deletions(vlabels: str = "vlabels", edges: str = "edges"):
    return count_deletions(vlabels, edges)


def n_bridges(vlabels: str = "vlabels", edges: str = "edges"):
    @F.pandas_udf("int")
    def count(v: pd.Series, e: pd.Series) -> pd.Series:
        return pd.Series([len(bridges(len(a), [(x["s"], x["d"], x["t"]) for x in b])) for a, b in zip(v, e, strict=True)])

    return count(vlabels, edges)


@udtf(returnType=f"vlabels array<int>, edges {EDGE}, code string")
class ConnectedDeletions:
    """SQL: LATERAL connected_deletions(vlabels, edges)."""

    def eval(self, vlabels, edges):
        from edgemine.functions.canonical import canonical, connected_deletions

        for v, e in connected_deletions(list(vlabels), [(x["s"], x["d"], x["t"]) for x in edges]):
            yield v, [{"s": a, "d": b, "t": t} for a, b, t in e], canonical(v, e)


def register(spark: SparkSession) -> None:
    spark.udtf.register("connected_deletions", ConnectedDeletions)
