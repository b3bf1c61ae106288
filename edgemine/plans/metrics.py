"""Measures of mining runs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.maximal import maximal


def timed(run: Callable[[], DataFrame]) -> tuple[DataFrame, float, int]:
    """A run's patterns, its seconds with all rows computed, and their number."""
    began = time.monotonic()
    patterns = run()
    n = patterns.count()
    return patterns, time.monotonic() - began, n


def coverage(found: DataFrame, truth: DataFrame) -> float:
    """Share of the true patterns whose codes were found."""
    row = truth.select("code").distinct().join(found.select("code", F.lit(1).alias("hit")).distinct(), "code", "left").agg(F.count("*").alias("n"), F.count("hit").alias("hits")).first()
    return row["hits"] / row["n"] if row["n"] else 1.0


def covered(found: DataFrame, truth: DataFrame) -> tuple[float, int, int, int]:
    """Share of the maximal true patterns that were found, their number, the number of patterns found, and of those that are no true ones."""
    top = maximal(truth).select("code", F.lit(1).alias("is_top"))
    hits = found.select("code", F.lit(1).alias("hit")).join(truth.select("code", F.lit(1).alias("is_true")), "code", "full").join(top, "code", "left")
    row = hits.agg(F.count(F.when(F.expr("is_top = 1 and hit = 1"), 1)).alias("reached"), F.count("is_top").alias("top"), F.count("hit").alias("found"), F.count(F.when(F.expr("hit = 1 and is_true is null"), 1)).alias("extra")).first()
    return (row["reached"] / row["top"] if row["top"] else 1.0), row["top"], row["found"], row["extra"]


def saving(fast: float, slow: float) -> float:
    return 1 - fast / slow if slow else 0.0


def sizes(patterns: DataFrame) -> DataFrame:
    """One row: patterns, most edges, most vertices."""
    return patterns.agg(F.count("*").alias("patterns"), F.max("n_edges").alias("most_edges"), F.max("n_vertices").alias("most_vertices"))


def accuracy(predicted: DataFrame, truth: str = "member", guess: str = "predicted") -> DataFrame:
    """(accuracy, n) of rows with two booleans."""
    return predicted.agg(F.avg((F.col(truth) == F.col(guess)).cast("double")).alias("accuracy"), F.count("*").alias("n"))


def top_patterns(patterns: DataFrame, k: int, by: str = "support") -> DataFrame:
    return patterns.orderBy(F.desc(by), F.desc("n_edges"), "code").limit(k)


def with_label(patterns: DataFrame, label: int) -> DataFrame:
    return patterns.where(F.array_contains("vlabels", label))


def with_type(patterns: DataFrame, t: int) -> DataFrame:
    return patterns.where(F.exists("edges", lambda e: e["t"] == t))
