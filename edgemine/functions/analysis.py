"""Formulas on coverage, discovery and space, and the report on collisions."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def coverage_after_runs(p, runs):
    """Share found by some of so many independent runs that each find a share p; of numbers or columns."""
    return 1 - (1 - p) ** runs


def runs_for(p: float, target: float) -> int:
    """Least number of runs whose coverage reaches the target."""
    if p >= 1:
        return 1
    return max(1, math.ceil(math.log(1 - target) / math.log(1 - p) - 1e-12))


def load(moduli: tuple[int, ...], patterns: int) -> float:
    """Patterns a hash vector, on average."""
    return patterns / math.prod(moduli)


def single_run_probability(moduli: tuple[int, ...], patterns: int) -> float:
    return min(1.0, math.prod(moduli) / patterns) if patterns else 1.0


def discovery_by_size(p: float, most: int) -> list[float]:
    """Probability that a pattern of n edges is found, n from 1, from that of n - 1: p times the chance that one of its n / 2 sub-patterns was."""
    found = [p]
    for n in range(2, most + 1):
        found.append(p - p * (1 - found[-1]) ** (n / 2))
    return found


def discovery_column(p: Column, most: int) -> Column:
    """The same as an array, of a column of p."""
    grow = lambda found, n: F.concat(found, F.array(p - p * F.pow(1 - F.element_at(found, -1), n / 2)))
    return F.aggregate(F.sequence(F.lit(2), F.lit(most)), F.array(p), grow)


def table_bytes(moduli: tuple[int, ...]) -> float:
    """Bytes of a table with one bit a vector."""
    return math.prod(moduli) / 8


def subgraph_estimate(n: int) -> float:
    """About so many sub-graphs has a complete graph of n vertices."""
    return 2.0 ** math.comb(n, 2) / n


def collisions(vectors: DataFrame, f: str = "f", h: str = "h", cells: int = 64) -> DataFrame:
    """One row: patterns, distinct feature vectors, distinct hashes, and chi square of the hashes dealt into `cells` cells."""
    counts = vectors.agg(F.count("*").alias("patterns"), F.count_distinct(F.col(f)).alias("distinct_features"), F.count_distinct(F.col(h)).alias("distinct_hashes"))
    dealt = vectors.groupBy(F.pmod(F.col(h), F.lit(cells)).alias("cell")).agg(F.count("*").alias("n"))
    # Empty cells add their mean each, so sum of squares is enough.
    spread = dealt.agg(F.sum(F.col("n") * F.col("n")).alias("squares"), F.sum("n").alias("total"))
    return counts.join(spread.select((F.col("squares") * cells / F.col("total") - F.col("total")).alias("chi_square")), F.lit(True))
