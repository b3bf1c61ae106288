"""Connected components over an edge table, by alternating star contractions (two joins and two aggregates a round)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def _digest(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
    return row["n"], row["s"]


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def connected_components(edges: DataFrame, scratch: Scratch, a: str = "a", b: str = "b", rounds: int = 100) -> DataFrame:
    """(node, component) for every node of an edge; component is its smallest node. Loops and null ends are ignored.

    Every round is written to the shared folder and the one before is deleted. A node that many edges share is only
    a hot key of an equi-join and of a partial aggregate. Raises RuntimeError past `rounds`; an input without edges
    gives an empty table. scratch.drop() of the result deletes the last round.
    """
    now = scratch.save(
        edges.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
        .select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v"))
        .distinct()
    )
    seen = _digest(now)
    for _ in range(rounds):
        if not seen[0]:
            break
        after = scratch.save(_small_star(_large_star(now)))
        scratch.drop(now)
        now, digest = after, _digest(after)
        if digest == seen:
            break
        seen = digest
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    found = roots.unionByName(now.select(F.col("u").alias("node"), F.col("v").alias("component")))
    found.scratch_path = now.scratch_path
    return found
