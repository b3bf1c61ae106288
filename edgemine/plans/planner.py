"""Choices made before a run: traversal order, from a forecast of occurrences."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from ..model import GraphDB, MiningParams
from ..operators import growth
from .engine import Options


def forecast_occurrences(db: GraphDB, params: MiningParams) -> float:
    """Occurrences of the second level, about: those of the first times the ways to add an edge. One pass over the hosts."""
    types = growth.frequent_edges(db, params)
    hosted = growth.hosts(db, types)
    row = hosted.agg(
        F.count("*").alias("graphs"), F.sum(F.aggregate(F.coalesce(F.map_values("by_type"), F.array().cast("array<array<struct<x:int,y:int>>>")), F.lit(0).cast("long"), lambda s, p: s + F.size(p))).alias("ends")
    ).first()
    first = (row["ends"] or 0) + (row["graphs"] * len(types) if params.beta else 0)
    around = 2 * (row["ends"] or 0) / max(row["graphs"], 1)
    return float(first) * max(around, 1.0)


def choose_order(db: GraphDB, params: MiningParams, options: Options = Options(), most: float = 1e9) -> Options:
    """Levels where two levels of occurrences are likely to fit `most` rows, else a stack of batches."""
    return replace(options, order="level" if forecast_occurrences(db, params) <= most else "batches")
