"""Synthetic graph databases: seed fragments dropped into graphs until they are full, edge labels changed now and then.

A graph depends on the seed and its own number alone, so any split of the numbers over tasks gives the same database.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.scratch import Scratch
from ..model import GraphDB, assemble

ROW = "graph_id long, v int, vlabel string, a int, b int, elabel string"


@dataclass(frozen=True)
class SyntheticPlan:
    """graphs, fragment_edges and graph_edges (means), fragments, labels (of vertices and of edges each), distortion: chance that
    an edge is changed; distort: to another label ("relabel"), to absent ("drop") or to either ("both").
    """

    graphs: int = 500
    fragment_edges: float = 20
    graph_edges: float = 40
    fragments: int = 300
    labels: int = 30
    distortion: float = 0.05
    distort: str = "relabel"
    seed: int = 42


_NAME = re.compile(r"D(\d+)I(\d+)T(\d+)S(\d+)L(\d+)A(\d*\.?\d+)")


def parse_name(name: str, **more) -> SyntheticPlan:
    """A plan from a name such as D500I20T40S300L30A0.05."""
    m = _NAME.fullmatch(name)
    if not m:
        raise ValueError(f"not a data set name: {name}")
    d, i, t, s, l, a = m.groups()
    return SyntheticPlan(int(d), int(i), int(t), int(s), int(l), float(a), **more)


def fragment(plan: SyntheticPlan, k: int) -> tuple[list[int], list[tuple[int, int, int]]]:
    """A random connected graph: a tree, then edges between its vertices, about a third of all."""
    draw = np.random.default_rng([plan.seed, 1, k])
    edges_wanted = max(1, int(draw.poisson(plan.fragment_edges)))
    n = max(2, min(edges_wanted + 1, 1 + round(edges_wanted * 0.7)))
    labels = draw.integers(0, plan.labels, n).tolist()
    edges = [(int(draw.integers(0, v)), v, int(draw.integers(0, plan.labels))) for v in range(1, n)]
    taken = {(s, d) for s, d, _ in edges}
    for _ in range(20 * edges_wanted):
        if len(edges) >= edges_wanted or len(taken) == n * (n - 1) // 2:
            break
        s, d = sorted(draw.choice(n, 2, replace=False).tolist())
        if (s, d) not in taken:
            taken.add((s, d))
            edges.append((s, d, int(draw.integers(0, plan.labels))))
    return labels, edges


def graph(plan: SyntheticPlan, number: int, known: dict) -> tuple[list[int], list[tuple[int, int, int]]]:
    """Fragments one after the other, each joined to the graph at a vertex of the same label if there is one."""
    draw = np.random.default_rng([plan.seed, 2, number])
    wanted = max(1, int(draw.poisson(plan.graph_edges)))
    labels: list[int] = []
    edges: list[tuple[int, int, int]] = []
    while len(edges) < wanted:
        k = int(draw.integers(0, plan.fragments))
        if k not in known:
            known[k] = fragment(plan, k)
        its_labels, its_edges = known[k]
        place: dict[int, int] = {}
        common = [(v, w) for v, x in enumerate(its_labels) for w, y in enumerate(labels) if x == y]
        if common:
            v, w = common[int(draw.integers(0, len(common)))]
            place[v] = w
        for s, d, l in its_edges:
            if len(edges) >= wanted:
                break
            for v in (s, d):
                if v not in place:
                    place[v] = len(labels)
                    labels.append(its_labels[v])
            a, b = sorted((place[s], place[d]))
            if a == b or any((a, b) == e[:2] for e in edges):
                continue
            edges.append((a, b, l))
        if not its_edges:
            break
    kept = []
    for a, b, l in edges:
        if draw.random() < plan.distortion:
            if plan.distort == "drop" or (plan.distort == "both" and draw.random() < 0.5):
                continue
            l = int((l + 1 + draw.integers(0, max(plan.labels - 1, 1))) % plan.labels)
        kept.append((a, b, l))
    return labels, kept


def _rows(plan: SyntheticPlan, numbers) -> Iterator[tuple]:
    known: dict = {}
    for number in numbers:
        labels, edges = graph(plan, number, known)
        for v, x in enumerate(labels):
            yield number, v, f"v{x:04d}", None, None, None
        for a, b, l in edges:
            yield number, None, None, a, b, f"e{l:04d}"


def synthetic_rows(spark: SparkSession, plan: SyntheticPlan) -> DataFrame:
    """Vertices (v, vlabel) and edges (a, b, elabel) of all graphs, as rows of one table."""

    def make(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            made = pd.DataFrame(list(_rows(plan, batch["id"].tolist())), columns=["graph_id", "v", "vlabel", "a", "b", "elabel"])
            yield made.astype({"v": "Int32", "a": "Int32", "b": "Int32"})

    return spark.range(plan.graphs).mapInPandas(make, ROW)


def assembled(rows: DataFrame, scratch: Scratch) -> GraphDB:
    """The database of written rows of synthetic_rows()."""
    vertices = rows.where("v is not null").select("graph_id", "v", "vlabel").withColumnRenamed("graph_id", "number")
    edges = rows.where("a is not null").select("graph_id", "a", "b", "elabel").withColumnRenamed("graph_id", "number")
    return assemble(vertices, edges, ["number"], scratch)


def synthetic(spark: SparkSession, plan: SyntheticPlan = SyntheticPlan()) -> GraphDB:
    scratch = Scratch(spark)
    return assembled(scratch.save(synthetic_rows(spark, plan)), scratch)


class SyntheticGraphs(DataSource):
    """spark.read.format("synthetic_graphs").option("name", "D500I20T40S300L30A0.05").option("parts", 8).load()"""

    @classmethod
    def name(cls) -> str:
        return "synthetic_graphs"

    def schema(self) -> str:
        return ROW

    def reader(self, schema):
        plan = parse_name(self.options.get("name", "D500I20T40S300L30A0.05"), distort=self.options.get("distort", "relabel"), seed=int(self.options.get("seed", 42)))
        return _Reader(plan, int(self.options.get("parts", 8)))


class _Reader(DataSourceReader):
    def __init__(self, plan: SyntheticPlan, parts: int) -> None:
        self.plan, self.parts = plan, parts

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        yield from _rows(self.plan, range(partition.value, self.plan.graphs, self.parts))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SyntheticGraphs)
