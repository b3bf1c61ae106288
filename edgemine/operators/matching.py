"""Occurrences of given patterns: containment, least number of absent edges, supports, and the exact test on small graphs."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scratch import Scratch
from ..model import GraphDB
from . import growth
from .depth import MOST_EDGES


@dataclass(frozen=True)
class Pattern:
    """vlabels: codes. edges: (end, end, edge label code). A connected pattern of an edge or more."""

    vlabels: tuple[int, ...]
    edges: tuple[tuple[int, int, int], ...]

    def ordered(self, weight=lambda kind: 0) -> Pattern:
        """The same pattern, its edges in an order in which each touches one before, rarest first; vertices in order of use."""
        left, seen, order = list(self.edges), set(), []
        kind = lambda e: (min(self.vlabels[e[0]], self.vlabels[e[1]]), max(self.vlabels[e[0]], self.vlabels[e[1]]), e[2])
        while left:
            open_ = [e for e in left if not seen or e[0] in seen or e[1] in seen]
            if not open_:
                raise ValueError("a pattern has to be connected")
            e = min(open_, key=lambda e: (e[0] not in seen) + (e[1] not in seen) if seen else weight(kind(e)))
            left.remove(e)
            order.append(e)
            seen |= {e[0], e[1]}
        place: dict[int, int] = {}
        for s, d, _ in order:
            for v in (s, d):
                place.setdefault(v, len(place))
        labels = [0] * len(place)
        for v, k in place.items():
            labels[k] = self.vlabels[v]
        return Pattern(tuple(labels), tuple((place[s], place[d], l) for s, d, l in order))


def plan(patterns: Sequence[Pattern]) -> tuple[list[Pattern], list[growth.EdgeType]]:
    """Patterns in growing order, and the edge types they have."""
    ordered = [p.ordered() for p in patterns]
    kinds = sorted({(min(p.vlabels[s], p.vlabels[d]), max(p.vlabels[s], p.vlabels[d]), l) for p in ordered for s, d, l in p.edges})
    return ordered, [growth.EdgeType(k, *x, 0, 0) for k, x in enumerate(kinds)]


def patterns_frame(db: GraphDB, patterns: Sequence[Pattern]) -> tuple[DataFrame, list[growth.EdgeType]]:
    """(pid, vlabels, edges(s, d, t)) of patterns, pid from 1; s is the end with the lesser label."""
    ordered, types = plan(patterns)
    number = {(x.a, x.b, x.l): x.t for x in types}
    rows = []
    for k, p in enumerate(ordered, 1):
        edges = []
        for s, d, l in p.edges:
            if p.vlabels[s] > p.vlabels[d]:
                s, d = d, s
            edges.append((s, d, number[p.vlabels[s], p.vlabels[d], l]))
        rows.append((k, list(p.vlabels), edges))
    return db.spark.createDataFrame(rows, "pid long, vlabels array<int>, edges array<struct<s:int,d:int,t:int>>"), types


def embeddings_of(patterns: DataFrame, hosted: DataFrame, beta: int, scratch: Scratch) -> DataFrame:
    """Occurrences (pid, graph_id, image, absent) of patterns (pid, vlabels, edges in growing order), by one growth step an edge."""
    sized = scratch.save(patterns.select("pid", "vlabels", "edges"))
    told = sized.agg(F.count("*"), F.max(F.size("edges"))).first()
    count, top = told[0], told[1] or 0
    if top > MOST_EDGES:
        raise ValueError(f"absent edges are bits of a long: {MOST_EDGES} edges at most")
    done: DataFrame | None = None
    occurrences: DataFrame | None = None
    for k in range(top):
        edge = F.get("edges", F.lit(k))
        before = F.size(F.array_distinct(F.flatten(F.transform(F.slice("edges", 1, k), lambda e: F.array(e["s"], e["d"]))))) if k else F.lit(0)
        after = F.size(F.array_distinct(F.flatten(F.transform(F.slice("edges", 1, k + 1), lambda e: F.array(e["s"], e["d"])))))
        open_ = sized.where(F.size("edges") > k)
        steps = open_.select(
            F.col("pid").alias("cid"), (F.col("pid") if k else F.lit(0).cast("long")).alias("pid"), (after - before).alias("fresh"), edge["s"].alias("s"), edge["d"].alias("d"), edge["t"].alias("t"),
            F.lit(k).alias("k"), growth.needed_labels(F.col("vlabels")).alias("needs"),
        )
        source = growth.start(hosted) if occurrences is None else occurrences
        occurrences = scratch.save_bucketed(growth.grow_occurrences(source, steps, hosted, beta, count <= growth.BROADCAST_ROWS), "graph_id", lies=True)
        ended = occurrences.join(sized.where(F.size("edges") == k + 1).select("pid"), "pid", "left_semi")
        done = ended if done is None else done.unionByName(ended)
    return done if done is not None else growth.start(hosted).limit(0)


def embeddings(db: GraphDB, patterns: Sequence[Pattern], beta: int) -> tuple[DataFrame, DataFrame]:
    """(patterns frame, occurrences). Vertices without a present edge are null in an image."""
    frame, types = patterns_frame(db, patterns)
    scratch = Scratch(db.spark)
    hosted = scratch.save_bucketed(growth.hosts(db, types), "graph_id")
    return frame, embeddings_of(frame, hosted, beta, scratch)


def contains(db: GraphDB, patterns: Sequence[Pattern], beta: int) -> DataFrame:
    """(pid, graph_id) where the pattern occurs with at most beta absent edges."""
    return embeddings(db, patterns, beta)[1].select("pid", "graph_id").distinct()


def min_absent(db: GraphDB, patterns: Sequence[Pattern], most: int) -> DataFrame:
    """(pid, graph_id, absent): least number of absent edges, where that is `most` or less."""
    found = embeddings(db, patterns, most)[1]
    return found.groupBy("pid", "graph_id").agg(F.min(F.bit_count("absent")).cast("int").alias("absent"))


def least_cost(host: Pattern, pattern: Pattern, most: int) -> int | None:
    """Least number of pattern edges without an equal host edge, over all maps of vertices that keep labels and ends apart; None past `most`.

    By backtracking; for single pairs of small graphs and for tests.
    """
    there = {(s, d): l for s, d, l in host.edges} | {(d, s): l for s, d, l in host.edges}
    best: list[int | None] = [None]

    def place(v: int, image: list[int], cost: int) -> None:
        if cost > most or (best[0] is not None and cost >= best[0]):
            return
        if v == len(pattern.vlabels):
            best[0] = cost
            return
        for x in range(len(host.vlabels)):
            if x in image or host.vlabels[x] != pattern.vlabels[v]:
                continue
            image.append(x)
            more = sum(1 for s, d, l in pattern.edges if max(s, d) == v and there.get((image[s], image[d])) != l)
            place(v + 1, image, cost + more)
            image.pop()

    place(0, [], 0)
    return best[0]


def is_beta_isomorphic(part: Pattern, pattern: Pattern, beta: int) -> bool:
    """Whether a host part with as many vertices is the pattern with at most beta edges absent; more edges in the part cost nothing, as they may be left out."""
    return len(part.vlabels) == len(pattern.vlabels) and least_cost(part, pattern, beta) is not None


def pattern_contains(large: Pattern, small: Pattern) -> bool:
    """Whether a pattern holds another one exactly."""
    return least_cost(large, small, 0) is not None
