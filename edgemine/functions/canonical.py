"""Canonical codes of small labelled graphs: equal codes if and only if isomorphic."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


def canonical(vlabels: list[int], edges: list[tuple[int, int, int]]) -> str:
    """Code of a graph given by vertex labels and edges (end, end, label).

    Vertices are split into classes by label and, again and again, by the classes and edge labels around them. While a class
    has several members each is singled out in turn, and the least adjacency listing of all leaves is the code.
    """
    n = len(vlabels)
    around: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    for s, d, label in edges:
        around[s].append((d, label))
        around[d].append((s, label))

    def refined(colour: list[int]) -> list[int]:
        while True:
            marks = [(colour[v], tuple(sorted((colour[w], label) for w, label in around[v]))) for v in range(n)]
            rank = {m: k for k, m in enumerate(sorted(set(marks)))}
            new = [rank[m] for m in marks]
            if len(rank) == len(set(colour)):
                return new
            colour = new

    def listing(colour: list[int]) -> tuple:
        return tuple(vlabels[v] for v in sorted(range(n), key=colour.__getitem__)), tuple(sorted((min(colour[s], colour[d]), max(colour[s], colour[d]), label) for s, d, label in edges))

    best: tuple | None = None

    def search(colour: list[int]) -> None:
        nonlocal best
        members: dict[int, list[int]] = {}
        for v, c in enumerate(colour):
            members.setdefault(c, []).append(v)
        shared = [c for c in sorted(members) if len(members[c]) > 1]
        if not shared:
            found = listing(colour)
            if best is None or found < best:
                best = found
            return
        seen = set()
        for v in members[shared[0]]:
            like = tuple(sorted((w, label) for w, label in around[v]))
            if like in seen:  # a twin: exchanging the two changes nothing
                continue
            seen.add(like)
            search(refined([2 * c + (c == shared[0] and w != v) for w, c in enumerate(colour)]))

    ranks = {x: k for k, x in enumerate(sorted(set(vlabels)))}
    search(refined([ranks[x] for x in vlabels]))
    labels, listed = best or ((), ())
    return ",".join(map(str, labels)) + "|" + ";".join(f"{s}-{d}:{label}" for s, d, label in listed)


@F.pandas_udf(T.StringType())
def canonical_code(vlabels: pd.Series, edges: pd.Series) -> pd.Series:
    """Code of patterns whose edges are structs (s, d, t)."""
    return pd.Series([canonical(v.tolist() if hasattr(v, "tolist") else list(v), [(e["s"], e["d"], e["t"]) for e in es]) for v, es in zip(vlabels, edges, strict=True)])


def code_of_unique(vlabels: str, edges: str) -> Column:
    """The same code, as a native expression, of patterns that hold no label twice."""
    labels = F.array_sort(vlabels)
    place = lambda v: F.array_position(labels, F.get(vlabels, v)) - 1
    ends = F.transform(edges, lambda e: F.struct(F.least(place(e["s"]), place(e["d"])).alias("s"), F.greatest(place(e["s"]), place(e["d"])).alias("d"), e["t"].alias("t")))
    listed = F.transform(F.array_sort(ends), lambda e: F.concat(e["s"].cast("string"), F.lit("-"), e["d"].cast("string"), F.lit(":"), e["t"].cast("string")))
    return F.concat(F.array_join(labels.cast("array<string>"), ","), F.lit("|"), F.array_join(listed, ";"))


def connected_deletions(vlabels: list[int], edges: list[tuple[int, int, int]]) -> list[tuple[list[int], list[tuple[int, int, int]]]]:
    """The connected patterns with one edge less: an edge that is no bridge goes alone, one to a leaf takes the leaf along.

    A pattern of one edge has none.
    """
    found = []
    if len(edges) < 2:
        return found
    degree = [0] * len(vlabels)
    for s, d, _ in edges:
        degree[s] += 1
        degree[d] += 1
    over = bridges(len(vlabels), edges)
    for k, (s, d, _) in enumerate(edges):
        rest = edges[:k] + edges[k + 1 :]
        if k not in over:
            found.append((list(vlabels), rest))
        elif degree[s] == 1 or degree[d] == 1:
            leaf = s if degree[s] == 1 else d
            found.append((vlabels[:leaf] + vlabels[leaf + 1 :], [(a - (a > leaf), b - (b > leaf), label) for a, b, label in rest]))
    return found


def bridges(n: int, edges: list[tuple[int, int, int]]) -> set[int]:
    """Places of the edges without which a connected graph falls apart, by lowest reachable depths."""
    around: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    for k, (s, d, _) in enumerate(edges):
        around[s].append((d, k))
        around[d].append((s, k))
    depth, low, found = [-1] * n, [0] * n, set()
    for root in range(n):
        if depth[root] >= 0:
            continue
        depth[root] = low[root] = 0
        stack = [(root, -1, iter(around[root]))]
        while stack:
            v, by, rest = stack[-1]
            step = next(rest, None)
            if step is None:
                stack.pop()
                if stack:
                    up = stack[-1][0]
                    low[up] = min(low[up], low[v])
                    if low[v] > depth[up]:
                        found.add(by)
            elif step[1] != by:
                w, k = step
                if depth[w] < 0:
                    depth[w] = low[w] = depth[v] + 1
                    stack.append((w, k, iter(around[w])))
                else:
                    low[v] = min(low[v], depth[w])
    return found


@F.pandas_udf(T.ArrayType(T.StringType()))
def deletion_codes(vlabels: pd.Series, edges: pd.Series) -> pd.Series:
    """Distinct codes of the connected patterns with one edge less."""
    return pd.Series(
        [sorted({canonical(a, b) for a, b in connected_deletions(list(v), [(e["s"], e["d"], e["t"]) for e in es])}) for v, es in zip(vlabels, edges, strict=True)]
    )
