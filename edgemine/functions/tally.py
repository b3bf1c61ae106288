"""The six features of a growing pattern, each from its predecessor's.

An edge to a new vertex changes every feature in constant time, given the distances from each vertex; an edge between two
vertices relaxes the distances through itself, and trades places with the heaviest tree edge on the cycle that it closes.
"""

from __future__ import annotations

from dataclasses import dataclass

from .features import ALL


@dataclass(frozen=True)
class State:
    """Of a pattern: the primes of its vertices, degrees, sums of the primes of the edges at each vertex, distances, their sum
    over pairs, edges (weight, other end) of a least spanning tree at each vertex, and the features that are sums.
    """

    weights: tuple[int, ...]
    degrees: tuple[int, ...]
    around: tuple[int, ...]
    hops: tuple[tuple[int, ...], ...]
    total: int
    tree: tuple[tuple[tuple[int, int], ...], ...]
    lightest: int
    edges: int
    types: int
    by_vertex: int
    by_edge: int


class Tally:
    """Feature vectors as mixed-radix residues. vertex_weights, type_weights: primes by label code and by edge type."""

    def __init__(self, vertex_weights: list[int], type_weights: list[int], moduli: tuple[int, ...], names: tuple[str, ...] = ALL) -> None:
        self.vertex_weights, self.type_weights, self.moduli = vertex_weights, type_weights, moduli
        places = {name: k for k, name in enumerate(ALL)}
        if any(name not in places for name in names):
            raise ValueError(f"only {', '.join(ALL)} have a step from their predecessors")
        self.places = [places[name] for name in names]

    def packed(self, vector: tuple[int, ...]) -> int:
        h = 0
        for place, m in zip(self.places, self.moduli, strict=False):
            h = h * m + vector[place] % m
        return h

    def one(self, label: int) -> State:
        return State((self.vertex_weights[label],), (0,), (0,), ((0,),), 0, ((),), 0, 0, 0, 0, 0)

    def of(self, labels: list[int], edges: list[tuple[int, int, int]]) -> State:
        """The state of a pattern whose edges are in an order in which each touches one before, its vertices in order of use."""
        state = self.one(labels[0])
        for s, d, t in edges:
            new = max(s, d) == len(state.weights)
            state = self._grown(state, s, d, t, labels[max(s, d)] if new else None)
        return state

    def after(self, state: State, labels: list[int], step: tuple[int, int, int, int], kind: tuple[int, int, int]) -> State:
        s, d, t, fresh = step
        return self._grown(state, s, d, t, (kind[1] if d == len(labels) else kind[0]) if fresh else None)

    def hash_after(self, state: State, labels: list[int], step: tuple[int, int, int, int], kind: tuple[int, int, int]) -> int:
        """The residues of the pattern that a step makes."""
        s, d, t, fresh = step
        return self.packed(self.vector_after(state, s, d, t, (kind[1] if d == len(labels) else kind[0]) if fresh else None))

    def vector(self, state: State) -> tuple[int, ...]:
        return len(state.weights) * state.edges, state.types, state.lightest, state.total, state.by_vertex, state.by_edge

    def vector_after(self, state: State, s: int, d: int, t: int, new: int | None) -> tuple[int, ...]:
        w = self.type_weights[t]
        n, m = len(state.weights), state.edges + 1
        if new is not None:
            u, p = min(s, d), self.vertex_weights[new]
            q, k, a = state.weights[u], state.degrees[u], state.around[u]
            return (
                (n + 1) * m, state.types + p * q * w, state.lightest + w, state.total + sum(state.hops[u]) + n,
                state.by_vertex + (2 * k + 1) * q + p, state.by_edge + (2 * k + 1) * a + (k + 1) ** 2 * w + w,
            )
        p, q, j, k = state.weights[s], state.weights[d], state.degrees[s], state.degrees[d]
        by_edge = state.by_edge + (2 * j + 1) * state.around[s] + (j + 1) ** 2 * w + (2 * k + 1) * state.around[d] + (k + 1) ** 2 * w
        heaviest = self._heaviest(state, s, d)
        closer = sum(map(sum, self._relaxed(state, s, d))) // 2
        return n * m, state.types + p * q * w, state.lightest - max(heaviest[0] - w, 0), closer, state.by_vertex + (2 * j + 1) * p + (2 * k + 1) * q, by_edge

    @staticmethod
    def _relaxed(state: State, s: int, d: int) -> list[list[int]]:
        """Distances when s and d are neighbours as well."""
        from_s, from_d = state.hops[s], state.hops[d]
        return [[min(x, a + 1 + q, b + 1 + p) for x, p, q in zip(row, from_s, from_d, strict=True)] for row, a, b in zip(state.hops, from_s, from_d, strict=True)]

    @staticmethod
    def _heaviest(state: State, s: int, d: int) -> tuple[int, int, int]:
        """The heaviest edge (weight, end, end) on the tree's path between two vertices."""
        stack: list[tuple[int, int, tuple[int, int, int]]] = [(s, -1, (-1, s, s))]
        while stack:
            v, before, most = stack.pop()
            if v == d:
                return most
            for w, x in state.tree[v]:
                if x != before:
                    stack.append((x, v, max(most, (w, v, x))))
        raise ValueError("a pattern has to be connected")

    def _grown(self, state: State, s: int, d: int, t: int, new: int | None) -> State:
        w = self.type_weights[t]
        size, types, lightest, total, by_vertex, by_edge = self.vector_after(state, s, d, t, new)
        weights, degrees, around, tree = list(state.weights), list(state.degrees), list(state.around), [list(x) for x in state.tree]
        if new is not None:
            u, v = min(s, d), len(weights)
            weights.append(self.vertex_weights[new])
            degrees.append(0)
            around.append(0)
            tree.append([])
            row = [x + 1 for x in state.hops[u]]
            hops = [[*old, x] for old, x in zip(state.hops, row, strict=True)] + [[*row, 0]]
            heavier = True
        else:
            u, v = s, d
            hops = self._relaxed(state, s, d)
            weight, a, b = self._heaviest(state, s, d)
            heavier = weight > w
            if heavier:
                tree[a].remove((weight, b))
                tree[b].remove((weight, a))
        if heavier:
            tree[u].append((w, v))
            tree[v].append((w, u))
        for x in (u, v):
            degrees[x] += 1
            around[x] += w
        return State(tuple(weights), tuple(degrees), tuple(around), tuple(map(tuple, hops)), total, tuple(map(tuple, tree)), lightest, state.edges + 1, types, by_vertex, by_edge)
