"""Depth-first mining, a class of patterns a task, over a database small enough to be sent to every task.

A class holds the patterns whose lowest-ranked edge type is the same one: it grows from that type's edge by types of the
same or a higher rank alone, so finished types are out of the search and classes share nothing. Along a path of the
search a task keeps the occurrences of the path's patterns and no others.
"""

from __future__ import annotations

import math
import random
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd

from ..functions.canonical import canonical, connected_deletions
from ..functions.tally import Tally
from ..model import GraphDB, MiningParams

EDGE = "array<struct<s:int,d:int,t:int>>"
ROWS = (
    f"pid long, vlabels array<int>, edges {EDGE}, support long, exact_support long, type_support array<long>, min_type_support long, code string, run int, "
    "candidates long, codes long, hits long, counted long"
)
#: Edges of a pattern, whose absence is a bit of a long.
MOST_EDGES = 62


@dataclass(frozen=True)
class Packed:
    """A database as arrays. held[label, graph]: vertices of that label. For each frequent type t, kinds[t] =
    (a, b, label), its edges' ends xs[t] (of label a) and ys[t] ordered by graph, starts[t][graph] where a graph's begin.
    weights: primes of vertex labels and of the types' edge labels.
    """

    graphs: int
    held: np.ndarray
    kinds: list[tuple[int, int, int]]
    starts: list[np.ndarray]
    xs: list[np.ndarray]
    ys: list[np.ndarray]
    supports: list[tuple[int, int]]
    vertex_weights: list[int]
    type_weights: list[int]

    def rarest_first(self) -> list[int]:
        """Ranks of the types: a rare type's class has all others to grow by, but few graphs."""
        order = sorted(range(len(self.kinds)), key=lambda t: (self.supports[t][1], t))
        ranks = [0] * len(order)
        for rank, t in enumerate(order):
            ranks[t] = rank
        return ranks


def fits(db: GraphDB, rows: int, cells: int) -> bool:
    """Whether a database has at most `rows` vertices and edges, and a table of labels by graph at most `cells` cells."""
    vertices = db.vertices.agg({"*": "count", "graph_id": "approx_count_distinct", "vlabel": "max"}).first()
    if vertices["count(1)"] > rows:
        return False
    return vertices["count(1)"] + db.edges.count() <= rows and 1.2 * vertices["approx_count_distinct(graph_id)"] * ((vertices["max(vlabel)"] or 0) + 1) <= cells


def packed(db: GraphDB, params: MiningParams) -> Packed:
    """The arrays of a database for which fits() holds; types that no frequent pattern can have are left out."""
    v = db.vertices.select("graph_id", "vid", "vlabel").toArrow()
    e = db.edges.select("graph_id", "src", "dst", "elabel").toArrow()
    g, vid, label = (v[c].to_numpy().astype(np.int64) for c in ("graph_id", "vid", "vlabel"))
    names, g = np.unique(g, return_inverse=True)
    graphs = len(names)
    vertex_weights = [r["prime"] for r in sorted(db.vlabels.collect(), key=lambda r: r["code"])]
    edge_weights = [r["prime"] for r in sorted(db.elabels.collect(), key=lambda r: r["code"])]
    held = np.bincount(label * graphs + g, minlength=len(vertex_weights) * graphs).reshape(len(vertex_weights), graphs).astype(np.int32)
    width = int(vid.max(initial=0)) + 1
    place = np.full(graphs * width, -1, np.int64)
    place[g * width + vid] = label
    eg = np.searchsorted(names, e["graph_id"].to_numpy())
    src, dst, kind = (e[c].to_numpy().astype(np.int64) for c in ("src", "dst", "elabel"))
    ls, ld = place[eg * width + src], place[eg * width + dst]
    turned = ls > ld
    a, b = np.where(turned, ld, ls), np.where(turned, ls, ld)
    x, y = np.where(turned, dst, src), np.where(turned, src, dst)
    base, more = max(len(vertex_weights), 1), max(len(edge_weights), 1)
    key = (a * base + b) * more + kind
    found = []
    for k in np.unique(key):
        own = np.flatnonzero(key == k)
        own = own[np.argsort(eg[own], kind="stable")]
        i, j, l = int(k) // more // base, int(k) // more % base, int(k) % more
        full = len(np.unique(eg[own]))
        both = int((held[i] >= 2).sum() if i == j else ((held[i] > 0) & (held[j] > 0)).sum()) if params.beta else full
        if both >= params.gamma and full >= max(params.least_type_support, 1):
            gs, px, py = eg[own], x[own], y[own]
            if i == j:
                gs, px, py = np.repeat(gs, 2), np.stack([px, py], 1).ravel(), np.stack([py, px], 1).ravel()
            found.append(((i, j, l), (both, full), np.searchsorted(gs, np.arange(graphs + 1)), px.astype(np.int32), py.astype(np.int32)))
    kinds, supports, starts, xs, ys = ([f[c] for f in found] for c in range(5))
    return Packed(graphs, held, kinds, starts, xs, ys, supports, vertex_weights, [edge_weights[k[2]] for k in kinds])


@dataclass
class Node:
    """A pattern and its occurrences: of each the graph, the image of each vertex (-1: unbound), the bits of the edges it lacks and their number.

    As bits of graphs: in `any` those with an occurrence, in whole[t] those with one that has all edges of type t; in
    `spare` and whole_spare[t] those where such a one may lack an edge more.
    """

    labels: list[int]
    edges: list[tuple[int, int, int]]
    graph: np.ndarray
    image: np.ndarray
    absent: np.ndarray
    lacks: np.ndarray
    support: int = 0
    exact: int = 0
    by_type: tuple[int, ...] = ()
    any: int = 0
    spare: int = 0
    whole: dict[int, int] = field(default_factory=dict)
    whole_spare: dict[int, int] = field(default_factory=dict)


Step = tuple[int, int, int, int]


def bits(there: np.ndarray) -> int:
    return int.from_bytes(np.packbits(there, bitorder="little").tobytes(), "little")


class Grower:
    """Growth of patterns by an edge over a packed database; ranks order the types, the class is the least rank allowed."""

    def __init__(self, db: Packed, params: MiningParams, ranks: list[int], cls: int, recheck: str = "all", most_occurrences: int | None = None) -> None:
        self.db, self.params, self.recheck, self.most_occurrences = db, params, recheck, most_occurrences
        self.most = min(params.max_edges or MOST_EDGES, MOST_EDGES)
        self.unlimited = params.max_edges is None or params.max_edges > MOST_EDGES
        self.touching: dict[int, list[tuple[int, int, bool]]] = {}
        self.joining: dict[tuple[int, int], list[int]] = {}
        for t, (a, b, _) in enumerate(db.kinds):
            if ranks[t] < cls:
                continue
            self.touching.setdefault(a, []).append((t, b, True))
            if a != b:
                self.touching.setdefault(b, []).append((t, a, False))
            self.joining.setdefault((a, b), []).append(t)
        self.room: dict[tuple[int, int], int] = {}
        self.typed: dict[tuple[int, int], int] = {}

    def holding(self, label: int, count: int) -> int:
        """The graphs, as bits, with so many vertices of a label."""
        key = (label, count)
        if key not in self.room:
            self.room[key] = bits(self.db.held[label] >= count)
        return self.room[key]

    def having(self, t: int, count: int) -> int:
        """The graphs, as bits, with so many edges of a type."""
        key = (t, count)
        if key not in self.typed:
            a, b, _ = self.db.kinds[t]
            self.typed[key] = bits(np.diff(self.db.starts[t]) >= count * (1 + (a == b)))
        return self.typed[key]

    def has_room(self, label: int, count: int) -> bool:
        """Whether enough graphs hold so many vertices of a label."""
        return self.holding(label, count).bit_count() >= self.params.gamma

    def promising(self, node: Node, step: Step) -> bool:
        """Whether a step can make a frequent pattern, by the graphs alone: a graph that supports it, or has all its edges of a
        type, does so for the pattern before, and has an edge of the step's type or lets another be absent.
        """
        s, d, t, fresh = step
        need = self.params.least_type_support
        one, spare = self.having(t, 1), node.spare
        if fresh:
            new = self.db.kinds[t][1 if d == len(node.labels) else 0]
            room = self.holding(new, node.labels.count(new) + 1)
            one, spare = one & room, spare & room
        if (node.any & one | spare).bit_count() < self.params.gamma:
            return False
        count = 1 + sum(e[2] == t for e in node.edges)
        if (node.whole.get(t, node.any) & one & self.having(t, count)).bit_count() < need:
            return False
        return self.recheck != "all" or all((w & (one | node.whole_spare[k] & (spare if fresh else -1))).bit_count() >= need for k, w in node.whole.items() if k != t)

    def start(self, t: int) -> Node | None:
        a, b, _ = self.db.kinds[t]
        every = np.flatnonzero((self.db.held[a] >= 2) if a == b else (self.db.held[a] > 0) & (self.db.held[b] > 0))
        n = len(every)
        none = Node([a, b], [], every, np.full((n, 2), -1, np.int32), np.zeros(n, np.int64), np.zeros(n, np.int8))
        return self.grown(none, (0, 1, t, 0))

    def open(self, node: Node) -> bool:
        """Whether a pattern may have an edge more."""
        if len(node.edges) < self.most:
            return True
        if self.unlimited:
            raise RuntimeError(f"a pattern of {MOST_EDGES} edges may grow: raise gamma or set max_edges")
        return False

    def steps(self, node: Node) -> list[Step]:
        """Ways to add an edge: (place, place, type, new vertices); the first place has the type's lesser label."""
        if not self.open(node):
            return []
        there = {(s, d) for s, d, _ in node.edges} | {(d, s) for s, d, _ in node.edges}
        found: list[Step] = []
        for i in range(len(node.labels)):
            found += self.steps_at(node, i, there)
        return found

    def steps_at(self, node: Node, i: int, there: set[tuple[int, int]]) -> list[Step]:
        """Those that lead from a vertex to a new one, or join it with one of a lower place."""
        labels, n, found = node.labels, len(node.labels), []
        if self.params.max_vertices is None or n < self.params.max_vertices:
            for t, other, forward in self.touching.get(labels[i], ()):
                if self.has_room(other, labels.count(other) + 1):
                    found.append((i, n, t, 1) if forward else (n, i, t, 1))
        for j in range(i):
            if (i, j) not in there:
                s, d = (i, j) if labels[i] < labels[j] else (j, i)
                found += [(s, d, t, 0) for t in self.joining.get((labels[s], labels[d]), ())]
        return found

    def inherited(self, node: Node, step: Step, child: Node, alive: list[Step]) -> list[Step]:
        """The steps of a child: of its parent's those not known to fail, for a step that fails fails for all that hold the parent; and those at its new vertex."""
        if not self.open(child):
            return []
        n, labels, fresh, found = len(node.labels), child.labels, step[3], []
        joined = {step[0], step[1]}
        for s, d, t, new in alive:
            if not new:
                if fresh or {s, d} != joined:
                    found.append((s, d, t, 0))
            elif self.params.max_vertices is None or len(labels) < self.params.max_vertices:
                other = self.db.kinds[t][1 if d == n else 0]
                if self.has_room(other, labels.count(other) + 1):
                    found.append((s, n + fresh, t, 1) if d == n else (n + fresh, d, t, 1))
        if fresh:
            found += self.steps_at(child, n, {(step[0], step[1]), (step[1], step[0])})
        return found

    def shape(self, node: Node, step: Step) -> tuple[list[int], list[tuple[int, int, int]]]:
        """Labels and edges of the pattern that a step makes."""
        s, d, t, fresh = step
        a, b, _ = self.db.kinds[t]
        return node.labels + ([b if d == len(node.labels) else a] if fresh else []), [*node.edges, (s, d, t)]

    def graphs_of(self, graph: np.ndarray) -> int:
        """Graphs that occur in an array of them, as bits."""
        there = np.zeros(self.db.graphs, bool)
        there[graph] = True
        return bits(there)

    def grown(self, node: Node, step: Step) -> Node | None:
        """The frequent pattern that a step makes, with its occurrences; None if it is not frequent."""
        s, d, t, fresh = step
        db, beta, need = self.db, self.params.beta, self.params.least_type_support
        labels, edges = self.shape(node, step)
        graph, image, absent, lacks = node.graph, node.image, node.absent, node.lacks
        if fresh:
            new = labels[-1]
            room = db.held[new][graph] >= labels.count(new)
            if not room.all():
                graph, image, absent, lacks = graph[room], image[room], absent[room], lacks[room]
            image = np.concatenate([image, np.full((len(graph), 1), -1, np.int32)], axis=1)
        first = db.starts[t][graph]
        count = db.starts[t][graph + 1] - first
        rows = np.repeat(np.arange(len(graph)), count)
        at = np.arange(len(rows)) - np.repeat(count.cumsum() - count - first, count)
        x, y = db.xs[t][at], db.ys[t][at]
        placed = image[rows]
        to_s, to_d = placed[:, s], placed[:, d]
        fit = ((to_s == x) | ((to_s < 0) & (placed != x[:, None]).all(axis=1))) & ((to_d == y) | ((to_d < 0) & (placed != y[:, None]).all(axis=1)))
        hit, x, y = rows[fit], x[fit], y[fit]
        bit = len(node.edges)
        own = sum(1 << k for k, e in enumerate(edges) if e[2] == t)
        new_type = self.graphs_of(graph[hit][(absent[hit] & own) == 0])
        if new_type.bit_count() < need:
            return None
        made = placed[fit]
        made[:, s], made[:, d] = x, y
        parts = [(graph[hit], made, absent[hit], lacks[hit])]
        if beta:
            kept = lacks < beta
            if not fresh:
                there = np.zeros(len(graph), bool)
                there[hit] = True
                kept &= ~((image[:, s] >= 0) & (image[:, d] >= 0) & there)
            parts.append((graph[kept], image[kept], absent[kept] | np.int64(1 << bit), lacks[kept] + np.int8(1)))
        graph, image, absent, lacks = (np.concatenate(c) for c in zip(*parts, strict=True))
        every = self.graphs_of(graph)
        if every.bit_count() < self.params.gamma:
            return None
        masks = {kind: sum(1 << k for k, e in enumerate(edges) if e[2] == kind) for kind in dict.fromkeys(e[2] for e in edges)}
        whole = {}
        for kind, mask in masks.items():
            whole[kind] = new_type if kind == t else self.graphs_of(graph[(absent & mask) == 0])
            if whole[kind].bit_count() < need and self.recheck == "all":
                return None
        if self.most_occurrences is not None and len(graph) > self.most_occurrences:
            raise RuntimeError(f"{len(graph)} occurrences of a pattern exceed max_occurrences")
        exact = self.graphs_of(graph[lacks == 0])
        spare, whole_spare = 0, dict.fromkeys(masks, 0)
        if beta:
            open_graph, open_absent = (graph, absent) if beta > len(edges) else (graph[lacks < beta], absent[lacks < beta])
            spare = self.graphs_of(open_graph)
            whole_spare = {kind: self.graphs_of(open_graph[(open_absent & mask) == 0]) for kind, mask in masks.items()}
        return Node(labels, edges, graph, image, absent, lacks, every.bit_count(), exact.bit_count(), tuple(w.bit_count() for w in whole.values()), every, spare, whole, whole_spare)

    def rebuilt(self, edges: list[tuple[int, int, int]]) -> Node:
        """A frequent pattern's occurrences again, from its edges in the order in which they were added."""
        node = self.start(edges[0][2])
        for s, d, t in edges[1:]:
            node = self.grown(node, (s, d, t, int(max(s, d) == len(node.labels))))
        return node


@dataclass(frozen=True)
class Search:
    """What a task does: the method and its settings, of the engine's options."""

    method: str
    small_edges: int
    moduli: tuple[int, ...]
    features: tuple[str, ...]
    phi: float | str
    phi_times: int
    reset: str
    seeds: str
    seed: int
    recheck: str
    most_occurrences: int | None
    confirm: bool = False


class Table:
    """The vectors seen: a bit each, while all of them fit `most` bits; else those seen by themselves."""

    def __init__(self, vectors: int, most: int = 1 << 30) -> None:
        self.bits = np.zeros(-(-vectors // 8), np.uint8) if vectors <= most else None
        self.some: set[int] = set()

    def __contains__(self, h: int) -> bool:
        return bool(self.bits[h >> 3] >> (h & 7) & 1) if self.bits is not None else h in self.some

    def add(self, h: int) -> None:
        if self.bits is not None:
            self.bits[h >> 3] |= 1 << (h & 7)
        else:
            self.some.add(h)


class ClassSearch:
    """The search of one class in one run.

    All steps of a pattern are tried before the search goes down, so that its children leave out those that fail.
    """

    def __init__(self, db: Packed, params: MiningParams, ranks: list[int], cls: int, run: int, search: Search, saved: Table | None = None, kept_rows: int = 4_000_000) -> None:
        self.grower = Grower(db, params, ranks, cls, search.recheck, search.most_occurrences)
        self.root = ranks.index(cls)
        self.run, self.search, self.db, self.kept_rows = run, search, db, kept_rows
        self.draw = random.Random(f"{search.seed}/{run}/{cls}")
        self.saved = saved or Table(math.prod(search.moduli) if search.moduli else 1 << 62)
        self.hits_of: dict[int, int] = {}
        self.held_by: dict[int, list] = {}
        self.told = {"candidates": 0, "codes": 0, "hits": 0, "counted": 0}

    def down(self, root: Node, tried, most: int | None = None, state=None) -> Iterator[tuple[Node, str | None]]:
        """What grows from a pattern, depth first. tried(node, state, steps): the steps that do not fail, and the new patterns among them.

        Children wait with their occurrences while a path's hold kept_rows at most; beyond it they are grown again.
        """
        path = []

        def enter(node: Node, state, steps: list[Step]) -> Iterator[tuple[Node, str | None]]:
            alive, made = [], []
            for step, child, code in tried(node, state, steps):
                alive.append(step)
                if child is not None:
                    yield child, code
                    if most is None or len(child.edges) < most:
                        rows = len(child.graph)
                        waits = held[0] + rows <= self.kept_rows
                        held[0] += rows * waits
                        made.append((step, child if waits else None))
            path.append((node, state, alive, made))

        held = [0]
        yield from enter(root, state, self.grower.steps(root))
        while path:
            node, state, alive, made = path[-1]
            if not made:
                path.pop()
                continue
            step, child = made.pop()
            if child is None:
                child = self.grower.grown(node, step)
            else:
                held[0] -= len(child.graph)
            yield from enter(child, self.next_state(state, node, step), self.grower.inherited(node, step, child, alive))

    def next_state(self, state, node: Node, step: Step):
        return None if state is None else self.tally.after(state, node.labels, step, self.db.kinds[step[2]])

    def exhaustive(self, most: int | None = None) -> Iterator[tuple[Node, str]]:
        """Every pattern of the class of at most `most` edges with its canonical code; a code is counted once."""
        root = self.grower.start(self.root)
        self.told["counted"] += 1
        if root is None:
            return
        code = canonical(root.labels, root.edges)
        known = {code: True}

        def tried(node: Node, state, steps: list[Step]):
            for step in steps:
                self.told["candidates"] += 1
                if not self.grower.promising(node, step):
                    continue
                self.told["codes"] += 1
                code = canonical(*self.grower.shape(node, step))
                good = known.get(code)
                if good is None:
                    self.told["counted"] += 1
                    child = self.grower.grown(node, step)
                    known[code] = child is not None
                    if child is not None:
                        yield step, child, code
                else:
                    self.told["hits"] += 1
                    if good:
                        yield step, None, code

        yield root, code
        if most is None or most > 1:
            yield from self.down(root, tried, most)

    def turned(self, steps: list[Step]) -> list[Step]:
        """Steps type by type in random order, and of a type in random order."""
        self.draw.shuffle(steps)
        kinds = sorted({t for _, _, t, _ in steps})
        self.draw.shuffle(kinds)
        place = {t: k for k, t in enumerate(kinds)}
        return sorted(steps, key=lambda step: place[step[2]])

    def goes_on(self, h: int, shape) -> bool:
        """Whether a hit is followed all the same: by chance phi, or with "bridge" the likelier the fewer connected patterns
        with an edge less there are that lead to it; a vector is followed `phi_times` times at most, as most hits are repeats.
        """
        phi = self.search.phi
        if not phi or self.hits_of.get(h, 0) >= self.search.phi_times:
            return False
        if phi == "bridge":
            phi = 1 / max(len(connected_deletions(*shape)), 1)
        if self.draw.random() >= phi:
            return False
        self.hits_of[h] = self.hits_of.get(h, 0) + 1
        return True

    def known(self, h: int, shape) -> bool:
        """Whether a pattern found with this vector is the same, by canonical codes; a shape has no code until its vector is hit."""
        held = self.held_by.get(h, [])
        for k, one in enumerate(held):
            if not isinstance(one, str):
                self.told["codes"] += 1
                held[k] = canonical(*one)
        self.told["codes"] += 1
        return canonical(*shape) in held

    def hashed(self) -> Iterator[tuple[Node, str | None]]:
        """Small patterns by their codes, then what random growth from them reaches, by hash vectors."""
        low = self.search.small_edges - 1
        seeds: list[tuple[list[tuple[int, int, int]], Node | None]] = []
        room = self.kept_rows
        for node, code in self.exhaustive(low):
            if len(node.edges) == low or self.search.seeds == "all":
                room -= len(node.graph)
                seeds.append((node.edges, node if room > 0 else None))
            if self.run == 1:
                yield node, code
        self.draw.shuffle(seeds)
        self.tally = Tally(self.db.vertex_weights, self.db.type_weights, self.search.moduli, self.search.features)

        def tried(node: Node, state, steps: list[Step]):
            for step in self.turned(steps):
                self.told["candidates"] += 1
                if not self.grower.promising(node, step):
                    continue
                h = self.tally.hash_after(state, node.labels, step, self.db.kinds[step[2]])
                if h in self.saved:
                    self.told["hits"] += 1
                    shape = self.grower.shape(node, step)
                    if self.known(h, shape) if self.search.confirm else not self.goes_on(h, shape):
                        yield step, None, None
                        continue
                self.told["counted"] += 1
                child = self.grower.grown(node, step)
                if child is not None:
                    self.saved.add(h)  # an infrequent candidate saves nothing, so it shuts no frequent one out
                    if self.search.confirm:
                        self.held_by.setdefault(h, []).append((child.labels, child.edges))
                    yield step, child, None

        while seeds:
            edges, node = seeds.pop()
            node = node or self.grower.rebuilt(edges)
            yield from self.down(node, tried, None, self.tally.of(node.labels, node.edges))


def searcher(db: Packed, params: MiningParams, search: Search, tasks: list[tuple[int, list[tuple[int, list[int]]]]], rows: int = 4_000):
    """For task k the patterns of tasks[k] = (run, [(class, ranks), ...]), as rows; the last row of a task has its counters alone."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [c.split()[0] for c in ROWS.split(", ")]
        for batch in batches:
            for k in batch["id"]:
                number, classes = tasks[k]
                out, serial = [], 0
                saved = Table(math.prod(search.moduli)) if search.reset == "never" and search.method == "fingerprint" else None
                told = {"candidates": 0, "codes": 0, "hits": 0, "counted": 0}
                for cls, ranks in classes:
                    one = ClassSearch(db, params, ranks, cls, number, search, saved)
                    for node, code in one.hashed() if search.method == "fingerprint" else one.exhaustive():
                        edges = [{"s": s, "d": d, "t": t} for s, d, t in node.edges]
                        out.append((k << 40 | serial, node.labels, edges, node.support, node.exact, list(node.by_type), min(node.by_type), code, number if code is None else 0, None, None, None, None))
                        serial += 1
                        if len(out) >= rows:
                            yield pd.DataFrame(out, columns=names)
                            out = []
                    told = {c: n + one.told[c] for c, n in told.items()}
                if out:
                    yield pd.DataFrame(out, columns=names)
                yield pd.DataFrame([(-1, None, None, None, None, None, None, None, number, *told.values())], columns=names)

    return run
