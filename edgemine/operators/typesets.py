"""Search of patterns as sets of edge types, where no graph holds a vertex label twice.

A pattern then lies in a graph in one way at most, and is told by its types alone: graphs are bits, an occurrence is a bit,
and no canonical code is needed. A pattern takes the types that may still join it in turn and leaves each out of
what comes after, so that every connected set is met once; a type that makes no frequent pattern makes none further down.
Patterns of equally many edges are held and grown in blocks.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, fields

import numpy as np
import pyarrow as pa

from ..model import MiningParams
from .depth import EDGE, Packed

ROWS = f"pid long, vlabels array<int>, edges {EDGE}, support long, exact_support long, type_support array<long>, min_type_support long, top boolean, counted long"
SCHEMA = pa.schema([
    ("pid", pa.int64()), ("vlabels", pa.list_(pa.int32())), ("edges", pa.list_(pa.struct([(c, pa.int32()) for c in "sdt"]))), ("support", pa.int64()), 
    ("exact_support", pa.int64()), ("type_support", pa.list_(pa.int64())), ("min_type_support", pa.int64()), ("top", pa.bool_()), ("counted", pa.int64()),
])
#: Parts of a class, in different tasks.
PARTS = 8
#: Types for which tables of types by types are small.
MOST_TYPES = 4096


def fits(db: Packed) -> bool:
    return bool(db.held.size) and int(db.held.max()) <= 1 and len(db.kinds) <= MOST_TYPES


def words(there: np.ndarray) -> np.ndarray:
    """Rows of booleans as bits of longs."""
    packed = np.packbits(there, axis=-1, bitorder="little")
    whole = np.zeros((*packed.shape[:-1], -(-packed.shape[-1] // 8) * 8), np.uint8)
    whole[..., : packed.shape[-1]] = packed
    return whole.view(np.uint64)


def count(bits: np.ndarray) -> np.ndarray:
    return np.bitwise_count(bits).sum(axis=-1, dtype=np.int64)


@dataclass
class Block:
    """Patterns of equally many edges, a row each: types and the places of their ends in the order in which they were added, the
    labels (-1: none more) and their number, their lowest type, the types that may join and those left out that could. Graphs
    as bits: by[n] those that lack n of the edges, lacking[k, n - 1] those of them that lack edge k. Supports as told.
    """

    types: np.ndarray
    s: np.ndarray
    d: np.ndarray
    labels: np.ndarray
    size: np.ndarray
    cls: np.ndarray
    free: np.ndarray
    shut: np.ndarray
    by: np.ndarray
    lacking: np.ndarray
    support: np.ndarray
    by_type: np.ndarray

    def __len__(self) -> int:
        return len(self.types)

    def taken(self, rows) -> Block:
        return Block(*[getattr(self, f.name)[rows] for f in fields(self)])


class TypeSets:
    """Growth over a packed database; types are numbered by rank."""

    def __init__(self, db: Packed, params: MiningParams, ranks: list[int], cells: int = 400_000) -> None:
        self.db, self.params, self.cells, self.counted = db, params, cells, 0
        self.order = np.argsort(np.array(ranks, np.int64), kind="stable")
        kinds = np.array(db.kinds, np.int64).reshape(-1, 3)[self.order]
        self.a, self.b = kinds[:, 0], kinds[:, 1]
        held = db.held > 0
        has = np.array([np.diff(db.starts[t]) > 0 for t in self.order], bool).reshape(len(kinds), db.graphs)
        self.has = words(has)
        #: Graphs without the type, and those of them with its one label, and its other one.
        self.lacks = words(np.stack([~has, ~has & held[self.a], ~has & held[self.b]], axis=1))
        self.both = words(held[self.a] & held[self.b])
        n = len(kinds)
        self.touch = np.zeros((len(held), n), bool)
        self.touch[self.a, np.arange(n)] = self.touch[self.b, np.arange(n)] = True
        self.other_pair = (self.a[:, None] != self.a) | (self.b[:, None] != self.b)
        self.after = np.arange(n)[:, None] < np.arange(n)

    def chunks(self, pairs: int, more: int = 1) -> Iterator[slice]:
        width = max(1, self.cells // (self.has.shape[1] * more))
        return (slice(k, k + width) for k in range(0, pairs, width))

    def roots(self, types: list[int]) -> Block:
        """The patterns of one type each, frequent or not, before they are grown from nothing."""
        t = np.array(types, np.int64)
        n, beta, width = len(t), self.params.beta, self.has.shape[1]
        by = np.zeros((n, beta + 1, width), np.uint64)
        by[:, 0] = self.both[t]
        none = np.zeros((n, 0), np.int64)
        free = np.zeros((n, len(self.a)), bool)
        free[np.arange(n), t] = True
        return Block(none, none, none, np.stack([self.a[t], self.b[t]], axis=1), np.full(n, 2), t, free, np.zeros_like(free), by, np.zeros((n, 0, beta, width), np.uint64), count(by[:, 0]), none)

    def frequent(self, block: Block, rows: np.ndarray, types: np.ndarray) -> tuple[np.ndarray, ...]:
        """Which steps (row of the block, type) make a frequent pattern: places among the steps, the label that is new to it (-1: none), and its by, lacking, support and by_type."""
        self.counted += len(rows)
        need, gamma = self.params.least_type_support, self.params.gamma
        any_, spare = np.bitwise_or.reduce(block.by, axis=1), np.bitwise_or.reduce(block.by[:, :-1], axis=1)
        inside = np.zeros((len(block), len(self.touch) + 1), bool)
        np.put_along_axis(inside, block.labels, True, axis=1)  # the last column is for -1
        out = []
        for part in self.chunks(len(rows)):
            at, i, t = np.arange(len(rows))[part], rows[part], types[part]
            with_it = count(any_[i] & self.has[t])
            ok = with_it >= need
            at, i, t, with_it = at[ok], i[ok], t[ok], with_it[ok]
            which = np.where(~inside[i, self.a[t]], 1, np.where(~inside[i, self.b[t]], 2, 0))
            support = with_it + count(spare[i] & self.lacks[t, which])
            ok = support >= gamma
            at, i, t, with_it, which, support = at[ok], i[ok], t[ok], with_it[ok], which[ok], support[ok]
            for few in self.chunks(len(at), block.lacking.shape[1] + 1):
                j, u, w, total = i[few], t[few], which[few], support[few]
                has, lacks = self.has[u][:, None, :], self.lacks[u, w][:, None, :]
                was = block.lacking[j]
                now = was & has[:, None]
                now[:, :, 1:] |= was[:, :, :-1] & lacks[:, None]
                told = total[:, None] - count(now).sum(axis=2)
                ok = (told >= need).all(axis=1)
                j, has, lacks = j[ok], has[ok], lacks[ok]
                by = block.by[j] & has
                by[:, 1:] |= block.by[j, :-1] & lacks
                lacking = np.concatenate([now[ok], (block.by[j, :-1] & lacks)[:, None]], axis=1)
                new = np.choose(w[ok], [np.full(len(j), -1), self.a[u[ok]], self.b[u[ok]]])
                out.append((at[few][ok], new, by, lacking, total[ok], np.concatenate([told[ok], with_it[few][ok][:, None]], axis=1)))
        if not out:
            k = block.lacking.shape[1]
            none = np.zeros(0, np.int64)
            return none, none, block.by[:0], np.zeros((0, k + 1, *block.lacking.shape[2:]), np.uint64), none, np.zeros((0, k + 1), np.int64)
        return tuple(np.concatenate(c) for c in zip(*out, strict=True))

    def grown(self, block: Block) -> tuple[np.ndarray, Block]:
        """Which patterns of a block are in no frequent one with an edge more, and the patterns that the free types make."""
        rows, types = np.nonzero(block.free | block.shut)
        at, new, by, lacking, support, by_type = self.frequent(block, rows, types)
        rows, types = rows[at], types[at]
        good = np.zeros_like(block.free)
        good[rows, types] = True
        top = ~good.any(axis=1)
        on = block.free[rows, types]
        i, t, new = rows[on], types[on], new[on]
        fresh, size = new >= 0, block.size[i]
        labels = np.concatenate([block.labels[i], np.full((len(i), 1), -1)], axis=1)
        labels[np.flatnonzero(fresh), size[fresh]] = new[fresh]
        size = size + fresh
        s, d = (np.argmax(labels == x[t][:, None], axis=1) for x in (self.a, self.b))
        cls = block.cls[i]
        later = self.after[t]
        free = good[i] & block.free[i] & later
        shut = good[i] & ~free
        if fresh.any():
            beside = self.touch[new[fresh]] & ~self.touched(block)[i[fresh]]
            allowed = self.after[cls[fresh]]
            free[fresh] |= beside & allowed
            shut[fresh] |= beside & ~allowed
        may = self.other_pair[t]
        most, wide = self.params.max_edges, self.params.max_vertices
        if most is not None and block.types.shape[1] + 1 >= most:
            may = np.zeros_like(may)
        if wide is not None:
            inside = np.zeros((len(i), len(self.touch) + 1), bool)
            np.put_along_axis(inside, labels, True, axis=1)
            may &= (size < wide)[:, None] | (inside[:, self.a] & inside[:, self.b])
        columns = [np.concatenate([old[i], x[:, None]], axis=1) for old, x in ((block.types, t), (block.s, s), (block.d, d))]
        return top, Block(*columns, labels, size, cls, free & may, shut & may, by[on], lacking[on], support[on], by_type[on])

    def touched(self, block: Block) -> np.ndarray:
        """The types at labels of the patterns; those of a pattern of no edge have none yet."""
        found = np.zeros((len(block), len(self.a)), bool)
        for x in block.labels.T:
            found |= self.touch[x] & (x >= 0)[:, None]
        return found

    def started(self, types: list[int]) -> Block:
        """The frequent patterns of one type, each of its own class."""
        _, block = self.grown(self.roots(types))
        near = self.touched(block) & self.other_pair[block.cls]
        if self.params.max_edges is not None and self.params.max_edges < 2:
            near[:] = False
        if self.params.max_vertices is not None and self.params.max_vertices < 3:
            near[:] = False
        block.free, block.shut = near & self.after[block.cls], near & ~self.after[block.cls]
        return block

    def search(self, types: list[int], part: int = 0, parts: int = 1) -> Iterator[tuple[Block, np.ndarray]]:
        """The patterns of the classes of some types, in blocks, and whether no frequent one has an edge more; of the patterns of two edges each so many-th alone, and what grows from it."""
        stack = [self.started(types)]
        while stack:
            block = stack.pop()
            if not len(block):
                continue
            top, made = self.grown(block)
            edges = block.types.shape[1]
            if edges > 1 or not part:
                yield block, top
            if edges == 1:
                made = made.taken(np.arange(len(made)) % parts == part)
            most = max(1, min(256, 10 * self.cells // (self.has.shape[1] * (edges + 2))))
            stack += [made.taken(slice(k, k + most)) for k in range(0, len(made), most)]


def rows(sets: TypeSets, block: Block, top: np.ndarray, first: int) -> pa.RecordBatch:
    """Patterns as rows of ROWS, numbered from `first` on."""
    n, k = block.types.shape
    ends = pa.array(np.arange(n + 1, dtype=np.int32) * k)
    ints = lambda x: pa.array(np.ascontiguousarray(x).ravel().astype(np.int32))
    edges = pa.StructArray.from_arrays([ints(block.s), ints(block.d), ints(sets.order[block.types])], ["s", "d", "t"])
    there = np.arange(block.labels.shape[1]) < block.size[:, None]
    columns = {
        "pid": pa.array(np.arange(first, first + n)),
        "vlabels": pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(block.size)]).astype(np.int32)), ints(block.labels[there])),
        "edges": pa.ListArray.from_arrays(ends, edges),
        "support": pa.array(block.support),
        "exact_support": pa.array(count(block.by[:, 0])),
        "type_support": pa.ListArray.from_arrays(ends, pa.array(block.by_type.ravel())),
        "min_type_support": pa.array(block.by_type.min(axis=1)),
        "top": pa.array(top),
        "counted": pa.nulls(n, pa.int64()),
    }
    return pa.RecordBatch.from_pydict(columns)


def searcher(db: Packed, params: MiningParams, ranks: list[int], tasks: int):
    """For task k the patterns of one part each of PARTS classes or more; the last row of a task has its counter alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = TypeSets(db, params, ranks)
        for one in batches:
            for k in one.column("id").to_pylist():
                serial, sets.counted = k << 40, 0
                for part in range(PARTS):
                    classes = list(range((k + part * (tasks // PARTS + 1)) % tasks, len(ranks), tasks))
                    for block, top in sets.search(classes, part, PARTS):
                        yield rows(sets, block, top, serial)
                        serial += len(block)
                yield pa.RecordBatch.from_pylist([{"pid": -1, "counted": sets.counted}], schema=SCHEMA)

    return run
