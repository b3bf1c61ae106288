"""Six structural features of labelled graphs, as native expressions over packed graphs.

A packed graph is vp, an array of its vertices' primes, and es, an array of structs (s, d, w) of its edges' ends and primes.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

FAR = 1_000_000


def _let(value: Column, use: Callable[[Column], Column]) -> Column:
    return F.transform(F.array(value), use)[0]


def _total(values: Column) -> Column:
    return F.aggregate(values, F.lit(0).cast("long"), lambda s, x: s + x)


def _numbers(n: Column) -> Column:
    return F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))


def size_product(vp: Column, es: Column) -> Column:
    """Vertices times edges."""
    return F.size(vp).cast("long") * F.size(es)


def edge_type_sum(vp: Column, es: Column) -> Column:
    """Over the edges, the sum of the product of the three primes."""
    return _total(F.transform(es, lambda e: F.get(vp, e["s"]) * F.get(vp, e["d"]) * e["w"]))


def mst_weight(vp: Column, es: Column) -> Column:
    """Weight of a minimum spanning forest, edges weighing their primes: the lightest edges that join two parts."""
    sorted_ = F.array_sort(F.transform(es, lambda e: F.struct(e["w"].alias("w"), e["s"].alias("s"), e["d"].alias("d"))))
    start = F.struct(_numbers(F.size(vp)).alias("part"), F.lit(0).cast("long").alias("weight"))

    def take(state: Column, e: Column) -> Column:
        a, b = F.get(state["part"], e["s"]), F.get(state["part"], e["d"])
        return F.struct(F.transform(state["part"], lambda p: F.when(p == b, a).otherwise(p)).alias("part"), F.when(a != b, state["weight"] + e["w"]).otherwise(state["weight"]).alias("weight"))

    return F.aggregate(sorted_, start, take, lambda state: state["weight"])


def distance_sum(vp: Column, es: Column) -> Column:
    """Hops between all unordered pairs of vertices that a path joins, by min-plus products over each vertex in between."""

    def solved(n: Column) -> Column:
        cells = F.when(n > 0, F.sequence(F.lit(0), n * n - 1)).otherwise(F.array().cast("array<int>"))

        def cell(ij: Column) -> Column:
            i, j = F.floor(ij / n).cast("int"), (ij % n).cast("int")
            near = F.exists(es, lambda e: ((e["s"] == i) & (e["d"] == j)) | ((e["s"] == j) & (e["d"] == i)))
            return F.when(i == j, 0).when(near, 1).otherwise(FAR)

        def through(m: Column, k: Column) -> Column:
            return F.transform(m, lambda x, ij: F.least(x, F.get(m, F.floor(ij / n).cast("int") * n + k) + F.get(m, k * n + (ij % n).cast("int"))))

        matrix = F.aggregate(_numbers(n), F.transform(cells, cell), through)
        return _total(F.transform(F.filter(matrix, lambda x: x < FAR), lambda x: x.cast("long"))) / 2

    return _let(F.size(vp), lambda n: solved(n)).cast("long")


def degrees(vp: Column, es: Column) -> Column:
    return F.transform(_numbers(F.size(vp)), lambda i: F.size(F.filter(es, lambda e: (e["s"] == i) | (e["d"] == i))).cast("long"))


def degree_vertex(vp: Column, es: Column) -> Column:
    """Over the vertices, the sum of squared degree times prime."""
    return _let(degrees(vp, es), lambda deg: _total(F.zip_with(deg, vp, lambda d, p: d * d * p)))


def degree_edge(vp: Column, es: Column) -> Column:
    """Over the vertices, the sum of squared degree times the primes of the edges there."""
    around = F.transform(_numbers(F.size(vp)), lambda i: _total(F.transform(F.filter(es, lambda e: (e["s"] == i) | (e["d"] == i)), lambda e: e["w"])))
    return _let(degrees(vp, es), lambda deg: _total(F.zip_with(deg, around, lambda d, w: d * d * w)))


#: Features by name; register() adds others, invariant under renumbering of vertices.
REGISTRY: dict[str, Callable[[Column, Column], Column]] = {
    "size": size_product, "types": edge_type_sum, "mst": mst_weight, "distance": distance_sum, "degree_vertex": degree_vertex, "degree_edge": degree_edge,
}
ALL = tuple(REGISTRY)


def register(name: str, feature: Callable[[Column, Column], Column]) -> None:
    REGISTRY[name] = feature


def vector(vp: Column, es: Column, names: tuple[str, ...] = ALL) -> Column:
    return F.array(*[REGISTRY[x](vp, es) for x in names])


def extend(vec: Column, vp: Column, es: Column, u: Column, v: Column, w: Column, new_prime: Column | None = None) -> Column:
    """size, types, degree_vertex and degree_edge of a graph grown by an edge (u, v) of prime w, from the parent's six features.

    With new_prime the edge leads to a new vertex v; mst and distance follow from the parent's only then or by a search, so
    they are left to their own expressions.
    """
    n, m = F.size(vp).cast("long"), F.size(es).cast("long")
    deg = degrees(vp, es)
    around = lambda i: _total(F.transform(F.filter(es, lambda e: (e["s"] == i) | (e["d"] == i)), lambda e: e["w"]))
    du, pu = F.get(deg, u), F.get(vp, u)
    dv = F.lit(0).cast("long") if new_prime is not None else F.get(deg, v)
    pv = new_prime if new_prime is not None else F.get(vp, v)
    av = F.lit(0).cast("long") if new_prime is not None else around(v)
    gain = lambda d: 2 * d + 1
    return F.array(
        (n + (1 if new_prime is not None else 0)) * (m + 1),
        vec[1] + pu * pv * w,
        vec[4] + gain(du) * pu + gain(dv) * pv,
        vec[5] + gain(du) * around(u) + (du + 1) * (du + 1) * w + gain(dv) * av + (dv + 1) * (dv + 1) * w,
    )
