"""Growth of patterns by an edge, and of their occurrences by joins with the database."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import GraphDB, MiningParams
from .support import typed_edges

#: Types are a dictionary on the driver, of at most so many rows.
MOST_TYPES = 100_000
#: Candidates are sent to every task up to so many rows; more of them are joined by a shuffle.
BROADCAST_ROWS = 200_000
PAIRS = "array<struct<x:int,y:int>>"


@dataclass(frozen=True)
class EdgeType:
    t: int
    a: int
    b: int
    l: int
    support: int
    type_support: int


def edge_supports(db: GraphDB, beta: int) -> DataFrame:
    """(a, b, l, support, type_support) of every edge type: graphs with such an edge, and, where an edge may be absent, graphs with both labels."""
    with_edge = typed_edges(db).select("graph_id", "a", "b", "l").distinct().groupBy("a", "b", "l").agg(F.count("*").alias("type_support"))
    if not beta:
        return with_edge.select("a", "b", "l", F.col("type_support").alias("support"), "type_support")
    held = db.vertices.groupBy("graph_id", "vlabel").agg(F.count("*").alias("n"))
    pairs = with_edge.select("a", "b").distinct()
    first = held.select("graph_id", F.col("vlabel").alias("a"), F.col("n").alias("na")).join(pairs, "a")
    both = first.join(held.select("graph_id", F.col("vlabel").alias("b")), ["graph_id", "b"]).where("a <> b or na >= 2")
    labelled = both.groupBy("a", "b").agg(F.count("*").alias("support"))
    return with_edge.join(labelled, ["a", "b"]).select("a", "b", "l", "support", "type_support")


def frequent_edges(db: GraphDB, params: MiningParams) -> list[EdgeType]:
    """Types of one-edge patterns that meet both conditions, numbered by label codes. An alphabet's size, so on the driver."""
    least = max(params.least_type_support, 1)
    rows = edge_supports(db, params.beta).where((F.col("support") >= params.gamma) & (F.col("type_support") >= least)).limit(MOST_TYPES + 1).collect()
    if len(rows) > MOST_TYPES:
        raise ValueError(f"more than {MOST_TYPES} frequent edge types: raise gamma")
    ordered = sorted((r["a"], r["b"], r["l"], r["support"], r["type_support"]) for r in rows)
    return [EdgeType(k, *row) for k, row in enumerate(ordered)]


def types_frame(db: GraphDB, types: list[EdgeType]) -> DataFrame:
    return db.spark.createDataFrame([(x.t, x.a, x.b, x.l) for x in types], "t int, a int, b int, l int")


def prune_database(db: GraphDB, types: list[EdgeType]) -> GraphDB:
    """The database without edges of other types, and without vertices whose label is in none of them."""
    kept = types_frame(db, types)
    x = typed_edges(db).join(F.broadcast(kept), ["a", "b", "l"], "left_semi")
    edges = x.select("graph_id", F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst"), F.col("l").alias("elabel"))
    labels = kept.select(F.col("a").alias("vlabel")).union(kept.select("b")).distinct()
    return GraphDB(db.vertices.join(F.broadcast(labels), "vlabel", "left_semi").select("graph_id", "vid", "vlabel"), edges, db.vlabels, db.elabels, db.keys)


def hosts(db: GraphDB, types: list[EdgeType]) -> DataFrame:
    """(graph_id, label_count, by_type): a row per graph; by_type has the ends (x of label a, y of label b) of the edges of
    each frequent type, both ways round when the labels are equal.
    """
    typed = typed_edges(db).join(F.broadcast(types_frame(db, types)), ["a", "b", "l"])
    one = F.struct("x", "y")
    ways = F.when(F.col("a") == F.col("b"), F.array(one, F.struct(F.col("y").alias("x"), F.col("x").alias("y")))).otherwise(F.array(one))
    listed = typed.select("graph_id", "t", ways.alias("ways")).groupBy("graph_id", "t").agg(F.flatten(F.collect_list("ways")).alias("pairs"))
    mapped = listed.groupBy("graph_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "pairs"))).alias("by_type"))
    counts = db.vertices.groupBy("graph_id", "vlabel").agg(F.count("*").cast("int").alias("n")).groupBy("graph_id").agg(F.map_from_entries(F.collect_list(F.struct("vlabel", "n"))).alias("label_count"))
    return counts.join(mapped, "graph_id", "left")


def needed_labels(vlabels: Column) -> Column:
    return F.transform(F.array_distinct(vlabels), lambda l: F.struct(l.alias("label"), F.size(F.filter(vlabels, lambda x: x == l)).alias("count")))


def start(hosted: DataFrame) -> DataFrame:
    """The occurrence of the empty pattern in every graph."""
    return hosted.select(F.lit(0).cast("long").alias("pid"), "graph_id", F.array().cast("array<int>").alias("image"), F.lit(0).cast("long").alias("absent"))


def grow_occurrences(occurrences: DataFrame, steps: DataFrame, hosted: DataFrame, beta: int, broadcast: bool = True, eager: bool = False) -> DataFrame:
    """Occurrences (pid of the child, graph_id, image, absent) of every step (cid, pid, fresh, s, d, t, k, needs).

    A step adds to the pattern `pid` the edge k of type t from place s to place d, of which `fresh` are new. A vertex whose
    edges are all absent stays unbound (null): which vertex of its label it is matters no more than that there are enough
    of them, and an edge that is present binds it. `eager` binds it at once to each vertex it could be (an ablation).
    """
    # Hosts first: both lie by graph, so neither moves, and no product with the steps is ever shuffled.
    placed_in = occurrences.join(hosted.hint("shuffle_hash"), "graph_id")
    joined = placed_in.join(F.broadcast(steps) if broadcast else steps, "pid")
    enough = F.forall("needs", lambda n: F.coalesce(F.element_at("label_count", n["label"]), F.lit(0)) >= n["count"])
    wide = joined.where(enough).withColumn("base", F.concat("image", F.array_repeat(F.lit(None).cast("int"), F.col("fresh"))))
    base, s, d = F.col("base"), F.col("s"), F.col("d")
    at_s, at_d = F.get(base, s), F.get(base, d)

    def ends_fit(p: Column) -> Column:
        fit_s = F.when(F.col("at_s").isNull(), ~F.coalesce(F.array_contains(F.col("bound"), p["x"]), F.lit(False))).otherwise(F.col("at_s") == p["x"])
        fit_d = F.when(F.col("at_d").isNull(), ~F.coalesce(F.array_contains(F.col("bound"), p["y"]), F.lit(False))).otherwise(F.col("at_d") == p["y"])
        return fit_s & fit_d

    pairs = F.coalesce(F.element_at("by_type", F.col("t")), F.array().cast(PAIRS))
    placed = wide.select("cid", "graph_id", "base", "absent", "s", "d", "k", at_s.alias("at_s"), at_d.alias("at_d"), F.filter(base, lambda v: v.isNotNull()).alias("bound"), pairs.alias("pairs"))
    hit = placed.withColumn("hit", F.filter("pairs", ends_fit))
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))
    settled = F.col("at_s").isNotNull() & F.col("at_d").isNotNull() & (F.size("hit") > 0)
    present = F.transform("hit", lambda p: F.struct(F.transform(base, lambda v, i: F.when(i == s, p["x"]).when(i == d, p["y"]).otherwise(v)).alias("image"), F.col("absent").alias("absent")))
    lacking = F.when((F.bit_count("absent") < beta) & ~settled, F.array(F.struct(base.alias("image"), F.col("absent").bitwiseOR(bit).alias("absent")))).otherwise(F.array().cast("array<struct<image:array<int>,absent:bigint>>"))
    made = F.concat(present, lacking) if beta else present
    return hit.select(F.col("cid").alias("pid"), "graph_id", F.explode(made).alias("o")).select("pid", "graph_id", "o.image", "o.absent")


def first_steps(db: GraphDB, types: list[EdgeType]) -> DataFrame:
    """One-edge patterns as steps from the empty one."""
    rows = [(x.t + 1, 0, 2, 0, 1, x.t, 0, [x.a, x.b]) for x in types]
    made = db.spark.createDataFrame(rows, "cid long, pid long, fresh int, s int, d int, t int, k int, vlabels array<int>")
    edges = F.array(F.struct("s", "d", "t"))
    return made.select("cid", "pid", "fresh", "s", "d", "t", "k", needed_labels(F.col("vlabels")).alias("needs"), "vlabels", edges.alias("edges"))


def rooms(db: GraphDB, gamma: int) -> DataFrame:
    """(label, most): the most vertices of a label that gamma graphs hold. A row per label, of which there are MOST_LABELS at most."""
    held = db.vertices.groupBy("graph_id", "vlabel").agg(F.count("*").cast("int").alias("n")).groupBy("vlabel", "n").agg(F.count("*").alias("graphs"))
    at_least = F.sum("graphs").over(Window.partitionBy("vlabel").orderBy(F.desc("n")))
    return held.withColumn("graphs", at_least).where(F.col("graphs") >= gamma).groupBy(F.col("vlabel").alias("label")).agg(F.max("n").alias("most"))


def extensions(patterns: DataFrame, types: DataFrame, room: DataFrame | None = None) -> DataFrame:
    """Every way to add an edge of the types (t, a, b, …) to each pattern: (pid, fresh, s, d, t, k, needs, vlabels, edges).

    The edge leads from a vertex of the pattern to a new one, or joins two that have no edge between them. With `room`, a
    label comes in no more often than enough graphs have it.
    """
    columns = ["pid", "vlabels", "edges"] + (["cls"] if "cls" in patterns.columns else [])
    here = patterns.select(*columns)
    at = here.select(*columns, F.posexplode("vlabels").alias("i", "label"))
    kinds = types.select(F.col("a").alias("label"), F.col("b").alias("other"), "t", F.lit(True).alias("forward"), *[c for c in types.columns if c == "rank"]).unionByName(
        types.where("a <> b").select(F.col("b").alias("label"), F.col("a").alias("other"), "t", F.lit(False).alias("forward"), *[c for c in types.columns if c == "rank"])
    )
    n = F.size("vlabels")
    to_new = at.join(F.broadcast(kinds), "label").select(
        *columns, *[c for c in types.columns if c == "rank"], F.lit(1).alias("fresh"), F.when(F.col("forward"), F.col("i")).otherwise(n).alias("s"), F.when(F.col("forward"), n).otherwise(F.col("i")).alias("d"), "t",
        F.concat("vlabels", F.array("other")).alias("grown"),
    )
    if room is not None:
        other = F.element_at("grown", -1)
        taken = to_new.withColumns({"new_label": other, "new_count": F.size(F.filter("grown", lambda x: x == other))})
        fits = F.broadcast(room.select(F.col("label").alias("room_label"), "most"))
        to_new = taken.join(fits, (F.col("new_label") == F.col("room_label")) & (F.col("new_count") <= F.col("most")), "left_semi").drop("new_label", "new_count")
    second = at.select(*columns, "i", F.col("label").alias("a"), F.posexplode("vlabels").alias("j", "b")).where("i <> j and (a < b or (a = b and i < j))")
    free = second.where(~F.exists("edges", lambda e: ((e["s"] == F.col("i")) & (e["d"] == F.col("j"))) | ((e["s"] == F.col("j")) & (e["d"] == F.col("i")))))
    closing = free.join(F.broadcast(types.drop("l")), ["a", "b"]).select(*columns, *[c for c in types.columns if c == "rank"], F.lit(0).alias("fresh"), F.col("i").alias("s"), F.col("j").alias("d"), "t", F.col("vlabels").alias("grown"))
    both = to_new.unionByName(closing)
    if "cls" in columns:
        both = both.where("rank >= cls")
    return both.select(
        "pid", *columns[3:], "fresh", "s", "d", "t", F.size("edges").alias("k"), needed_labels(F.col("grown")).alias("needs"), F.col("grown").alias("vlabels"), F.concat("edges", F.array(F.struct("s", "d", "t"))).alias("edges")
    )


def closure_prune(candidates: DataFrame, frequent_codes: DataFrame, deletions: Column) -> DataFrame:
    """The candidates (cid, …) all of whose connected one-edge-smaller patterns have a code among the frequent ones."""
    asked = candidates.select("cid", F.explode(deletions).alias("code"))
    failing = asked.join(frequent_codes.select("code"), "code", "left_anti").select("cid").distinct()
    return candidates.join(failing, "cid", "left_anti")
