"""Labelled graph databases as tables, their checks and their packed form."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.ranking import dense_ids
from .functions.scratch import Scratch

VERTICES = T.StructType([T.StructField("graph_id", T.LongType()), T.StructField("vid", T.IntegerType()), T.StructField("vlabel", T.IntegerType())])
EDGES = T.StructType([T.StructField("graph_id", T.LongType()), T.StructField("src", T.IntegerType()), T.StructField("dst", T.IntegerType()), T.StructField("elabel", T.IntegerType())])


@dataclass(frozen=True)
class MiningParams:
    """gamma: least number of supporting graphs. beta: pattern edges that may be absent from an occurrence. alpha: by how
    much the support of an edge type may lie below gamma; None leaves that condition out (an ablation).
    """

    gamma: int
    beta: int = 0
    alpha: int | None = 0
    max_edges: int | None = None
    max_vertices: int | None = None

    def __post_init__(self) -> None:
        if self.gamma < 1 or self.beta < 0:
            raise ValueError("gamma has to be 1 or more and beta 0 or more")
        if self.alpha is not None and not 0 <= self.alpha < self.gamma:
            raise ValueError("alpha has to be 0 or more and below gamma")

    @property
    def least_type_support(self) -> int:
        return 0 if self.alpha is None else self.gamma - self.alpha

    @staticmethod
    def of_share(share: float, graphs: int, **rest) -> MiningParams:
        """gamma as a share of the database."""
        return MiningParams(gamma=max(1, round(share * graphs)), **rest)


@dataclass(frozen=True)
class GraphDB:
    """vertices (graph_id, vid, vlabel), edges (graph_id, src < dst, elabel), dictionaries (label, code, prime) of vertex
    and edge labels, and keys (graph_id, key...) of the graphs.
    """

    vertices: DataFrame
    edges: DataFrame
    vlabels: DataFrame
    elabels: DataFrame
    keys: DataFrame | None = None

    @property
    def spark(self):
        return self.vertices.sparkSession

    def vertex_names(self) -> dict[int, str]:
        return {r["code"]: r["label"] for r in self.vlabels.collect()}

    def edge_names(self) -> dict[int, str]:
        return {r["code"]: r["label"] for r in self.elabels.collect()}


def primes(count: int) -> list[int]:
    found: list[int] = []
    n = 2
    while len(found) < count:
        if all(n % p for p in found if p * p <= n):
            found.append(n)
        n += 1
    return found


#: An alphabet is a dictionary on the driver; past this many labels a table is not a labelled graph database.
MOST_LABELS = 100_000


def encode_labels(vertices: DataFrame, edges: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """Dictionaries (label, code, prime) of both alphabets: codes from 0 in byte order; edge labels have the first primes."""
    spark = vertices.sparkSession
    found = []
    for labels in (edges.select(F.col("elabel").cast("string").alias("label")), vertices.select(F.col("vlabel").cast("string").alias("label"))):
        rows = sorted((r["label"] for r in labels.where("label is not null").distinct().limit(MOST_LABELS + 1).collect()), key=str.encode)
        if len(rows) > MOST_LABELS:
            raise ValueError(f"more than {MOST_LABELS} labels")
        found.append(rows)
    weights = primes(len(found[0]) + len(found[1]))
    kind = "label string, code int, prime long"
    edge = spark.createDataFrame([(x, k, weights[k]) for k, x in enumerate(found[0])], kind)
    vertex = spark.createDataFrame([(x, k, weights[len(found[0]) + k]) for k, x in enumerate(found[1])], kind)
    return vertex, edge


def assemble(vertices: DataFrame, edges: DataFrame, key: list[str], scratch: Scratch) -> GraphDB:
    """A database from rows (key..., v, vlabel) and (key..., a, b, elabel), where a and b are vertices in any order.

    graph_id is the rank of the key, vid that of the vertex in its graph; of parallel edges the least label stays, loops go.
    """
    vertices, edges = scratch.save(vertices.distinct()), scratch.save(edges)
    vlabels, elabels = encode_labels(vertices, edges, scratch)
    keys = dense_ids(vertices.select(*key), "graph_id", scratch)
    numbered = vertices.join(keys, key).withColumn("vid", (F.dense_rank().over(Window.partitionBy("graph_id").orderBy("v")) - 1).cast("int"))
    coded = numbered.join(F.broadcast(vlabels.select(F.col("label").alias("vlabel"), F.col("code"))), "vlabel")
    named = scratch.save(coded.select("graph_id", "vid", F.col("code").alias("vlabel"), "v"))
    ends = named.select("graph_id", "vid", "v")
    placed = (
        edges.where("a <> b")
        .join(keys, key)
        .join(ends.select("graph_id", F.col("v").alias("a"), F.col("vid").alias("x")), ["graph_id", "a"])
        .join(ends.select("graph_id", F.col("v").alias("b"), F.col("vid").alias("y")), ["graph_id", "b"])
        .join(F.broadcast(elabels.select(F.col("label").alias("elabel"), "code")), "elabel")
    )
    short = placed.groupBy("graph_id", F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst")).agg(F.min("code").alias("elabel"))
    return GraphDB(named.drop("v"), scratch.save(short), vlabels, elabels, keys)


def pack(db: GraphDB) -> DataFrame:
    """One row per graph: graph_id, vlabels, edges, label_count."""
    v = db.vertices.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("vid", "vlabel"))).alias("v"))
    e = db.edges.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("src", "dst", "elabel"))).alias("edges"))
    labels = F.transform("v", lambda x: x["vlabel"])
    counts = F.map_from_entries(F.transform(F.array_sort(F.array_distinct(labels)), lambda l: F.struct(l, F.size(F.filter(labels, lambda x: x == l)))))
    empty = F.array().cast("array<struct<src:int,dst:int,elabel:int>>")
    return v.join(e, "graph_id", "left").select("graph_id", labels.alias("vlabels"), F.coalesce("edges", empty).alias("edges"), counts.alias("label_count"))


def unpack(graphs: DataFrame) -> tuple[DataFrame, DataFrame]:
    vertices = graphs.select("graph_id", F.posexplode("vlabels").alias("vid", "vlabel"))
    return vertices, graphs.select("graph_id", F.inline("edges"))


def validate(db: GraphDB) -> DataFrame:
    """Faults of a database as rows (fault, graph_id): repeated vertices and pairs, loops, ends out of order or without a vertex, nulls."""
    v, e = db.vertices, db.edges
    ids = v.select("graph_id", "vid").distinct()

    def fault(name: str, rows: DataFrame) -> DataFrame:
        return rows.select(F.lit(name).alias("fault"), "graph_id")

    parts = [
        fault("repeated vertex", v.groupBy("graph_id", "vid").count().where("count > 1")),
        fault("repeated pair", e.groupBy("graph_id", "src", "dst").count().where("count > 1")),
        fault("loop", e.where("src = dst")),
        fault("ends out of order", e.where("src > dst")),
        fault("null label", v.where("vlabel is null")),
        fault("null label", e.where("elabel is null")),
    ]
    for end in ("src", "dst"):
        parts.append(fault("end without a vertex", e.select("graph_id", F.col(end).alias("vid")).join(ids, ["graph_id", "vid"], "left_anti")))
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.unionByName(p)
    return whole
