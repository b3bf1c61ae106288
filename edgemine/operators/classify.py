"""Membership prediction: a graph belongs to a family when it holds many of the family's maximal patterns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.scratch import Scratch
from ..model import GraphDB, MiningParams
from . import growth
from .matching import Pattern, embeddings_of, patterns_frame
from .maximal import maximal

#: Patterns of a model, which is sent to every task.
MOST_PATTERNS = 100_000


def to_patterns(rows, types: list[growth.EdgeType]) -> list[Pattern]:
    """Mined rows (vlabels, edges) as patterns over label codes."""
    kinds = {x.t: x.l for x in types}
    return [Pattern(tuple(r["vlabels"]), tuple((e["s"], e["d"], kinds[e["t"]]) for e in r["edges"])) for r in rows]


def score(db: GraphDB, patterns: list[Pattern], beta: int, weighted: bool = False) -> DataFrame:
    """(graph_id, score): share of the patterns that a graph contains with at most beta absent edges, larger ones weighing more if weighted.

    Patterns are a model: they are planned on the driver and sent to every task; graphs without a pattern score 0.
    """
    graphs = db.vertices.select("graph_id").distinct()
    if not patterns:
        return graphs.withColumn("score", F.lit(0.0))
    frame, types = patterns_frame(db, patterns)
    scratch = Scratch(db.spark)
    hosted = scratch.save_bucketed(growth.hosts(db, types), "graph_id")
    hits = embeddings_of(frame, hosted, beta, scratch).select("pid", "graph_id").distinct()
    weight = F.log1p(F.size("edges")) if weighted else F.lit(1.0)
    weights = frame.select("pid", weight.alias("w"))
    total = float(weights.agg(F.sum("w")).first()[0])
    summed = hits.join(F.broadcast(weights), "pid").groupBy("graph_id").agg((F.sum("w") / total).alias("score"))
    return graphs.join(summed, "graph_id", "left").select("graph_id", F.coalesce("score", F.lit(0.0)).alias("score"))


def fit_threshold(scores: DataFrame, q: float = 0.05) -> float:
    """The score that a share q of the family's own training graphs does not exceed."""
    return scores.agg(F.percentile("score", F.lit(q))).first()[0] or 0.0


def predict(scores: DataFrame, threshold: float) -> DataFrame:
    return scores.withColumn("predicted", F.col("score") >= threshold)


def restrict(db: GraphDB, graphs: DataFrame) -> GraphDB:
    """The database of some graphs (graph_id)."""
    keep = graphs.select("graph_id")
    return GraphDB(db.vertices.join(keep, "graph_id", "left_semi"), db.edges.join(keep, "graph_id", "left_semi"), db.vlabels, db.elabels, db.keys)


#: Numbers of arbitrary graphs begin here.
ARBITRARY = 1_000_000_000


def arbitrary(db: GraphDB) -> GraphDB:
    """For each graph another of the same vertices and as many edges that lie elsewhere: the ends of an edge move on by a number
    of places that the graph's number gives, and of every other edge the label is the next one. Numbers begin at ARBITRARY.
    """
    sizes = db.vertices.groupBy("graph_id").agg(F.count("*").alias("n"))
    kinds = F.lit(max(len(db.edge_names()), 1))
    moved = db.edges.join(sizes, "graph_id").withColumn("by", 1 + F.col("graph_id") % F.greatest(F.col("n") - 1, F.lit(1)))
    ends = moved.select("graph_id", ((F.col("src") + F.col("by")) % F.col("n")).cast("int").alias("x"), ((F.col("dst") + F.col("by")) % F.col("n")).cast("int").alias("y"), ((F.col("elabel") + (F.col("src") + F.col("dst") + F.col("graph_id")) % 2) % kinds).cast("int").alias("elabel"))
    there = F.col("graph_id") + ARBITRARY
    edges = ends.select(there.alias("graph_id"), F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst"), "elabel")
    return GraphDB(db.vertices.withColumn("graph_id", there), edges, db.vlabels, db.elabels)


def together(left: GraphDB, right: GraphDB) -> GraphDB:
    """The graphs of two databases over the same dictionaries, with no number in common."""
    return GraphDB(left.vertices.unionByName(right.vertices), left.edges.unionByName(right.edges), left.vlabels, left.elabels)


def trained(db: GraphDB, params: MiningParams, training: DataFrame) -> list[Pattern]:
    """The maximal patterns of some graphs (graph_id): a model, of a checked number."""
    from ..plans.engine import mine  # the engine builds on this package

    found = mine(restrict(db, training), params)
    rows = maximal(found.patterns).select("pid", "vlabels", "edges").limit(MOST_PATTERNS + 1).collect()
    if len(rows) > MOST_PATTERNS:
        raise ValueError(f"more than {MOST_PATTERNS} maximal patterns: raise gamma")
    return to_patterns(sorted(rows, key=lambda r: r["pid"]), found.types)


def against_arbitrary(db: GraphDB, params: MiningParams, training: Column) -> tuple[DataFrame, int]:
    """(graph_id, member, training, score) of a family, by patterns of its training graphs, and of arbitrary ones; the number of patterns."""
    patterns = trained(db, params, db.vertices.select("graph_id").distinct().where(training))
    scores = score(together(db, arbitrary(db)), patterns, params.beta)
    member = F.col("graph_id") < ARBITRARY
    return scores.select("graph_id", member.alias("member"), (member & training).alias("training"), "score"), len(patterns)


def accuracy_of(scored: DataFrame, tested: Column, q: float = 0.05) -> DataFrame:
    """(accuracy, n) over the tested rows that are not for training, with the threshold that a share q of the training graphs does not exceed."""
    cut = scored.where("training").agg(F.percentile("score", F.lit(q)).alias("cut"))  # one row
    told = scored.where(~F.col("training") & tested).join(F.broadcast(cut), F.lit(True))
    right = (F.col("score") >= F.coalesce("cut", F.lit(0.0))) == F.col("member")
    return told.agg(F.avg(right.cast("double")).alias("accuracy"), F.count("*").alias("n"))
