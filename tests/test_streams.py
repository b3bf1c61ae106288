"""Streams over the given events, started, against the same plans as batches."""

import pytest
from edgemine.functions.scratch import Scratch
from edgemine.model import MiningParams, assemble
from edgemine.operators import reports
from edgemine.plans.engine import mine, named
from edgemine.sources import generator, io
from edgemine.streaming import sessions
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """The events in two files, the later half second."""
    at = tmp_path_factory.mktemp("events")
    events = spark.read.parquet(f"{SF}/events.parquet").select(*[c.split()[0] for c in sessions.EVENTS.split(", ")])
    cut = events.agg(F.percentile_approx("event_id", 0.5)).first()[0]
    events.where(F.col("event_id") <= cut).coalesce(1).write.parquet(f"{at}/e", mode="append")
    events.where(F.col("event_id") > cut).coalesce(1).write.parquet(f"{at}/e", mode="append")
    return f"{at}/e"


def rows_of(spark, stream, name, mode):
    query = sessions.to_memory(stream, name, mode)
    query.awaitTermination(120)
    assert query.exception() is None
    return sorted(map(str, spark.table(name).collect()))


def test_windowed_types_and_sessions_as_streams(spark, folder):
    events = spark.read.schema(sessions.EVENTS).parquet(folder)
    counted = rows_of(spark, sessions.type_counts(sessions.read_events(spark, folder, 2), late="10000 days"), "types", "complete")
    assert counted == sorted(map(str, sessions.type_counts(events).collect()))
    slid = sessions.type_counts(events, "7 days", "1 day")
    assert slid.agg(F.sum("n")).first()[0] == 7 * events.count()


def test_stateful_edges_and_replays(spark, folder):
    events = spark.read.schema(sessions.EVENTS).parquet(folder)
    once = rows_of(spark, sessions.without_replays(sessions.read_events(spark, folder, 2), "10000 days").select("event_id"), "once", "append")
    assert len(once) == events.select("event_id").distinct().count()
    made = rows_of(spark, sessions.stateful_edges(sessions.read_events(spark, folder, 2)), "edges", "append")
    at = "partition by user_id order by ts, event_id"
    labelled = events.withColumn("label", sessions.vertex())
    steps = labelled.selectExpr("user_id", "label", f"lag(label) over ({at}) as was", f"ts - lag(ts) over ({at}) as gap").where("was <> label")
    want = steps.selectExpr("user_id", "least(label, was) as a", "greatest(label, was) as b", "case when gap <= interval 6 hours then '1' else '2' end as elabel")
    assert made == sorted(map(str, want.collect()))


def test_each_batch_is_mined_and_scored(spark, folder, tmp_path):
    found = []

    def act(batch, number):
        v = batch.select("user_id", sessions.vertex(12).alias("v")).distinct()
        e = v.alias("x").join(v.alias("y"), "user_id").where("x.v < y.v").selectExpr("user_id", "x.v as a", "y.v as b", "'1' as elabel")
        db = assemble(v.selectExpr("user_id", "v", "v as vlabel"), e, ["user_id"], Scratch(batch.sparkSession))
        found.append(mine(db, MiningParams(5, 0, 0, max_edges=2)).patterns.count())

    sessions.on_each_batch(sessions.read_events(spark, folder, 2), act, str(tmp_path / "c")).awaitTermination(180)
    assert len(found) >= 1 and found[0] > 0
    graphs = sessions.session_graphs(spark.read.schema(sessions.EVENTS).parquet(folder))
    sets = spark.createDataFrame([("p", ["click/0", "view/1"]), ("q", ["click/0"]), ("none", ["nowhere"])], "pattern string, labels array<string>")
    got = sorted(map(str, sessions.score_sessions(graphs, sets).collect()))
    want = [r for g in graphs.collect() for name, need in (("p", {"click/0", "view/1"}), ("q", {"click/0"})) if need <= set(g["labels"]) for r in [(g["user_id"], g["start"], name)]]
    assert len(got) == len(want)


def test_generated_source_and_files(spark, tmp_path):
    generator.register(spark)
    rows = spark.read.format("synthetic_graphs").option("name", "D20I3T6S5L4A0.1").option("parts", 3).load()
    plan = generator.parse_name("D20I3T6S5L4A0.1")
    assert sorted(map(str, rows.collect())) == sorted(map(str, generator.synthetic_rows(spark, plan).collect()))
    db = generator.assembled(Scratch(spark).save(rows), Scratch(spark))
    io.write_db(db, str(tmp_path / "db"))
    again = io.read_db(spark, str(tmp_path / "db"))
    assert sorted(map(tuple, again.edges.collect())) == sorted(map(tuple, db.edges.collect()))
    found = mine(db, MiningParams(5, 1, 2, max_edges=3))
    io.write_patterns(found.patterns, str(tmp_path / "p"))
    assert spark.read.parquet(str(tmp_path / "p")).count() == found.patterns.count() == io.patterns_json(named(found)).count()
    reports.register(spark, db, found.patterns)
    told = spark.sql("select count(*) as n, sum(n_connected_deletions(vlabels, edges)) as d from graph_patterns").first()
    assert told["n"] == found.patterns.count() and told["d"] > 0
    types = ", ".join(f"named_struct('t', {x.t}, 'a', {x.a}, 'b', {x.b})" for x in found.types)
    grown = spark.sql(f"select canonical_code(e.vlabels, e.edges) as code from graph_patterns p, lateral extensions_of(p.vlabels, p.edges, array({types})) e where p.n_edges = 1").distinct()
    two = found.patterns.where("n_edges = 2").select("code")
    assert two.join(grown, "code", "left_anti").isEmpty()
