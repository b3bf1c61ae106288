"""Mining on hand-made databases and against an enumerator that knows only the definition."""

import itertools
import random
import threading
from dataclasses import replace

import pytest

from edgemine.functions import features
from edgemine.functions.canonical import canonical, connected_deletions
from edgemine.functions.scratch import CLEANUP, Scratch
from edgemine.model import MiningParams, assemble, pack, unpack, validate
from edgemine.operators import maximal, reports
from edgemine.operators.matching import Pattern, least_cost, min_absent
from edgemine.plans import experiments, metrics
from edgemine.plans.engine import Options, mine, named
from edgemine.sources import families, io
from pyspark.sql import functions as F


def database(spark, hosts):
    """hosts: (labels, edges (end, end, label)) with labels as letters."""
    v = [(k, n, x) for k, (labels, _) in enumerate(hosts) for n, x in enumerate(labels)]
    e = [(k, a, b, str(l)) for k, (_, edges) in enumerate(hosts) for a, b, l in edges]
    return assemble(spark.createDataFrame(v, "g long, v int, vlabel string"), spark.createDataFrame(e, "g long, a int, b int, elabel string"), ["g"], Scratch(spark))


def by_name(labels, *edges, l=1):
    return list(labels), [(labels.index(a), labels.index(b), l) for a, b in edges]


def mined(db, *args, options=Options(), **more):
    rows = named(mine(db, MiningParams(*args, **more), options)).collect()
    return {r["pattern"]: (r["support"], r["min_type_support"], r["exact_support"]) for r in rows}


U1 = [by_name("ABC", "AB", "BC"), by_name("ABC", "BC", "CA"), by_name("ABC", "CA", "AB")]
U7 = [by_name("ABCD", "BC", "CD"), by_name("ABCD", "BC", "CD"), by_name("ABCD", "AB", "BC", "CD"), by_name("ABCD", "AB")]


def test_pattern_without_exact_match(spark):
    db = database(spark, U1)
    found = mine(db, MiningParams(3, 1, 2))
    told = {r["pattern"]: r for r in named(found).collect()}
    assert len(told) == 7
    triangle = told["A-B:1 A-C:1 B-C:1"]
    assert (triangle["support"], triangle["min_type_support"], triangle["exact_support"]) == (3, 2, 0)
    assert [r["n_edges"] for r in maximal.maximal(found.patterns).collect()] == [3]
    assert len(mined(db, 3, 1, 1)) == 7 and not mined(db, 3, 1, 0) and not mined(db, 3, 0, 0)
    assert validate(db).isEmpty()


def test_every_type_is_checked_again(spark):
    db = database(spark, U7)
    told = mined(db, 3, 1, 1)
    assert "A-B:1 B-C:1" in told and "A-B:1 B-C:1 C-D:1" not in told
    assert "A-B:1 B-C:1 C-D:1" in mined(db, 3, 1, 1, options=Options(recheck="new_type", closure_prune=False))


def test_tolerance_keeps_rare_edges_out(spark):
    db = database(spark, [by_name("ABC", "AB")] * 3 + [by_name("BC", "BC")])
    assert "A-B:1 B-C:1" in mined(db, 3, 1, None) and "A-B:1 B-C:1" not in mined(db, 3, 1, 1)


def brute(hosts, gamma, beta, alpha, most):
    """Frequent patterns by code, from the definition: every candidate is laid on every host in every way."""
    kinds = sorted({(min(v[a], v[b]), max(v[a], v[b]), l) for v, e in hosts for a, b, l in e})

    def stats(p):
        vl, el = p
        types = sorted({(min(vl[s], vl[d]), max(vl[s], vl[d]), l) for s, d, l in el})
        support, full = 0, dict.fromkeys(types, 0)
        for v, e in hosts:
            there = {(min(a, b), max(a, b)): l for a, b, l in e}
            some, has = False, set()
            for image in itertools.permutations(range(len(v)), len(vl)):
                if any(v[x] != vl[k] for k, x in enumerate(image)):
                    continue
                lacks = [(s, d, l) for s, d, l in el if there.get((min(image[s], image[d]), max(image[s], image[d]))) != l]
                if len(lacks) <= beta:
                    some = True
                    gone = {(min(vl[s], vl[d]), max(vl[s], vl[d]), l) for s, d, l in lacks}
                    has |= set(types) - gone
            support += some
            for t in has:
                full[t] += 1
        return support, min(full.values())

    def good(p):
        support, least = stats(p)
        return support >= gamma and least >= gamma - alpha

    level = {canonical([a, b], [(0, 1, l)]): ([a, b], [(0, 1, l)]) for a, b, l in kinds}
    found, size = {}, 1
    while level and size <= most:
        kept = {c: p for c, p in level.items() if good(p)}
        found |= {c: stats(p) for c, p in kept.items()}
        level = {}
        for vl, el in kept.values():
            grown = [(vl + [y], el + [(k, len(vl), l)]) for k, x in enumerate(vl) for a, b, l in kinds for y in ({b} if a == x else set()) | ({a} if b == x else set())]
            grown += [(vl, el + [(s, d, l)]) for s, d in itertools.combinations(range(len(vl)), 2) if not any({s, d} == {e[0], e[1]} for e in el) for a, b, l in kinds if (a, b) == (min(vl[s], vl[d]), max(vl[s], vl[d]))]
            for p in grown:
                level.setdefault(canonical(*p), p)
        size += 1
    return found


@pytest.mark.parametrize("seed", [3, 4])
def test_against_the_definition_with_repeated_labels(spark, seed):
    draw = random.Random(seed)
    hosts = []
    for _ in range(6):
        n = draw.randint(3, 5)
        labels = [draw.choice("AAB") for _ in range(n)]
        hosts.append((labels, [(a, b, draw.choice([1, 2])) for a, b in itertools.combinations(range(n), 2) if draw.random() < 0.5]))
    db = database(spark, hosts)
    codes = {r["label"]: r["code"] for r in db.vlabels.collect()}
    weights = {r["label"]: r["code"] for r in db.elabels.collect()}
    coded = [([codes[x] for x in v], [(a, b, weights[str(l)]) for a, b, l in e]) for v, e in hosts]
    want = brute(coded, 3, 1, 1, 3)
    found = mine(db, MiningParams(3, 1, 1, max_edges=3))
    kinds = {x.t: x.l for x in found.types}
    rows = found.patterns.collect()
    got = {canonical(r["vlabels"], [(e["s"], e["d"], kinds[e["t"]]) for e in r["edges"]]): (r["support"], r["min_type_support"]) for r in rows}
    assert got == want and len(rows) == len(got)
    below = {c for r in rows for c in (canonical(v, e) for v, e in connected_deletions(r["vlabels"], [(e["s"], e["d"], kinds[e["t"]]) for e in r["edges"]]))}
    assert below <= got.keys()
    by_level = mine(db, MiningParams(3, 1, 1, max_edges=3), Options(engine="levels")).patterns.collect()
    told = lambda rows: sorted((canonical(r["vlabels"], [(e["s"], e["d"], kinds_of[e["t"]]) for e in r["edges"]]), r["support"], r["exact_support"], r["min_type_support"]) for r in rows)
    kinds_of = kinds
    here = told(rows)
    kinds_of = {x.t: x.l for x in mine(db, MiningParams(3, 1, 1, max_edges=1), Options(engine="levels")).types}
    assert told(by_level) == here
    eager = mine(db, MiningParams(3, 1, 1, max_edges=2), Options(binding="eager")).patterns
    assert {r["code"] for r in eager.collect()} == {r["code"] for r in rows if r["n_edges"] <= 2}
    part = mine(db, MiningParams(3, 1, 1, max_edges=3), Options(method="fingerprint", small_edges=2)).patterns
    codes_found = {r["code"] for r in part.collect()}
    assert codes_found <= {r["code"] for r in rows} and len(codes_found) >= 0.8 * len(rows)
    assert metrics.coverage(found.patterns, found.patterns) == 1
    patterns = [Pattern((0, 0, 1), ((0, 1, 0), (1, 2, 0)))]
    least = {r["graph_id"]: r["absent"] for r in min_absent(db, patterns, 2).collect()}
    assert least == {k: c for k, (v, e) in enumerate(coded) if (c := least_cost(Pattern(tuple(v), tuple(e)), patterns[0], 2)) is not None}


@pytest.mark.parametrize("args", [(4, 0, 0, None, None), (4, 1, 1, None, None), (4, 3, 2, None, None), (5, 2, None, None, None), (4, 1, 2, 3, None), (4, 1, 2, None, 3), (3, 1, 1, 1, None)])
def test_sets_of_types_are_the_patterns_that_occurrences_give(spark, args):
    """Where no graph holds a label twice: the same patterns, supports, codes and maximal ones, and no canonical code on the way."""
    draw = random.Random(7)
    hosts = [(draw.sample("ABCDE", n), [(a, b, draw.choice([1, 2])) for a, b in itertools.combinations(range(n), 2) if draw.random() < 0.7]) for n in (3, 4, 4, 5, 5, 5, 5, 5, 5)]
    db, params = database(spark, hosts), MiningParams(*args)
    found, grown = mine(db, params), mine(db, params, Options(sets=False))
    columns = ["code", "support", "exact_support", "min_type_support", "n_edges", "n_vertices"]
    told = lambda patterns: sorted(map(tuple, patterns.select(*columns).collect()))
    assert told(found.patterns) == told(grown.patterns) and told(found.maximal()) == told(maximal.maximal(grown.patterns))
    assert told(found.patterns) and found.counters["codes"] == 0


@pytest.mark.parametrize("engine", ["auto", "levels"])
def test_confirmed_hits_lose_no_pattern(spark, engine):
    """In a space of one vector every candidate after the first is a hit."""
    hosts = [by_name("ABCDE", "AB", "BC", "CD", "DE", "EA", "AC")] * 3
    db = database(spark, hosts)
    few = Options(method="fingerprint", engine=engine, small_edges=2, moduli=(1, 1, 1, 1, 1, 1))
    every = mined(db, 3, 0, 0)
    assert len(mined(db, 3, 0, 0, options=few)) < len(every)
    confirmed = mine(db, MiningParams(3, 0, 0), replace(few, confirm=True))
    assert named(confirmed).count() == len(every) and mined(db, 3, 0, 0, options=replace(few, confirm=True)) == every


def test_features_of_small_graphs(spark):
    p, r = 7, 3
    shapes = {
        "path": [(0, 1), (1, 2), (2, 3)], "cycle": [(0, 1), (1, 2), (2, 3), (3, 0)], "star": [(0, 1), (0, 2), (0, 3)], "complete": list(itertools.combinations(range(4), 2)),
    }
    rows = [(name, [p] * 4, [(a, b, r) for a, b in edges]) for name, edges in shapes.items()]
    df = spark.createDataFrame(rows, "name string, vp array<long>, es array<struct<s:int,d:int,w:long>>")
    got = {x["name"]: x["f"] for x in df.select("name", features.vector(F.col("vp"), F.col("es")).alias("f")).collect()}
    size, distance = dict(path=12, cycle=16, star=12, complete=24), dict(path=10, cycle=8, star=9, complete=6)
    squares, cubes = dict(path=10, cycle=16, star=12, complete=36), dict(path=18, cycle=32, star=30, complete=108)
    for name, edges in shapes.items():
        assert got[name] == [size[name], p * p * r * len(edges), 3 * r, distance[name], p * squares[name], r * cubes[name]]


def test_entropy_needs_vertices_alone(spark):
    """Repeated vertices count once; a null label counts nothing, but its graph has a number; a graph of 20 000 vertices is a row like others."""
    rows = [(7, 1, "A"), (7, 1, "A"), (7, 2, "B"), (8, 1, None), (9, 1, "A"), (9, 2, "A"), *[(10, k, f"L{k % 4}") for k in range(20_000)]]
    told = reports.graph_entropy(spark.createDataFrame(rows, "g long, v int, vlabel string"), ["g"], Scratch(spark))
    assert sorted(map(tuple, told.collect())) == [(0, 1.0), (2, 0.0), (3, pytest.approx(2.0))]
    assert "ArrowEvalPython" not in told._jdf.queryExecution().toString() and "AggregateInPandas" not in told._jdf.queryExecution().toString()


def test_text_and_packed_forms_round_trip(spark, tmp_path):
    db = database(spark, U7)
    vertices, edges = unpack(pack(db))
    assert sorted(map(tuple, vertices.collect())) == sorted(map(tuple, db.vertices.collect()))
    assert sorted(map(tuple, edges.collect())) == sorted(map(tuple, db.edges.collect()))
    io.write_transactions(db, str(tmp_path / "t"))
    again = io.read_transactions(spark, str(tmp_path / "t"))
    assert sorted(map(tuple, again.edges.select("graph_id", "src", "dst").collect())) == sorted(map(tuple, db.edges.select("graph_id", "src", "dst").collect()))


def test_batches_give_the_same_patterns(spark):
    db = database(spark, U7)
    assert mined(db, 2, 1, 1, options=Options(order="batches", batch_patterns=2)) == mined(db, 2, 1, 1)


def test_document_graphs_are_of_whole_texts(spark, tmp_path):
    late = " ".join(["aa bb"] * 60) + " cc dd"
    spark.createDataFrame([(1, late, "en"), (2, "cc dd", "en")], "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, late)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    for name, key in (("doc_whole", "doc_id"), ("bench_whole", "item_id")):
        vertices, edges, _ = families.parts(spark, str(tmp_path), name)
        assert {r["v"] for r in vertices.where(f"{key} = 1").collect()} == {"aa", "bb", "cc", "dd"}
        assert ("cc", "dd") in {(r["a"], r["b"]) for r in edges.where(f"{key} = 1").collect()}


def test_families_of_an_experiment_are_built_side_by_side(spark, monkeypatch):
    """No build waits for another's end, each gives what it gives alone, and the session's settings are left as they were."""
    names = ["market", "session_half", "supply"]
    rows = lambda db: (sorted(map(tuple, db.vertices.collect())), sorted(map(tuple, db.edges.collect())))
    alone = {name: rows(families.build(spark, "/root/testdata/sf0.001", name)) for name in names}
    was, build, all_there = spark.conf.get(CLEANUP, None), families.build, threading.Barrier(len(names), timeout=60)

    def met(*args):
        all_there.wait()
        return build(*args)

    monkeypatch.setattr(families, "build", met)
    assert {name: rows(db) for name, db in experiments.built(spark, "/root/testdata/sf0.001", names).items()} == alone
    assert spark.conf.get(CLEANUP, None) == was
