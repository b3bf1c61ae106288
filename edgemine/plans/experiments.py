"""The experiment workloads over the given tables and generated ones. Each returns a table, a row per setting and method."""

from __future__ import annotations

import time
from collections.abc import Iterable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import features
from ..functions.scratch import Scratch, freed, shared_dir
from ..model import GraphDB, MiningParams
from ..operators import classify
from ..operators.maximal import maximal
from ..sources import families, generator
from . import metrics
from .engine import Options, mine

ROW = "workload string, setting string, method string, seconds double, patterns long, maximal long, coverage double, most_edges int, most_vertices int, codes long"
FINGERPRINT = Options(method="fingerprint", small_edges=3)
#: The grower that the fingerprint grower is measured against: by occurrences and canonical codes too.
EXHAUSTIVE = Options(sets=False)
SMALL_SPACE = (7, 7, 5, 5, 3, 3)
Setting = tuple[str, MiningParams, Options]


def compare(db: GraphDB, workload: str, settings: Iterable[Setting]) -> list[tuple]:
    """Runs each setting; coverage is of the maximal patterns of the exhaustive grower with the same parameters, run once."""
    rows, known = [], {}
    for name, params, options in settings:
        began = time.monotonic()
        found = mine(db, params, options)
        patterns, n = Scratch(db.spark).save_counted(found.patterns)
        seconds = time.monotonic() - began
        if params not in known:
            whole = patterns if options.method != "fingerprint" else mine(db, params, replace(options, method="exhaustive", engine="auto", sets=True)).patterns
            known[params] = Scratch(db.spark).save(maximal(whole).select("code"))
        size = metrics.sizes(patterns).first()
        if options.method == "fingerprint":
            covered, tops = metrics.coverage(patterns, known[params]), maximal(patterns).count()
        else:
            covered, tops = 1.0, known[params].count()
        rows.append((workload, name, options.method, seconds, n, tops, covered, size["most_edges"], size["most_vertices"], found.counters.get("codes")))
    return rows


def built(spark: SparkSession, sf_dir: str, names: Iterable[str]) -> dict[str, GraphDB]:
    """The databases of some families, built side by side: most stages of a build have fewer tasks than there are cores."""
    shared_dir(spark)  # made once, before the threads ask for it
    names = list(names)
    # Held around all of them: else one build's end would take back the setting in the middle of another's write.
    with freed(spark), ThreadPoolExecutor(len(names)) as pool:
        return dict(zip(names, pool.map(inheritable_thread_target(spark)(lambda name: families.build(spark, sf_dir, name)), names), strict=True))


def both(name: str, params: MiningParams, options: Options = FINGERPRINT) -> list[Setting]:
    return [(name, params, EXHAUSTIVE), (name, params, options)]


def counts(spark: SparkSession, sf_dir: str, settings: list[tuple[str, int, int, int | None]]) -> DataFrame:
    """(family, setting, patterns, maximal, most_edges, most_vertices) of exhaustive runs."""
    rows, known = [], {}
    for family, g, b, a in settings:
        if family not in known:
            known[family] = families.build(spark, sf_dir, family)
        found = mine(known[family], MiningParams(g, b, a))
        size = metrics.sizes(found.patterns).first()
        rows.append((family, f"({g},{b},{a})", size["patterns"], found.maximal().count(), size["most_edges"], size["most_vertices"]))
    return spark.createDataFrame(rows, "family string, setting string, patterns long, maximal long, most_edges int, most_vertices int")


def methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both growers on the market graphs, in the settings of the tables of results."""
    db = families.build(spark, sf_dir, "market")
    grid = [(g, b, a) for g in (15, 30) for b, a in ((1, 2), (1, 4), (2, 2), (2, 4))]
    return spark.createDataFrame(compare(db, "methods", [x for g, b, a in grid for x in both(f"({g},{b},{a})", MiningParams(g, b, a))]), ROW)


def sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both growers against the size and number of graphs: sparse and dense graphs of the same markets, baskets, sessions and orders."""
    rows = []
    plan = (("market", 0.2, 2), ("market_wide", 0.45, 4), ("basket", 0.2, 20), ("session_half", 0.4, 2), ("session", 0.35, 2), ("order", 0.007, 20))
    known = built(spark, sf_dir, [family for family, _, _ in plan])  # before any is mined: nothing else runs while a grower is timed
    for family, share, alpha in plan:
        db = known[family]
        graphs = db.vertices.select("graph_id").distinct().count()
        gamma = max(5, round(share * graphs))
        rows += compare(db, f"sizes/{family}", both(f"D={graphs}", MiningParams(gamma, 1, min(alpha, gamma - 1)), replace(FINGERPRINT, small_edges=2)))
    return spark.createDataFrame(rows, ROW)


def spaces(spark: SparkSession, sf_dir: str, products: tuple[float, ...] = (1e3, 1e4, 1e5, 1e6, 1e8)) -> DataFrame:
    """Coverage of one run against the number of hash vectors."""
    db = families.build(spark, sf_dir, "market")
    params = MiningParams(30, 2, 2)
    return spark.createDataFrame(compare(db, "space", [(f"{p:g}", params, replace(FINGERPRINT, space=p)) for p in products]), ROW)


def runs(spark: SparkSession, sf_dir: str, most: int = 6, space: float = 1e4) -> DataFrame:
    """Coverage against the number of runs in a small space."""
    db = families.build(spark, sf_dir, "market")
    params = MiningParams(30, 2, 2)
    return spark.createDataFrame(compare(db, "runs", [(str(k), params, replace(FINGERPRINT, space=space, runs=k)) for k in range(1, most + 1)]), ROW)


def likelihoods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coverage against the probability of going on after a hit, in a small space."""
    db = families.build(spark, sf_dir, "market")
    params = MiningParams(30, 1, 2)
    settings = [(str(p), params, replace(FINGERPRINT, moduli=SMALL_SPACE, phi=p)) for p in (0.0, 0.1, 0.3, "bridge")]
    return spark.createDataFrame(compare(db, "phi", settings), ROW)


def ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each part is for: the condition on types, all types checked, the reset of vectors, each of the features."""
    db = families.build(spark, sf_dir, "market")
    params = MiningParams(30, 1, 2)
    small = replace(FINGERPRINT, moduli=SMALL_SPACE)
    settings = [
        ("all", params, EXHAUSTIVE), ("new type only", params, Options(recheck="new_type")), ("no type condition", replace(params, gamma=60, alpha=None), EXHAUSTIVE),
        ("vectors kept", params, replace(small, reset="never")), ("all seeds", params, replace(small, seeds="all")),
    ]
    dropped = [(f"without {x}", params, replace(FINGERPRINT, features=tuple(n for n in features.ALL if n != x))) for x in features.ALL]
    return spark.createDataFrame(compare(db, "ablation", settings + dropped), ROW)


def synthetic(spark: SparkSession, sf_dir: str = "", name: str = "D500I20T40S300L30A0.05", gammas: tuple[int, ...] = (50, 100), beta: int = 2, alpha: int = 4) -> DataFrame:
    """Both growers on the generated database of the published name, where any pattern is frequent, and on one of fewer fragments and labels."""
    rows = []
    for data in (name, "D500I5T10S10L6A0.05"):
        db = generator.synthetic(spark, generator.parse_name(data))
        rows += compare(db, data, [x for g in gammas for x in both(f"({g},{beta},{alpha})", MiningParams(g, beta, alpha))])
    return spark.createDataFrame(rows, ROW)


def prediction(spark: SparkSession, name: str = "D394I6T9S6L8A0.2", training: int = 300, others: int = 100, gamma: int = 60) -> DataFrame:
    """(method, accuracy, n, patterns): membership of generated graphs, by approximate and by exact patterns of the training graphs;
    the others are of fragments of another seed.
    """
    plan = generator.parse_name(name, distort="both")
    scratch = Scratch(spark)
    family = generator.synthetic_rows(spark, plan)
    strange = generator.synthetic_rows(spark, replace(plan, graphs=others, seed=plan.seed + 1)).withColumn("graph_id", F.col("graph_id") + plan.graphs)
    db = generator.assembled(scratch.save(family.unionByName(strange)), scratch)  # graph_id is the rank of the number, and so the number
    parts = []
    for method, params in (("approximate", MiningParams(gamma, 1, gamma // 3)), ("exact", MiningParams(gamma, 0, 0))):
        train = F.col("graph_id") < training
        patterns = classify.trained(db, params, db.vertices.select("graph_id").distinct().where(train))
        scored = classify.score(db, patterns, params.beta).select("graph_id", (F.col("graph_id") < plan.graphs).alias("member"), train.alias("training"), "score")
        told = classify.accuracy_of(scored, F.lit(True))
        parts.append(told.select(F.lit(method).alias("method"), F.round("accuracy", 6).alias("accuracy"), "n", F.lit(len(patterns)).cast("long").alias("patterns")))
    return parts[0].unionByName(parts[1])


def document_prediction(spark: SparkSession, sf_dir: str, language: str = "fr", share: float = 0.5) -> DataFrame:
    """(method, accuracy, n, patterns) for the documents of a language: three in four for training, the rest and as many of others for the test."""
    db = families.build(spark, sf_dir, "doc_shared")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", (F.col("lang") == language).alias("member"))
    known = Scratch(spark).save(db.keys.join(docs, "doc_id").withColumn("training", F.col("member") & (F.col("doc_id") % 4 != 3)))
    trained_on = known.where("training").count()
    tested = known.where("not training and doc_id % 4 = 3")
    family = tested.where("member").count()
    every = tested.where("not member").count()
    chosen = F.col("member") | (F.pmod(F.floor(F.col("doc_id") / 4) * 2654435761, F.lit(1 << 32)) < F.lit(round(min(1.0, family / max(every, 1)) * (1 << 32))))
    parts = []
    for method, beta, alpha in (("approximate", 1, 2), ("exact", 0, 0)):
        params = MiningParams(max(3, round(share * trained_on)), beta, alpha)
        patterns = classify.trained(db, params, known.where("training").select("graph_id"))
        scored = known.join(classify.score(db, patterns, params.beta), "graph_id")
        told = classify.accuracy_of(scored, (F.col("doc_id") % 4 == 3) & chosen)
        parts.append(told.select(F.lit(method).alias("method"), F.round("accuracy", 6).alias("accuracy"), "n", F.lit(len(patterns)).cast("long").alias("patterns")))
    return parts[0].unionByName(parts[1])


WORKLOADS = {f.__name__: f for f in (methods, sizes, spaces, runs, likelihoods, ablations, synthetic)}
