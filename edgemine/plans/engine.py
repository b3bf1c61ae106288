"""Mining runs: the exhaustive grower, the exact miner and the fingerprint grower.

A database of a checked size goes to every task, and each task searches classes of patterns depth first (operators/depth.py).
A larger one is mined level by level: hosts and occurrences are tables bucketed by graph, so growth and the flags of
(pattern, graph) need no shuffle; only counts of patterns are shuffled.
"""

from __future__ import annotations

import random
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import features as feature_functions
from ..functions import fingerprint
from ..functions.canonical import canonical_code, code_of_unique, deletion_codes
from ..functions.scratch import Scratch
from ..model import GraphDB, MiningParams
from ..operators import depth, growth, support, typesets
from ..operators.maximal import maximal

EDGE = "array<struct<s:int,d:int,t:int>>"
PATTERN = f"pid long, vlabels array<int>, edges {EDGE}, support long, exact_support long, type_support array<long>, min_type_support long"
#: Tasks of a search by classes; more classes share them.
MOST_TASKS = 256


@dataclass(frozen=True)
class Options:
    """method: "exhaustive", "exact" or "fingerprint". engine: "classes" sends the database to tasks that search classes of
    patterns depth first, "levels" mines it level by level, "auto" takes classes for databases of at most sent_rows vertices
    and edges, and sent_cells cells of a table of labels by graph, where the other options allow it. order, of levels:
    "level", or "batches": a stack of parts of the frontier, of at most batch_patterns patterns. small_edges: patterns of
    fewer edges are always mined exhaustively. moduli, or space for moduli planned from the ranges of the features of
    small patterns. phi: probability of going on after a hit, or "bridge"; by classes a vector is gone on from phi_times at most. reset:
    "class" or "never". seeds: random growth starts from the "largest" small patterns or from "all". recheck: "all" types of
    a child or the "new_type" alone. confirm: a hit of a vector counts only where a found pattern's canonical code is equal, so that
    no collision loses a pattern; codes are computed where vectors meet alone, and phi has no effect. binding "eager", and closure_prune, are of levels.
    sets: exhaustive runs by classes over graphs that hold no label twice search sets of types (operators/typesets.py), which needs no codes.
    """

    method: str = "exhaustive"
    engine: str = "auto"
    sent_rows: int = 5_000_000
    sent_cells: int = 20_000_000
    order: str = "level"
    batch_patterns: int = 10_000
    small_edges: int = 6
    moduli: tuple[int, ...] = fingerprint.PAPER_MODULI
    space: float | None = None
    features: tuple[str, ...] = feature_functions.ALL
    runs: int = 1
    seed: int = 42
    phi: float | str = 0.0
    phi_times: int = 4
    reset: str = "class"
    seeds: str = "largest"
    binding: str = "lazy"
    recheck: str = "all"
    confirm: bool = False
    sets: bool = True
    closure_prune: bool = True
    max_occurrences: int | None = None


@dataclass
class Mined:
    """patterns (pid, vlabels, edges, support, exact_support, type_support, min_type_support, code, n_edges, n_vertices, run), the
    edge types, and counters of the run; tops: the maximal patterns, where the search tells them.
    """

    patterns: DataFrame
    types: list[growth.EdgeType]
    db: GraphDB
    params: MiningParams
    tell: Callable[[], dict[str, int]] = dict
    tops: DataFrame | None = None

    def maximal(self) -> DataFrame:
        return maximal(self.patterns) if self.tops is None else self.tops

    @property
    def counters(self) -> dict[str, int]:
        return self.tell()


class Levels:
    """What the levels of one run share."""

    def __init__(self, db: GraphDB, params: MiningParams, options: Options) -> None:
        self.db, self.params, self.options = db, params, options
        self.scratch = Scratch(db.spark)
        self.types = growth.frequent_edges(db, params)
        self.type_rows = growth.types_frame(db, self.types)
        self.hosts = self.scratch.save_bucketed(growth.hosts(db, self.types), "graph_id")
        self.room = growth.rooms(db, params.gamma)
        self.counters = {"candidates": 0, "pruned": 0, "occurrences": 0, "codes": 0, "hits": 0}
        self.empty = db.spark.createDataFrame([], f"{PATTERN}, code string, run int")
        self.serial = 0

    def fits(self, edges: int) -> bool:
        most = self.params.max_edges
        if most is None and edges > depth.MOST_EDGES:
            raise RuntimeError(f"a pattern of {depth.MOST_EDGES} edges may grow: raise gamma or set max_edges")
        return edges <= min(most or depth.MOST_EDGES, depth.MOST_EDGES)

    def candidates(self, patterns: DataFrame, types: DataFrame) -> DataFrame:
        most = self.params.max_vertices
        steps = growth.extensions(patterns, types, self.room)
        return steps if most is None else steps.where(F.size("vlabels") <= most)

    def grown(self, occurrences: DataFrame, steps: DataFrame, count: int) -> DataFrame:
        """Occurrences of the children, written by graph."""
        made = growth.grow_occurrences(occurrences, steps.select("cid", "pid", "fresh", "s", "d", "t", "k", "needs"), self.hosts, self.params.beta, count <= growth.BROADCAST_ROWS)
        if self.options.binding == "eager":
            made = self.bound_at_once(made, steps)
        saved, n = self.scratch.save_bucketed_counted(made, "graph_id", lies=self.options.binding == "lazy")
        self.counters["occurrences"] += n
        if self.options.max_occurrences is not None and n > self.options.max_occurrences:
            raise RuntimeError(f"{n} occurrences exceed max_occurrences")
        return saved

    def bound_at_once(self, made: DataFrame, steps: DataFrame) -> DataFrame:
        """Every unbound vertex bound to each free vertex of its label: the ablation without lazy binding."""
        labels = steps.select(F.col("cid").alias("pid"), "vlabels")
        v = self.db.vertices.groupBy("graph_id").agg(F.collect_list(F.struct("vid", "vlabel")).alias("all"))
        wide = made.join(labels, "pid").join(v, "graph_id")
        for _ in range(2):
            at = F.array_position(F.transform("image", lambda x: x.isNull()), True).cast("int")
            wide = wide.withColumn("at", at)
            free = F.filter("all", lambda x: (x["vlabel"] == F.get("vlabels", F.col("at") - 1)) & ~F.coalesce(F.array_contains(F.filter("image", lambda y: y.isNotNull()), x["vid"]), F.lit(False)))
            choice = F.when(F.col("at") > 0, F.transform(free, lambda x: x["vid"])).otherwise(F.array(F.lit(None).cast("int")))
            wide = wide.withColumn("pick", F.explode(choice)).withColumn("image", F.when(F.col("at") > 0, F.transform("image", lambda x, i: F.when(i == F.col("at") - 1, F.col("pick")).otherwise(x))).otherwise(F.col("image")))
        return wide.select("pid", "graph_id", "image", "absent").distinct()

    def counted(self, occurrences: DataFrame, children: DataFrame, most_types: int, count: int) -> DataFrame:
        """The children (cid, vlabels, edges, …), `count` of them, that are frequent, as patterns."""
        patterns = children.withColumnsRenamed({"pid": "parent", "cid": "pid"})
        small = count <= growth.BROADCAST_ROWS
        sets = support.support_sets(occurrences, patterns.select("pid", "edges"), small)
        stats = support.supports(sets, most_types)
        joined = (F.broadcast(patterns) if small else patterns).join(stats, "pid").withColumn("n_types", F.size(F.array_distinct(F.transform("edges", lambda e: e["t"]))))
        if self.options.recheck == "new_type":
            types = F.array_distinct(F.transform("edges", lambda e: e["t"]))
            last = F.get("edges", F.size("edges") - 1)["t"]
            new = F.get("type_support", F.array_position(types, last).cast("int") - 1)
            joined = joined.withColumn("min_type_support", F.array_min(F.slice("type_support", F.lit(1), F.col("n_types"))))
            return joined.where((F.col("support") >= self.params.gamma) & (new >= self.params.least_type_support))
        return support.frequent(joined, self.params)

    def first_level(self) -> tuple[DataFrame, DataFrame, int]:
        steps = growth.first_steps(self.db, self.types)
        occurrences = self.grown(growth.start(self.hosts), steps, len(self.types))
        patterns = self.counted(occurrences, steps, 1, len(self.types)).withColumn("code", canonical_code("vlabels", "edges"))
        saved, n = self.scratch.save_counted(shown(patterns, "code"))
        return saved, occurrences, n

    def kept_occurrences(self, occurrences: DataFrame, patterns: DataFrame, count: int) -> DataFrame:
        """Occurrences of the given patterns, `count` of them."""
        return occurrences.join(F.broadcast(patterns.select("pid")) if count <= growth.BROADCAST_ROWS else patterns.select("pid"), "pid", "left_semi")

    def numbered(self, steps: DataFrame) -> tuple[DataFrame, int, int]:
        """Steps with ids that no others of this run have, written with them; their number, and that of the derivations they stand for."""
        self.serial += 1
        saved, told = self.scratch.save_observed(steps.withColumn("cid", numbers(self.serial)), n=F.count(F.lit(1)), ways=F.sum("ways"))
        return saved, told["n"], told["ways"] or 0

    def distinct_children(self, patterns: DataFrame, known: DataFrame | None = None) -> tuple[DataFrame, int]:
        """One step per structure that no pattern of this level has had before, without those that closure rules out."""
        made = self.candidates(patterns, self.type_rows).withColumn("code", canonical_code("vlabels", "edges"))
        chosen = F.min_by(F.struct("pid", "fresh", "s", "d", "t", "k", "needs", "vlabels", "edges"), F.struct("pid", "fresh", "s", "d", "t")).alias("c")
        one = made.groupBy("code").agg(F.count("*").alias("ways"), chosen).select("code", "ways", "c.*")
        if known is not None:
            one = one.join(known, "code", "left_anti")
        steps, n, ways = self.numbered(one)
        self.counters["candidates"] += n
        self.counters["codes"] += ways
        if n and self.options.closure_prune and self.options.order == "level":
            kept, left = self.scratch.save_counted(growth.closure_prune(steps, patterns, deletion_codes("vlabels", "edges")))
            self.counters["pruned"] += n - left
            return kept, left
        return steps, n

    def exhaustive(self, most_edges: int | None = None) -> tuple[list[DataFrame], DataFrame]:
        """Pattern tables by level, and the occurrences of the last."""
        patterns, occurrences, known = self.first_level()
        levels, level = [patterns], 1
        while known and (most_edges is None or level < most_edges) and self.fits(level + 1):
            level += 1
            steps, n = self.distinct_children(patterns)
            if not n:
                patterns = self.empty
                break
            grown = self.grown(self.kept_occurrences(occurrences, patterns, known), steps, n)
            patterns, known = self.scratch.save_counted(shown(self.counted(grown, steps, level, n), "code"))
            self.scratch.drop(occurrences)
            occurrences = grown
            levels.append(patterns)
        return levels, occurrences

    def by_batches(self) -> list[DataFrame]:
        """The same patterns by a stack of frontier batches, so that only one path of occurrence tables is in use."""
        patterns, occurrences, n = self.first_level()
        found, stack, known = [patterns], [(patterns, occurrences, 1, n)], {}
        while stack:
            patterns, occurrences, level, n = stack.pop()
            if not self.fits(level + 1):
                continue
            if n > self.options.batch_patterns:
                parts = -(-n // self.options.batch_patterns)
                for k in range(parts):
                    part = patterns.where(F.pmod(F.xxhash64("pid"), F.lit(parts)) == k)
                    stack.append((part, occurrences, level, self.options.batch_patterns))
                continue
            steps, made = self.distinct_children(patterns, known.get(level + 1))
            if not made:
                continue
            known[level + 1] = self.scratch.append(steps.select("code"), f"codes{level + 1}")
            grown = self.grown(self.kept_occurrences(occurrences, patterns, n), steps, made)
            children, left = self.scratch.save_counted(shown(self.counted(grown, steps, level + 1, made), "code"))
            if left:
                found.append(children)
                stack.append((children, grown, level + 1, left))
        return found


def numbers(serial: int) -> Column:
    """Ids that rows of another serial number do not have: the serial, 14 bits of the task, 30 of the row in it."""
    at = F.monotonically_increasing_id()
    task, row = F.shiftright(at, 33), at.bitwiseAND(F.lit((1 << 33) - 1))
    full = F.raise_error(F.lit("more tasks or rows of candidates than ids")).cast("long")
    return F.when((task < 1 << 14) & (row < 1 << 30), F.lit(serial << 44) + F.shiftleft(task, 30) + row).otherwise(full)


def shown(patterns: DataFrame, *more: str) -> DataFrame:
    return patterns.select("pid", "vlabels", F.col("edges").cast(EDGE).alias("edges"), "support", "exact_support", "type_support", "min_type_support", *more)


def _union(parts: list[DataFrame]) -> DataFrame:
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.unionByName(p)
    return whole


def _sized(patterns: DataFrame) -> DataFrame:
    return patterns.withColumns({"n_edges": F.size("edges"), "n_vertices": F.size("vlabels")})


def by_classes(options: Options) -> bool:
    """Whether the options leave the choice of a search by classes."""
    return options.engine != "levels" and options.order == "level" and options.binding == "lazy" and set(options.features) <= set(feature_functions.ALL)


def mine(db: GraphDB, params: MiningParams, options: Options = Options()) -> Mined:
    """All frequent patterns of a database, or by the fingerprint method those that its runs reach."""
    if options.method == "exact":
        params, options = replace(params, beta=0, alpha=0), replace(options, method="exhaustive")
    if by_classes(options) and (options.engine == "classes" or depth.fits(db, options.sent_rows, options.sent_cells)):
        return _classes(db, params, options)
    run = Levels(db, params, options)
    if options.method == "fingerprint":
        patterns = _fingerprint(run)
    elif options.order == "batches":
        patterns = _union(run.by_batches()).withColumn("run", F.lit(0))
    else:
        patterns = _union(run.exhaustive()[0]).withColumn("run", F.lit(0))
    return Mined(_sized(patterns), run.types, db, params, lambda: run.counters)


# --- by classes ---


def class_tasks(rarest_first: list[int], options: Options) -> list[tuple[int, list[tuple[int, list[int]]]]]:
    """(run, [(class, ranks)]) of each task. The first run takes the rarest type first, later ones any order."""
    tasks, types = [], len(rarest_first)
    for run in range(1, (options.runs if options.method == "fingerprint" else 1) + 1):
        ranks = list(rarest_first)
        if run > 1:
            random.Random(f"{options.seed}/{run}").shuffle(ranks)
        shared = 1 if options.reset == "never" and options.method == "fingerprint" else MOST_TASKS
        tasks += [(run, [(cls, ranks) for cls in range(k, types, shared)]) for k in range(min(shared, types))]
    return tasks


def _classes(db: GraphDB, params: MiningParams, options: Options, packed: depth.Packed | None = None) -> Mined:
    packed = packed or depth.packed(db, params)
    types = [growth.EdgeType(t, *kind, *packed.supports[t]) for t, kind in enumerate(packed.kinds)]
    if options.method == "exhaustive" and options.sets and options.recheck == "all" and options.max_occurrences is None and typesets.fits(packed):
        return _type_sets(db, params, packed, types)
    moduli = options.moduli
    if options.method == "fingerprint" and options.space is not None:
        few = replace(params, max_edges=min(params.max_edges or options.small_edges, options.small_edges))
        small = _classes(db, few, replace(options, method="exhaustive"), packed).patterns
        vectors = small.select(packed_features(types, db, options.features, F.col("vlabels"), F.col("edges")).alias("f"))
        moduli = fingerprint.plan_moduli(options.space, fingerprint.feature_ranges(vectors, count=len(options.features)))
    moduli = moduli[: len(options.features)]
    search = depth.Search(options.method, options.small_edges, moduli, options.features, options.phi, options.phi_times, options.reset, options.seeds, options.seed, options.recheck, options.max_occurrences, options.confirm)
    tasks = class_tasks(packed.rarest_first(), options)
    run = depth.searcher(packed, params, search, tasks)
    rows = db.spark.range(0, max(len(tasks), 1), 1, max(len(tasks), 1)).where(F.col("id") < len(tasks)).mapInPandas(run, depth.ROWS)
    saved = Scratch(db.spark).save(rows)
    patterns = saved.where("pid >= 0").select(*[c for c in saved.columns if c not in ("candidates", "codes", "hits", "counted")])
    if options.method == "fingerprint":
        patterns = patterns.withColumn("code", canonical_code("vlabels", "edges"))
        if options.runs > 1 or options.phi or options.seeds == "all" or options.reset == "never":
            once = F.row_number().over(Window.partitionBy("code").orderBy("run", "pid"))
            patterns = patterns.withColumn("nth", once).where("nth = 1").drop("nth")

    def tell() -> dict[str, int]:
        names = ("candidates", "codes", "hits", "counted")
        told = saved.where("pid < 0").agg(*[F.sum(c).alias(c) for c in names]).first()
        return {c: told[c] or 0 for c in names}

    return Mined(_sized(patterns), types, db, params, tell)


def _type_sets(db: GraphDB, params: MiningParams, packed: depth.Packed, types: list[growth.EdgeType]) -> Mined:
    tasks = min(len(types), MOST_TASKS)
    run = typesets.searcher(packed, params, packed.rarest_first(), tasks)
    rows = db.spark.range(0, max(tasks, 1), 1, max(tasks, 1)).where(F.col("id") < tasks).mapInArrow(run, typesets.ROWS)
    saved = Scratch(db.spark).save(rows)
    patterns = saved.where("pid >= 0").withColumns({"code": code_of_unique("vlabels", "edges"), "run": F.lit(0)})
    sized = _sized(patterns.drop("counted"))

    def tell() -> dict[str, int]:
        counted = saved.where("pid < 0").agg(F.sum("counted").alias("n")).first()["n"] or 0
        return {"candidates": counted, "codes": 0, "hits": 0, "counted": counted}

    return Mined(sized.drop("top"), types, db, params, tell, sized.where("top").drop("top"))


# --- the fingerprint grower, by levels ---


def packed_features(types: list[growth.EdgeType], db: GraphDB, names: tuple[str, ...], vlabels: Column, edges: Column) -> Column:
    """The feature vector of patterns, from label codes and typed edges."""
    vertex = {r["code"]: r["prime"] for r in db.vlabels.collect()}
    edge = {r["code"]: r["prime"] for r in db.elabels.collect()}
    vp = F.transform(vlabels, lambda l: F.get(F.array(*[F.lit(vertex[k]) for k in range(len(vertex))]), l))
    weights = F.array(*[F.lit(edge[x.l]) for x in types])
    es = F.transform(edges, lambda e: F.struct(e["s"].alias("s"), e["d"].alias("d"), F.get(weights, e["t"]).alias("w")))
    packed = F.transform(F.array(F.struct(vp.alias("vp"), es.alias("es"))), lambda g: feature_functions.vector(g["vp"], g["es"], names))
    return packed[0]


def hash01(*parts: Column) -> Column:
    """A number from 0 to 1 that depends on its arguments alone."""
    return F.pmod(F.xxhash64(*parts), F.lit(1 << 30)) / float(1 << 30)


def _likelihood(options: Options) -> Column:
    """Probability of going on after a hit; "bridge": the likelier the fewer connected patterns with an edge less lead there."""
    if options.phi == "bridge":
        return 1 / F.greatest(F.size(deletion_codes("vlabels", "edges")), F.lit(1))
    return F.lit(float(options.phi))


def _fingerprint(run: Levels) -> DataFrame:
    options = run.options
    small, occurrences = run.exhaustive(options.small_edges - 1)
    out = [p.withColumn("run", F.lit(0)) for p in small]
    top = len(small)
    if top < options.small_edges - 1 or small[-1].isEmpty():
        return _union(out)
    seeds = small[-1]
    moduli = options.moduli
    if options.space is not None:
        vectors = _union(small).select(packed_features(run.types, run.db, options.features, F.col("vlabels"), F.col("edges")).alias("f"))
        moduli = fingerprint.plan_moduli(options.space, fingerprint.feature_ranges(vectors, count=len(options.features)))
    for k in range(1, options.runs + 1):
        out += _one_run(run, seeds, occurrences, top, moduli[: len(options.features)], k)
    found = _union(out[top:]) if len(out) > top else None
    if found is None:
        return _union(out)
    first = found.withColumn("nth", F.row_number().over(Window.partitionBy("code").orderBy("run", "pid"))).where("nth = 1").drop("nth")
    return _union([*out[:top], first])


def around(vlabels: Column, edges: Column) -> Column:
    """A hash of a pattern that isomorphic ones share: of its edges, each with the labels and the sorted neighbourhoods of its ends."""
    at = F.transform(vlabels, lambda l, i: F.xxhash64(l, F.array_sort(F.transform(F.filter(edges, lambda e: (e["s"] == i) | (e["d"] == i)), lambda e: F.struct(e["t"], (e["s"] == i).alias("out"))))))
    return F.xxhash64(F.array_sort(F.transform(edges, lambda e: F.struct(e["t"].alias("t"), F.least(F.get(at, e["s"]), F.get(at, e["d"])).alias("a"), F.greatest(F.get(at, e["s"]), F.get(at, e["d"])).alias("b")))))


def _one_run(run: Levels, seeds: DataFrame, occurrences: DataFrame, top: int, moduli: tuple[int, ...], number: int) -> list[DataFrame]:
    """Levels above the small patterns, growing only from patterns whose vectors are new.

    Candidates are counted before one of each vector is drawn, one for each full vector and neighbourhood hash, so that an
    infrequent candidate shuts no frequent one out that differs in those. A hit of a former level is followed by chance phi.
    With options.confirm candidates are one only where their codes are, and each that is frequent is grown from.
    """
    options = run.options
    shuffled = list(range(len(run.types)))
    random.Random(f"{options.seed}/{number}").shuffle(shuffled)
    ranks = F.array(*[F.lit(shuffled[x.t]) for x in run.types])
    ranked = run.type_rows.withColumn("rank", F.get(ranks, F.col("t")))
    least = F.array_min(F.transform("edges", lambda e: F.get(ranks, e["t"])))
    patterns = seeds.withColumn("cls", least if options.reset == "class" else F.lit(0))
    seen: DataFrame | None = None
    out: list[DataFrame] = []
    level, known = top, patterns.count()
    vec = packed_features(run.types, run.db, options.features, F.col("vlabels"), F.col("edges"))
    while known and run.fits(level + 1):
        level += 1
        made = run.candidates(patterns, ranked)
        order = F.xxhash64(F.lit(options.seed), F.lit(number), "pid", "s", "d", "t", "fresh")
        hashed = made.withColumn("f", vec).withColumns({"h": fingerprint.packed_hash(F.col("f"), moduli), "turn": order, "around": around(F.col("vlabels"), F.col("edges"))})
        chance = hash01(F.lit(options.seed), F.lit(number), F.col("pid"), F.col("s"), F.col("d"), F.col("t"))
        same = ["cls", "h", "f", "around"]
        if options.confirm:
            # Patterns of former levels are smaller: an equal vector there is a collision. Where vectors meet here, codes tell.
            met = F.count("*").over(Window.partitionBy("cls", "h")) > 1
            hashed = hashed.withColumn("around", F.when(met, canonical_code("vlabels", "edges")))
            same = ["cls", "h", "around"]
        elif seen is not None and options.phi:
            marked = hashed.join(seen.withColumn("was", F.lit(True)), ["cls", "h"], "left")
            hashed = marked.where(F.col("was").isNull() | (chance < _likelihood(options))).drop("was")
        else:
            hashed = fingerprint.unseen(hashed, seen)
        columns = [c for c in hashed.columns if c not in ("cls", "h", "f", "around")]
        chosen = F.min_by(F.struct(*columns), F.struct("turn", "pid", "s", "d", "t")).alias("c")
        steps, n, ways = run.numbered(hashed.groupBy(*same).agg(F.count("*").alias("ways"), chosen).select("cls", "h", "ways", "c.*"))
        run.counters["candidates"] += n
        run.counters["hits"] += ways - n
        if not n:
            break
        grown = run.grown(run.kept_occurrences(occurrences, patterns, known), steps, n)
        good = run.scratch.save(shown(run.counted(grown, steps, level, n), "cls", "h", "turn"))
        winner = good.withColumn("nth", F.row_number().over(Window.partitionBy("cls", "h").orderBy("turn", "pid")))
        on = F.col("nth") == 1
        if options.confirm:
            on = F.lit(True)
        elif options.phi:
            on = on | (hash01(F.lit(options.seed), F.lit(number), F.col("pid")) < _likelihood(options))
        patterns, known = run.scratch.save_counted(winner.where(on).drop("nth"))
        seen = run.scratch.append(patterns.select("cls", "h").distinct(), f"seen{number}").distinct()
        occurrences = grown
        out.append(shown(patterns.withColumn("code", canonical_code("vlabels", "edges")), "code").withColumn("run", F.lit(number)))
    return out


# --- reading results ---


def named(mined: Mined, patterns: DataFrame | None = None) -> DataFrame:
    """Patterns as text, each edge A-B:label with its ends in byte order and edges sorted: (pattern, n_vertices, n_edges, support, min_type_support, exact_support).

    Where a label occurs once in a pattern at most, the text is canonical; `code` is so always.
    """
    patterns = mined.patterns if patterns is None else patterns
    v, e = mined.db.vertex_names(), mined.db.edge_names()
    texts = F.array(*[F.lit(f"{v[x.a]}-{v[x.b]}:{e[x.l]}") for x in mined.types])
    text = F.array_join(F.array_sort(F.transform("edges", lambda x: F.get(texts, x["t"]))), " ")
    return patterns.select(text.alias("pattern"), "n_vertices", "n_edges", "support", "min_type_support", "exact_support", "code")
