"""The ten operators on small tables: brute force, round trips, nulls, ties, empty tables and clashing columns."""

import hashlib
import itertools
import os
import random
import zlib

import numpy as np
from edgemine import _tokenizer_assets
import pytest
from edgemine.functions.scratch import Scratch
from edgemine.llm import chat, decontaminate, fuzzy_lines, hilbert, line_rules, minhash, ordinal, packing, toxicity, url_rules
from edgemine.llm.common import BATCH_BYTES
from pyspark.sql import functions as F

WORDS = [a + b for a in ("ka", "lo", "mi", "ru", "ten", "sol", "var") for b in ("an", "el", "is", "or", "um", "ax", "ite")]
CLASH = ["id", "head", "band", "component", "content", "doc", "stays", "text_crc32", "shard"]


def sentence(draw, n):
    return " ".join(draw.choice(WORDS) for _ in range(n))


def frame(spark, texts):
    """Documents with columns that clash with those operators make."""
    rows = [(k, t, "en", "s", 0 if t is None else len(t), *[0] * len(CLASH)) for k, t in texts]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} long" for c in CLASH))


@pytest.fixture(scope="module")
def corpus():
    draw = random.Random(7)
    base = [sentence(draw, draw.randint(30, 80)) for _ in range(6)]
    texts = []
    for t in base:
        words = t.split()
        for edits in (0, 0, 1, 2, 4, 8):
            w = list(words)
            for _ in range(edits):
                w[draw.randrange(len(w))] = draw.choice(WORDS)
            texts.append(" ".join(w))
    texts += [None, "", " \n ", "one", "One", "two words", "two words", "x " * 3000, "\n".join([base[0]] * 4)]
    draw.shuffle(texts)
    return list(enumerate(texts))


def shingles(text, n):
    w = minhash.words_of(text) if text else []
    return {tuple(w[k : k + n]) for k in range(max(1, len(w) - n + 1))} if w else set()


def components(n, links):
    up = list(range(n))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return [root(x) for x in range(n)]


@pytest.mark.parametrize(("words", "similar"), [(3, 85), (5, 80)])
def test_near_duplicates_are_those_of_all_pairs(spark, corpus, words, similar):
    plan = minhash.MinHashPlan(words=words, similar=similar, block=8)
    got = {r["doc_id"]: r for r in minhash.near_duplicates(frame(spark, corpus), plan).collect()}
    sets = [shingles(t, words) for _, t in corpus]
    links = [(i, j) for i, j in itertools.combinations(range(len(sets)), 2) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= similar * len(sets[i] | sets[j])]
    want = components(len(sets), links)
    assert [got[k]["component_id"] for k in range(len(sets))] == want
    assert [got[k]["n_shingles"] for k in range(len(sets))] == list(map(len, sets))
    assert all(r["kept"] == (k == r["component_id"]) for k, r in got.items())
    kept = {r["doc_id"] for r in minhash.keep_one_of_each(frame(spark, corpus), plan).collect()}
    assert kept == {k for k, c in enumerate(want) if k == c}


def test_estimate_corrects_for_collisions():
    plan = minhash.MinHashPlan()
    left, right = np.arange(1000, dtype=np.uint64), np.arange(200, 1200, dtype=np.uint64)
    spread = lambda x: np.unique(x * np.uint64(0x9E3779B97F4A7C15) ^ (x << np.uint64(40)))
    pack = lambda x: np.frombuffer(minhash.packed(minhash.minima(spread(x), *minhash.permutations(plan)), plan), np.uint64)[None]
    apart = minhash.differing(pack(left), pack(right), plan)[0, 0]
    assert minhash.estimate(apart, plan) == pytest.approx(800 / 1200, abs=0.15)


@pytest.mark.parametrize("rows", [[], [(None, "some text of a document without an id here")] * 2])
def test_empty_tables_and_null_ids(spark, rows):
    docs = frame(spark, rows)
    n = len(rows)
    assert minhash.near_duplicates(docs).count() == n
    assert fuzzy_lines.dedup_lines(docs).count() == n
    assert fuzzy_lines.replace_text(docs).count() <= n
    assert line_rules.line_first(docs).count() == n
    assert hilbert.document_shards(docs).count() == n
    assert packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json")).count() == n
    assert toxicity.score(docs, toxicity.Lexicon(((" bad ", 3.0),))).count() == n
    assert ordinal.grade(docs, ordinal.Grader(np.zeros(1 << 14), np.array([-1.0, 1.0]))).count() == n
    items = spark.createDataFrame([(1, sentence(random.Random(0), 20)), (2, None), (None, "x")], "item_id long, text string")
    assert decontaminate.overlaps(docs, items).count() == 0
    assert decontaminate.without_benchmark(docs, items).count() == n


def lev(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_edit_distance_is_exact():
    draw = random.Random(5)
    for _ in range(300):
        a, b = ("".join(draw.choice("abc") for _ in range(draw.randint(0, 90))) for _ in range(2))
        assert fuzzy_lines.edit_distance(a, b) == lev(a, b)


@pytest.mark.parametrize("letters", ["ab", "abcdefgh é", "aé中ж\U0001f600 "])
def test_distances_side_by_side_are_those_of_one_pair(letters, monkeypatch):
    """Bands of one word of bits and of several, pairs that reach them and pairs that do not, ends of all lengths."""
    draw = random.Random(31)
    xs, ys, most = [], [], []
    for size in (6, 40, 130, 300, 700):
        for _ in range(60):
            x = [draw.choice(letters) for _ in range(draw.randint(0, size))]
            y = list(x)
            for _ in range(draw.randint(0, size // 6 + 1)):
                k = draw.randrange(len(y) + 1)
                y[k : k + draw.randint(0, 2)] = [draw.choice(letters) for _ in range(draw.randint(0, 2))]
            xs.append("".join(x))
            ys.append("".join(y))
            most.append(draw.randint(0, size // 5 + 1))
    want = [lev(x, y) <= k for x, y, k in zip(xs, ys, most, strict=True)]
    monkeypatch.setattr(fuzzy_lines, "_gains", lambda n, widest: True)
    for table in (fuzzy_lines.TABLE, 20_000):
        monkeypatch.setattr(fuzzy_lines, "TABLE", table)
        if table == 20_000:  # the halves of what is too large go on, single pairs one after the other
            monkeypatch.setattr(fuzzy_lines, "_gains", lambda n, widest: len(n) > 1)
        assert fuzzy_lines.within(xs, ys, np.array(most)).tolist() == want
    assert 50 < sum(want) < len(want) - 50


def test_bounds_of_distances_hold_and_tell_most_pairs():
    draw = random.Random(33)
    pairs = []
    for _ in range(400):
        x = sentence(draw, draw.randint(1, 60)).split()
        y = list(x)
        for _ in range(draw.randint(0, 9)):
            k = draw.randrange(len(y) + 1)
            y[k : k + draw.randint(0, 2)] = draw.choices([*WORDS, "é", "\U0001f600", "", "a"], k=draw.randint(0, 2))
        pairs.append((" ".join(x), " ".join(y) or "a"))
    real = [lev(x, y) for x, y in pairs]
    least = fuzzy_lines._least_edits(*map(list, zip(*pairs, strict=True)))
    assert all(a <= d for a, d in zip(least, real, strict=True))
    most = [len(x) // 10 for x, _ in pairs]
    above = [fuzzy_lines._most_edits(x, y, k) for (x, y), k in zip(pairs, most, strict=True)]
    assert all(a >= d for a, d in zip(above, real, strict=True))
    told = [lo > k or up <= k for lo, up, k in zip(least, above, most, strict=True)]
    assert sum(told) > len(told) / 2
    assert fuzzy_lines.within(*map(list, zip(*pairs, strict=True)), np.array(most)).tolist() == [d <= k for d, k in zip(real, most, strict=True)]


def test_links_that_wait_for_few_rounds_join_the_same_lines():
    draw = random.Random(34)
    for n, share in ((2, 0.5), (40, 0.05), (80, 0.0), (80, 1.0)):
        pairs = [(i, j) for i, j in itertools.combinations(range(n), 2) if i // 10 == j // 10]
        draw.shuffle(pairs)
        true = {p for p in pairs if draw.random() < share}
        rounds = []

        def linked(i, j):
            rounds.append(len(i))
            return np.array([p in true for p in zip(i.tolist(), j.tolist(), strict=True)], bool)

        kept = fuzzy_lines.joined_at_once(*np.array(pairs).T, n, linked, patient=2)
        assert components(n, kept) == components(n, list(true)) and len(kept) == n - len(set(components(n, list(true))))
        assert len(rounds) <= 3


def test_texts_go_to_python_in_batches_of_bounded_bytes(spark):
    docs = spark.range(0, 3000, numPartitions=1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("some words "), 1000).alias("text"))
    held = spark.conf.get(BATCH_BYTES)

    def rows(batches):
        for batch in batches:
            yield batch[["text"]].head(1).assign(text=str(len(batch)))

    most = lambda: max(int(r["text"]) for r in docs.select("text").mapInPandas(rows, "text string").collect())
    try:
        for operator in (fuzzy_lines.dedup_lines, minhash.near_duplicates, lambda d: packing.pack(d, _tokenizer_assets.path("byte_bpe_50k.json")), lambda d: toxicity.learn(d.selectExpr("doc_id as id", "text", "1 as toxic"))):
            spark.conf.set(BATCH_BYTES, "64m")
            assert most() == 3000
            operator(docs.limit(2))
            assert most() < 300
        spark.conf.set(BATCH_BYTES, "1m")
        minhash.near_duplicates(docs.limit(2))
        assert spark.conf.get(BATCH_BYTES) == "1m"
    finally:
        spark.conf.set(BATCH_BYTES, held)


def test_links_asked_for_many_at_a_time_join_the_same_lines():
    draw = random.Random(32)
    for n, share in ((2, 0.5), (30, 0.05), (30, 0.4), (60, 0.0), (60, 1.0)):
        pairs = [(i, j) for i, j in itertools.combinations(range(n), 2)]
        draw.shuffle(pairs)
        true = {p for p in pairs if draw.random() < share}
        plain, many = [], []
        minhash.forest(pairs, n, lambda i, j: plain.append((i, j)) or (i, j) in true)
        first, second = np.array(pairs).T

        def linked(i, j):
            asked = list(zip(i.tolist(), j.tolist(), strict=True))
            many.extend(asked)
            return np.array([p in true for p in asked], bool)

        kept = fuzzy_lines.joined_at_once(first, second, n, linked)
        assert set(kept) <= true and components(n, kept) == components(n, list(true))
        assert len(many) == len(set(many)) <= len(plain)


def test_fuzzy_lines_are_those_of_all_pairs(spark):
    draw = random.Random(11)
    lines = []
    for _ in range(12):
        words = sentence(draw, draw.randint(8, 90)).split()
        for edits in (0, 0, 1, 1, 2):
            w = list(words)
            for _ in range(edits):
                k = draw.randrange(len(w))
                w[k] = w[k][:-1] + draw.choice("aeiou")
            lines.append(" ".join(w) + draw.choice([".", "!", " 12"]))
    lines += ["short", "short", "", "No.  1", "ka " * 30, "ka " * 40]
    draw.shuffle(lines)
    docs = [(k, "\n".join(lines[4 * k : 4 * k + 4])) for k in range(len(lines) // 4 + 1)] + [(99, None), (100, "")]
    plan = fuzzy_lines.LinePlan(block=8)
    got = {r["doc_id"]: r for r in fuzzy_lines.dedup_lines(frame(spark, docs), plan).collect()}
    told = [(k, n, line) for k, t in docs if t is not None for n, line in enumerate(fuzzy_lines.folded_lines(t)) if len(line) >= plan.least_chars]
    sims = fuzzy_lines.simhashes([x[2] for x in told]).view(np.uint64)
    links = [
        (i, j) for i, j in itertools.combinations(range(len(told)), 2)
        if told[i][2] == told[j][2] or (int(sims[i] ^ sims[j]).bit_count() <= plan.apart and 100 * lev(told[i][2], told[j][2]) <= (100 - plan.similar) * max(len(told[i][2]), len(told[j][2])))
    ]
    root = components(len(told), links)
    want = {k: [] for k, _ in docs}
    for x, (k, n, _) in enumerate(told):
        if root[x] != x:
            want[k].append(n)
    assert {k: list(r["dropped"]) for k, r in got.items()} == want
    assert got[99]["text"] is None and got[100]["text"] == ""
    for k, t in docs[:-2]:
        assert got[k]["text"] == "\n".join(line for n, line in enumerate(t.split("\n")) if n not in want[k])


def test_nearly_all_lines_of_the_least_similarity_go(spark):
    draw = random.Random(12)
    docs, close = [], 0
    for k in range(400):
        words = sentence(draw, draw.randint(10, 60)).split()
        changed = list(words)
        for at in draw.sample(range(len(words)), max(1, len(words) // 14)):
            changed[at] = draw.choice(WORDS)
        a, b = " ".join(words), " ".join(changed)
        if a != b and 100 * lev(a, b) <= 10 * max(len(a), len(b)):
            close += 1
            docs += [(2 * k, a), (2 * k + 1, b)]
    dropped = fuzzy_lines.dedup_lines(frame(spark, docs)).where(F.size("dropped") > 0).count()
    assert close > 200 and dropped >= 0.98 * close


def test_saved_tables_leave_no_shuffle_files(spark):
    disk = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def shuffles():
        files = disk.getAllFiles()
        return {name for k in range(files.size()) if (name := files.apply(k).getName()).startswith("shuffle_")}

    before = shuffles()
    saved, n = Scratch(spark).save_counted(spark.range(1000).repartition(3, "id").groupBy((F.col("id") % 10).alias("k")).count())
    assert shuffles() <= before and n == saved.count() == 10


def test_fuzzy_lines_leave_no_tables_behind(spark):
    """Keys dealt in one part or several give the same lines; what a step has read is deleted before the next."""
    words = "alpha beta gamma delta epsilon zeta eta theta iota kappa".split()
    rows = [(k, "\n".join(" ".join(words[(k * j + i) % 10] for i in range(8 + j)) + f" {k % 7}" for j in range(4))) for k in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").select(F.col("doc_id").alias("id"), "text", F.xxhash64("text").alias("mark"))
    told = {}
    for parts in (1, 4):
        scratch = Scratch(spark)
        found = fuzzy_lines.repeats(docs, fuzzy_lines.LinePlan(parts=parts), scratch)
        assert len(os.listdir(scratch.root)) <= 3  # two tables of components and the result
        told[parts] = sorted((r["doc"], sorted(r["gone"]), r["own"]) for r in found.collect())
    assert told[1] == told[4] and told[1]


def bytes_moved(plan):
    """Bytes that the exchanges of a plan that was run have written, each counted once."""
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        return bytes_moved(plan.executedPlan())
    if kind.endswith("QueryStageExec"):
        return bytes_moved(plan.plan())
    if kind.startswith("Reused"):
        return 0
    own = plan.metrics().get("dataSize").get().value() if kind == "ShuffleExchangeExec" else 0
    return own + sum(bytes_moved(plan.children().apply(k)) for k in range(plan.children().size()))


@pytest.fixture
def links_of(monkeypatch):
    """What each table of links, which texts are sent for, moves until it is written."""
    told = []
    for name in ("save", "append"):

        def write(self, df, *args, plain=getattr(Scratch, name)):
            if df.columns == ["a", "b"] and "InPandas" in (text := df._jdf.queryExecution().executedPlan().toString()) and "chainer" not in text and "line#" in text:
                df.collect()
                told.append(bytes_moved(df._jdf.queryExecution().executedPlan()))
            return plain(self, df, *args)

        monkeypatch.setattr(Scratch, name, write)
    return told


def near_copies(spark, families, copies, words):
    draw, rows = random.Random(copies), []
    for k in range(families):
        line = sentence(draw, words).split()
        for c in range(copies):
            own = list(line)
            for at in draw.sample(range(words), 2):
                own[at] = draw.choice(WORDS)
            rows.append((k * copies + c, " ".join(own)))
    return spark.createDataFrame(rows, "doc_id long, text string").select(F.col("doc_id").alias("id"), "text", F.xxhash64("text").alias("mark"))


def test_lines_are_sent_by_their_number_and_not_by_their_pairs(spark, links_of):
    """Of nine copies 36 pairs are close, which is not yet a dense run; each line is sent for all of its pairs."""
    docs = near_copies(spark, 30, 9, 200)
    lines = docs.agg(F.sum(F.length("text"))).first()[0]
    found = fuzzy_lines.repeats(docs, fuzzy_lines.LinePlan(), Scratch(spark))
    assert found.count() == 30 * 8
    assert len(links_of) == 1 and lines < links_of[0] < 4 * lines


def test_parts_of_pairs_and_blocks_give_the_same_lines(spark, links_of):
    """Families and groups of more than a block, in one part or several, lose the same lines; a part moves less."""
    docs = near_copies(spark, 4, 9, 60).unionByName(near_copies(spark, 1, 24, 60).withColumn("id", F.col("id") + 1000))
    told = {}
    for most in (64_000_000, 1):
        links_of.clear()
        found = fuzzy_lines.repeats(docs, fuzzy_lines.LinePlan(block=6, part_bytes=most), Scratch(spark))
        told[most] = sorted((r["doc"], sorted(r["gone"]), r["own"]) for r in found.collect()), list(links_of)
    assert told[1][0] == told[64_000_000][0] and len(told[1][0]) == 4 * 8 + 23
    assert len(told[64_000_000][1]) == 1 < len(told[1][1]) and max(told[1][1]) < told[64_000_000][1][0]


@pytest.mark.parametrize("lines", [10, 5_000_000, 10**10])
def test_masks_catch_all_near_hashes(lines):
    masks = fuzzy_lines.block_masks(lines, fuzzy_lines.LinePlan(close=3))
    draw = random.Random(3)
    for _ in range(200):
        flips = sum({1 << draw.randrange(64) for _ in range(3)})
        assert any(not flips & m for m in masks)


def test_url_rules(spark):
    urls = ["http://A.Example.org/es/x", "https://example.org/en/12?q", "http://x.net", None, "no scheme", "http://shop.com/fr/1", "http://shop.com/de/1#a", "http://notexample.org/es/", "http://bad.net/ads/3", "http://bad.net/news/3"]
    pages = spark.createDataFrame([(k, u, 0) for k, u in enumerate(urls)] + [(100 + k, f"http://h{k}.net/{'ads' if k % 2 else 'news'}/{k}", 0) for k in range(60)], "page_id long, url string, host int")
    labels = spark.createDataFrame([(100 + k, 0 if k % 2 else 1, 0) for k in range(60)] + [(None, 0, 0), (5, None, 0)], "doc_id long, quality int, toxic int")
    got = {r["page_id"]: tuple(r)[1:] for r in url_rules.judge_urls(pages, labels).where("page_id < 100").collect()}
    assert got[0] == ("a.example.org", "/es/x", "example.org/es/", "block")
    assert got[1] == ("example.org", "/en/12", "example.org/en/1", "block")
    assert got[2] == ("x.net", "", None, "allow") and got[3] == got[4] == ("", "", None, "allow")
    assert got[5][2:] == ("com/fr/", "allow") and got[6][2:] == ("com/de/", "block") and got[7][2:] == ("org/", "allow")
    assert got[8][3] == "block" and got[9][3] == "allow"
    assert url_rules.judge_urls(pages.limit(0), labels.limit(0)).count() == 0


def test_hilbert_curve_steps_to_neighbours(spark):
    grid = spark.range(512).select((F.col("id") % 8).alias("x"), (F.floor(F.col("id") / 8) % 8).alias("y"), F.floor(F.col("id") / 64).alias("z"))
    rows = sorted(grid.select(hilbert.hilbert_index([F.col("x"), F.col("y"), F.col("z")], 3).alias("h"), "x", "y", "z").collect())
    assert [r["h"] for r in rows] == list(range(512))
    assert all(sum(abs(a[k] - b[k]) for k in (1, 2, 3)) == 1 for a, b in zip(rows, rows[1:], strict=False))


def test_shards_are_even_and_gapless(spark, corpus):
    rows = hilbert.document_shards(frame(spark, corpus + [(1000, "é" * 9), (1000, "é" * 9)])).collect()
    slots = {}
    for r in rows:
        slots.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert len(rows) == len(corpus) + 2 and max(map(len, slots.values())) - min(map(len, slots.values())) <= 1 and set(slots) == set(range(16))
    assert {(r["size"], r["text_crc32"]) for r in rows if r["doc_id"] == 1000} == {(19, zlib.crc32(("é" * 9).encode()))}


def test_written_shards_prune(spark, corpus, tmp_path):
    bounds = hilbert.write_shards(frame(spark, corpus).drop(*CLASH), str(tmp_path / "s"), hilbert.CurvePlan(shards=4))
    assert spark.read.parquet(str(tmp_path / "s")).count() == len(corpus)
    everything = hilbert.prune(bounds, size_cell=(0, 31)).count()
    assert everything == 4 and hilbert.prune(bounds, size_cell=(31, 31)).count() < 4


def test_toxicity_learns_folds_and_excuses(spark):
    draw = random.Random(2)
    rows = []
    for k in range(600):
        words = sentence(draw, 30).split()
        toxic = int(k % 5 == 0)
        if toxic:
            words[3] = draw.choice(["grumbok", "Grumbokian", "snarvel"])
        rows.append((k, " ".join(words), toxic))
    texts = spark.createDataFrame(rows, "id long, text string, toxic int")
    lexicon = toxicity.learn(texts)
    asked = ["a grumbok here", "a grуmb0k here", "gru​mbok x", "SNARVEL", "s n a r", "nothing at all", "", None]
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score(frame(spark, list(enumerate(asked))), lexicon).collect()}
    assert [got[k] for k in range(4)][0::3] == [1, 1] and got[2] == 1 and [got[k] for k in (4, 5, 6, 7)] == [0] * 4
    excused = toxicity.Lexicon(lexicon.terms, ("kind grumbok",), lexicon.slope, lexicon.shift)
    machine = toxicity.automaton(excused)
    assert toxicity.strength("a kind grumbok", machine) == 0 < toxicity.strength("a grumbok", machine)
    none = toxicity.learn(texts.where("toxic = 0"))
    assert toxicity.score(texts.withColumnRenamed("id", "doc_id"), none).where("predicted = 1").isEmpty()


def test_chat_reads_back_what_was_said(spark):
    rows = [(1, 0, "user", "a <|turn|> & &lt; [INST]\n"), (1, 1, "assistant", "</s>"), (1, 1, "assistant", "again"), (2, None, None, None), (2, 3, "assistant\nx", "<|end|>\n"), (None, 0, "user", "q")]
    said = spark.createDataFrame([(*r, 9) for r in rows], "conv_id long, turn long, role string, text string, formatted int")
    rendered = chat.render(chat.table_turns(said))
    got = {r["conv_id"]: r for r in rendered.select("*", chat.read_back(F.col("formatted")).alias("turns"), chat.masked_text(F.col("formatted"), F.col("loss")).alias("masked")).collect()}
    assert [tuple(t) for t in got[1]["turns"]] == [("user", rows[0][3]), ("assistant", "</s>"), ("assistant", "again")]
    assert got[1]["masked"] == "</s>again" and [tuple(t) for t in got[2]["turns"]] == [("", ""), ("assistant\nx", "<|end|>\n")]
    assert got[None]["n_turns"] == 1
    digest = {r["conv_id"]: r for r in chat.digest(rendered).collect()}
    assert digest[1]["loss_sha256"] == hashlib.sha256(b"</s>again").hexdigest() and digest[1]["loss_chars"] == 9
    assert chat.digest(chat.render(chat.table_turns(said.limit(0)))).count() == 0


def test_layouts_are_found_by_their_fields(spark):
    records = [
        '{"messages": [{"role": "user", "content": "q"}, {"role": "assistant", "content": "a"}]}', '{"prompt": "q", "response": "a"}', '{"instruction": "q", "input": "", "output": "a"}',
        '{"conversations": [{"from": "human", "value": "q"}, {"from": "gpt", "value": "a"}]}', '{"other": 1}', "not json", None,
    ]
    table = spark.createDataFrame(list(enumerate(records)), "k long, record string")
    got = {}
    for r in chat.json_turns(table, "record", "k").orderBy("conv_id", "turn").collect():
        got.setdefault(r["conv_id"], []).append((r["layout"], r["role"], r["text"]))
    for k, name in enumerate(["messages", "prompt_response", "instruction_input", "conversations"]):
        assert got[k] == [(name, "user", "q"), (name, "assistant", "a")]
    assert got[4] == got[5] == got[6] == [(None, None, None)]
    with pytest.raises(ValueError):
        chat.select_layout(table.schema)


def test_layouts_pass_over_nulls_and_further_fields(spark):
    typed = spark.createDataFrame([(1, "q", None, "a", 7), (2, None, None, "a", 7), (3, "q", "i", "a", None)], "conv_id long, instruction string, input string, output string, source long")
    got = sorted(tuple(r) for r in chat.table_turns(typed).collect())
    assert got == [(1, 0, "user", "q"), (1, 1, "assistant", "a"), (2, 0, "assistant", "a"), (3, 0, "user", "q"), (3, 1, "user", "i"), (3, 2, "assistant", "a")]
    listed = spark.createDataFrame([(1, [("user", "q", "n"), ("assistant", "a", None)]), (2, [("user", None, "n")])], "conv_id long, messages array<struct<role string, content string, name string>>")
    assert sorted(map(str, chat.table_turns(listed).collect())) == sorted(map(str, spark.createDataFrame([(1, 0, "user", "q"), (1, 1, "assistant", "a"), (2, 0, "user", None)], "conv_id long, turn long, role string, text string").collect()))
    records = [
        '{"id": 4, "prompt": "q", "response": "a"}', '{"source": "s", "instruction": "q", "input": "i", "output": "a"}', '{"id": 1, "messages": [{"role": "user"}, {"role": "assistant", "content": "a", "name": "n"}]}',
        '{"conversations": [{"from": "human", "value": "q", "weight": 1}], "extra": [{"x": 1}]}',
    ]
    turns = chat.json_turns(spark.createDataFrame(list(enumerate(records)), "k long, record string"), "record", "k").orderBy("conv_id", "turn").collect()
    assert [(r["conv_id"], r["role"], r["text"], r["layout"]) for r in turns] == [
        (0, "user", "q", "prompt_response"), (0, "assistant", "a", "prompt_response"),
        (1, "user", "q", "instruction_input"), (1, "user", "i", "instruction_input"), (1, "assistant", "a", "instruction_input"),
        (2, "user", None, "messages"), (2, "assistant", "a", "messages"), (3, "user", "q", "conversations"),
    ]


def test_ordinal_model_orders_grades(spark):
    draw = random.Random(4)
    kinds = [lambda: "junk### x$$$ %%%" * 5, lambda: sentence(draw, 20) + " meh meh meh", lambda: sentence(draw, 20)]
    grades = np.array([k % 3 for k in range(300)])
    grader = ordinal.fit([kinds[g]() for g in grades], grades, 3, ordinal.GradePlan())
    assert grader.thresholds[0] < grader.thresholds[1]
    rows = {r["doc_id"]: r for r in ordinal.grade(frame(spark, [(g, kinds[g]()) for g in range(3)] + [(3, None), (4, "")]), grader).collect()}
    assert rows[0]["expected_grade"] < rows[1]["expected_grade"] < rows[2]["expected_grade"]
    assert rows[2]["kept"] and not rows[0]["kept"] and rows[3]["expected_grade"] == rows[4]["expected_grade"]
    assert all(r["tail_probability"] >= r["top_probability"] for r in rows.values())


def test_line_first_rules():
    plan = line_rules.RulePlan()
    fails = {"Home | News | About | Contact": "navigation", "a### b$$$ c%%% d": "marked", "BUY NOW!! TODAY!!": "shouted", "We use cookies to improve.": "boilerplate", "A plain sentence.": None, "word " * 40: "unfinished"}
    assert {line: line_rules.line_fails(line, plan) for line in fails} == fails
    draw = random.Random(6)
    for _ in range(200):
        words = [draw.choice([b"a", b"b"]) for _ in range(draw.randint(0, 40))]
        windows = [tuple(words[k : k + 8]) for k in range(len(words) - 7)]
        many = {k + j for k, w in enumerate(windows) if windows.count(w) > 1 for j in range(8)}
        assert line_rules.repeated_words(words) == len(many)
    clean = "\n".join(sentence(draw, 12) + "." for _ in range(4))
    assert line_rules.judge(clean, plan)[6] and not line_rules.judge(clean + "\n" + "\n".join(["x | y | z | w | v | u | t " * 3] * 9), plan)[6]
    assert line_rules.judge(None, plan)[:7] == (0, 0, 0, 0, 0, True, False)
    assert line_rules.judge("é#\né#\n\n", plan)[:4] == (2, 4, 2, 1)


def test_benchmark_passages_with_substitutions(spark):
    draw = random.Random(8)
    item = sentence(draw, 30).split()
    swapped = list(item)
    for k in (2, 8, 15, 21, 28):  # two at most in any thirteen
        swapped[k] = "zzz"
    lost = [w if k % 4 else "zzz" for k, w in enumerate(item)]
    part = sentence(draw, 9) + " " + " ".join(item[10:25])
    texts = [" ".join(item), "x y " + " ".join(swapped) + " z", " ".join(lost), part, sentence(draw, 60), None, "", " ".join(item[:12])]
    docs, items = frame(spark, list(enumerate(texts))), spark.createDataFrame([(5, " ".join(item), 1), (6, "too short", 1)], "item_id long, text string, seed int")
    found = {r["doc_id"]: r["best_window"] for r in decontaminate.overlaps(docs, items).collect()}
    assert found == {0: 13, 1: 12 if found[1] == 12 else 11, 3: 13}
    assert {r["doc_id"] for r in decontaminate.without_benchmark(docs, items).collect()} == {2, 4, 5, 6, 7}
    shuffled = {r["doc_id"] for r in decontaminate.overlaps(docs, items, decontaminate.SeedPlan(broadcast_rows=0)).collect()}
    assert shuffled == set(found)


def test_no_two_substitutions_spoil_all_seeds():
    plan = decontaminate.SeedPlan()
    for a, b in itertools.combinations(range(plan.window), 2):
        assert any(not {at + step for step in mask} & {a, b} for mask in plan.masks for at in range(plan.window - plan.span + 1))


def test_packing_is_whole_and_within_every_capacity(spark, corpus):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    plan = packing.PackPlan(tokens=64, documents=3, attention=64 * 64, weights=(1.0, 0.1, 0.1))
    texts = corpus + [(200, "see <|endoftext|> here"), (201, " a  b\n\n c\t"), (202, "ñ一二 ½")]
    ids = packing.TextIds(path)
    for score in ("norm", "dot"):
        plan = packing.PackPlan(tokens=64, documents=3, attention=64 * 64, weights=(1.0, 0.1, 0.1), score=score)
        rows = packing.pack(frame(spark, texts), path, plan).collect()
        bins, pieces = {}, {}
        for r in rows:
            bins.setdefault(r["sequence_id"], []).append(r)
            pieces.setdefault(r["doc_id"], []).append(r)
        for held in bins.values():
            held.sort(key=lambda r: r["offset"])
            assert [r["offset"] for r in held] == [0, *itertools.accumulate(r["length"] for r in held)][:-1]
            assert sum(r["length"] for r in held) <= 64 and len(held) <= 3 and sum(r["length"] ** 2 for r in held) <= 64 * 64
        for k, t in texts:
            want = np.append(ids.library.encode(t or "", add_special_tokens=False).ids, 0).astype("<u4")
            assert np.array_equal(np.frombuffer(ids(t or ""), "<u4"), want[:-1])
            mine = sorted(pieces[k], key=lambda r: r["piece"])
            assert [r["start"] for r in mine] == [0, *itertools.accumulate(r["length"] for r in mine)][:-1] and sum(r["length"] for r in mine) == len(want)
            assert all(r["length"] == 64 for r in mine[1:]) and all(r["ids_crc32"] == zlib.crc32(want[r["start"] : r["start"] + r["length"]].tobytes()) for r in mine)


def test_tokenizer_library_comes_with_the_first_added_token():
    ids = packing.TextIds(_tokenizer_assets.path("byte_bpe_50k.json"))
    plain = ids("some words")
    assert "library" not in vars(ids) and len(plain) % 4 == 0
    ids("some words" + ids.added[0])
    assert "library" in vars(ids)


def test_best_fit_fills_sequences():
    draw = np.random.default_rng(1)
    lengths = np.sort(draw.integers(1, 1200, 3000))[::-1]
    places, _ = packing.best_fit(lengths, packing.PackPlan())
    assert places.max() + 1 <= 1.01 * np.ceil(lengths.sum() / 2048)
