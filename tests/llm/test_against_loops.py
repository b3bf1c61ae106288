"""Operators and their queries against plain loops over the given documents, or over tables with planted cases."""

import itertools
import math
import random
import zlib
from collections import Counter

import duckdb
import numpy as np
from edgemine import _tokenizer_assets
import pytest
import xxhash
from edgemine.llm import decontaminate, fuzzy_lines, hilbert, line_rules, minhash, ordinal, packing, queries, toxicity, url_rules
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def texts(spark):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}


def joined_components(n, links):
    root = list(range(n))

    def of(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = of(a), of(b)
        root[max(a, b)] = min(a, b)
    return [of(x) for x in range(n)]


def similar_lines(lines, least=90):
    """Pairs of distinct lines of edit similarity 0.90 or more, by distances alone: no hash decides which pairs are looked at."""
    order = sorted(range(len(lines)), key=lambda k: len(lines[k]))
    bags = [Counter(line) for line in lines]
    for at, i in enumerate(order):
        for j in order[at + 1 :]:
            long = len(lines[j])
            most = long * (100 - least) // 100
            if long - len(lines[i]) > most:
                break
            # Characters that one line has more often than the other each cost an edit at least.
            if sum((bags[j] - bags[i]).values()) <= most and fuzzy_lines.edit_distance(lines[i], lines[j]) <= most:
                yield i, j


def test_lines_that_edit_distance_alone_calls_similar_are_found(spark, texts):
    plan = fuzzy_lines.LinePlan()
    places = {}
    for doc in sorted(texts):
        for k, line in enumerate(fuzzy_lines.folded_lines(texts[doc] or "")):
            if len(line) >= plan.least_chars:
                places.setdefault(line.decode(), []).append((doc, k))
    lines = list(places)
    first = [min(places[line]) for line in lines]
    pairs = list(similar_lines(lines))
    root = joined_components(len(lines), pairs)
    got = {r["doc_id"]: {int(k) for k in r["dropped_lines"].split(",") if k} for r in queries.op7_fuzzy_line_dedup(spark, SF).collect()}
    gone = lambda at: at[1] in got[at[0]]
    assert all(gone(at) for line in lines for at in places[line] if at != min(places[line]))
    heads = {min(first[k] for k in members) for members in _groups(root).values()}
    lost = [k for k in range(len(lines)) if first[k] not in heads]
    seen = [k for k in lost if gone(first[k])]
    assert len(pairs) >= 20 and len(seen) >= 0.95 * len(lost)
    assert not any(gone(at) for at in heads)


def _groups(root):
    held = {}
    for k, r in enumerate(root):
        held.setdefault(r, []).append(k)
    return held


def test_changed_characters_of_short_and_long_lines(spark):
    """One character in each of some thousand lines of the documents changed: nine in ten of the pairs are joined, at every length."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("text").where("text is not null").collect()
    draw = random.Random(5)
    lines = sorted({line.decode() for r in docs for line in fuzzy_lines.folded_lines(r["text"]) if 25 <= len(line) <= 600})
    draw.shuffle(lines)
    rows, sizes = [], []
    for k, line in enumerate(lines[:2500]):
        at = draw.randrange(len(line))
        other = line[:at] + draw.choice("abcdefgh") + line[at + 1 :]
        rows += [(2 * k, line), (2 * k + 1, other)]
        sizes.append(len(line))
    made = fuzzy_lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"))
    gone = {r["doc_id"] for r in made.where(F.size("dropped") > 0).select("doc_id").collect()}
    for low, high in ((25, 60), (60, 120), (120, 300), (300, 601)):
        own = [k for k, n in enumerate(sizes) if low <= n < high]
        assert sum(2 * k + 1 in gone or 2 * k in gone for k in own) >= 0.9 * len(own), (low, high)


def test_toxicity_scores_are_those_of_a_search_word_by_word(spark, texts):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    lexicon = toxicity.learn_from_tables(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    got = {r["doc_id"]: r for r in queries.op4_toxicity_lexicon(spark, SF).collect()}
    assert set(got[next(iter(got))].asDict()) >= {"doc_id", "held_out", "score", "predicted"}
    for doc, text in texts.items():
        words = toxicity.folded_words(text) if text else []
        said = " " + " ".join(words) + " "
        hidden = [(m, m + len(p) + 2) for p in lexicon.excuses for m in range(len(said)) if said.startswith(f" {p} ", m)]
        total = 0.0
        for m in range(len(said)):
            here = [w for t, w in lexicon.terms if said.startswith(t, m) and not any(a <= m and m + len(t) <= b for a, b in hidden)]
            total += max(here, default=0.0)
        x = total / (1 + math.log1p(len(words) / 100)) if words else 0.0
        score = 1 / (1 + math.exp(-max(-30, min(30, lexicon.slope * x + lexicon.shift))))
        assert got[doc]["score"] == pytest.approx(score, abs=1e-9) and got[doc]["predicted"] == int(score >= 0.7)
        assert got[doc]["held_out"] == (zlib.crc32(str(doc).encode()) % 3 == 1)


def test_grades_are_those_of_plain_sums_and_hold_on_held_out_labels(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    grader, plan = ordinal.learn(docs, labels), ordinal.GradePlan()
    got = {r["doc_id"]: r for r in ordinal.grade(docs, grader).collect()}
    for r in docs.select("doc_id", "text").limit(60).collect():
        chunks = (r["text"] or "").split()
        s = np.mean([grader.weights[a] + grader.weights[b] for a, b in (ordinal.chunk_buckets(c, plan.buckets) for c in chunks)]) if chunks else 0.0
        tail = [1 / (1 + math.exp(-max(-30, min(30, s - t)))) for t in grader.thresholds]
        assert got[r["doc_id"]]["expected_grade"] == pytest.approx(sum(tail), abs=1e-6) and got[r["doc_id"]]["tail_probability"] == pytest.approx(tail[0], abs=1e-6)
    told = [(r["doc_id"], r["quality"]) for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1 and r["doc_id"] in got]
    assert len(told) >= 100 and sum(got[k]["kept"] == (q == 1) for k, q in told) >= 0.93 * len(told)
    odd = spark.createDataFrame([(0, None, None), (None, 1, 0), (1, 1, None)], "doc_id long, quality int, toxic int")
    assert ordinal.learn(docs, odd).weights.shape == (plan.buckets,)
    assert ordinal.grade(docs, ordinal.learn(docs, labels.limit(0))).where("not kept").isEmpty()


def loop_best_fit(lengths, plan):
    full, bins, placed = (plan.tokens, plan.documents, plan.attention), [], []
    for n in lengths:
        need = (n, 1, n * n)
        best, which = None, None
        for k, room in enumerate(bins):
            if all(r >= x for r, x in zip(room, need, strict=True)):
                if plan.score == "norm":
                    score = -sum(w * ((r - x) / f) ** 2 for w, r, x, f in zip(plan.weights, room, need, full, strict=True))
                else:
                    score = sum(w * (x / f) * (r / f) for w, r, x, f in zip(plan.weights, room, need, full, strict=True))
                if best is None or score > best + 1e-15:
                    best, which = score, k
        if which is None:
            which = len(bins)
            bins.append(full)
        bins[which] = tuple(r - x for r, x in zip(bins[which], need, strict=True))
        placed.append(which)
    return placed, bins


@pytest.mark.parametrize("plan", [packing.PackPlan(), packing.PackPlan(score="dot"), packing.PackPlan(tokens=512, documents=3, attention=512 * 512)])
def test_best_fit_is_that_of_a_plain_loop(plan):
    draw = np.random.default_rng(3)
    lengths = np.sort(draw.integers(1, plan.tokens, 600))[::-1]
    places, _ = packing.best_fit(lengths, plan)
    _, bins = loop_best_fit(lengths.tolist(), plan)
    room = np.zeros(places.max() + 1)
    np.add.at(room, places, lengths)
    assert places.max() + 1 == len(bins) and sorted(room.tolist()) == sorted(plan.tokens - b[0] for b in bins)


def test_every_residual_decides():
    weighed, plain = packing.PackPlan(), packing.PackPlan(weights=(1.0, 0.0, 0.0))
    draw = np.random.default_rng(4)
    lengths = np.sort(draw.integers(1, 700, 3000))[::-1]
    a, b = packing.best_fit(lengths, weighed)[0], packing.best_fit(lengths, plain)[0]
    assert (a != b).any() and a.max() + 1 <= 1.01 * np.ceil(lengths.sum() / 2048)


def test_packing_query_fills_what_the_bound_asks(spark):
    rows = queries.op10_vector_best_fit(spark, "/root/testdata/sf0.01").collect()
    held = {}
    for r in rows:
        held.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in held.values():
        own.sort()
        assert [o for o, _ in own] == [0, *itertools.accumulate(n for _, n in own)][:-1] and sum(n for _, n in own) <= 2048
    assert len(held) <= 1.01 * math.ceil(sum(r["length"] for r in rows) / 2048)
    again = {(r["doc_id"], r["piece"], r["length"]) for r in rows}
    assert len(again) == len(rows)


def test_mined_rules_block_what_they_should(spark):
    """Planted: a third of the hosts that hold one word, of the paths that hold another, and pairs of both, are bad."""
    draw = random.Random(7)
    pages, labels = [], []
    for k in range(4000):
        host = draw.choice(["spam", "fine", "news", "shop"]) + f".h{draw.randrange(40)}.net"
        path = "/".join(["", draw.choice(["ads", "text", "win", "post"]), draw.choice(["a", "b", "c"]), str(k)])
        bad = (host.startswith("spam") and "/ads/" in path) or ("/win/" in path and "/c/" in path and host.startswith("shop"))
        pages.append((k, f"http://{host}{path}", "x"))
        if k % 2 or k % 3:
            labels.append((k, int(not bad if draw.random() < 0.97 else bad), 0))
    p, l = spark.createDataFrame(pages, "page_id long, url string, html string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = {r["page_id"]: r.asDict() for r in url_rules.judge_urls(p, l).collect()}
    con = duckdb.connect()
    con.register("pages", p.toPandas())
    con.register("labels", l.toPandas())
    want = {r[0]: r for r in con.execute(queries.OP2_SQL).fetchall()}
    assert {k: (r["host"], r["path"], r["rule"], r["verdict"]) for k, r in got.items()} == {k: tuple(r[1:]) for k, r in want.items()}
    held = [k for k in range(4000) if not (k % 2 or k % 3)]
    truth = {k for k in held for u in [pages[k][1]] if (u.startswith("http://spam") and "/ads/" in u) or ("/win/c/" in u and u.startswith("http://shop"))}
    blocked = {k for k in held if got[k]["verdict"] == "block"}
    assert truth and blocked == truth
    twice = url_rules.judge_urls(p.unionByName(p), l.unionByName(l))
    assert {(r["page_id"], r["verdict"]) for r in twice.collect()} == {(k, r["verdict"]) for k, r in got.items()} and twice.count() == 8000


def test_common_lines_are_those_after_many_others(spark):
    draw = random.Random(9)
    word = lambda: "".join(draw.choice("abcdefg") for _ in range(6))
    rows = [(k, f"{word()} {word()}.\nShare this page.\n{word()} {word()} {word()}.") for k in range(60)]
    copy = "One line.\nA line of many copies.\nAnother line."
    rows += [(100 + k, copy) for k in range(200)] + [(400, None), (401, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    plan = line_rules.RulePlan()
    common = line_rules.common_lines(docs, plan)
    assert common == {xxhash.xxh64_intdigest(b"Share this page.", 42): xxhash.xxh64_intdigest(b"Share this page.", line_rules.SECOND)}
    got = {r["doc_id"]: r for r in line_rules.line_first(docs, plan).collect()}
    assert all(got[k]["lines_removed"] == 1 and "Share" not in got[k]["clean_text"] for k in range(60))
    assert all(got[100 + k]["lines_removed"] == 0 for k in range(200)) and got[400]["clean_text"] is None
    assert line_rules.line_first(docs.limit(0)).count() == 0


def test_shards_keep_repeated_rows_and_clashing_columns(spark, tmp_path):
    rows = [(k % 7, "text " * (k % 5), "en", "s", k, k) for k in range(50)] + [(None, None, None, None, 0, 0)] * 2
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, shard long, slot long")
    hilbert.write_shards(docs, str(tmp_path / "w"), hilbert.CurvePlan(shards=4))
    back = spark.read.parquet(str(tmp_path / "w"))
    assert sorted(map(str, back.select(*docs.columns).collect())) == sorted(map(str, docs.collect()))
    assert {r["shard_of_row"]: r["n"] for r in back.groupBy("shard_of_row").agg(F.count("*").alias("n")).collect()} == {k: 13 for k in range(4)}


@pytest.mark.parametrize("copies", [1, 3])
def test_repeated_rows_and_long_texts(spark, copies):
    draw = random.Random(11)
    word = lambda: "".join(draw.choice("abcdefghij") for _ in range(5))
    long = " ".join(word() for _ in range(20_001))
    rows = [(1, long), (2, long + " end"), (3, "x " * 2000), (4, "short text of some words here"), (5, None)] * copies
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    near = {(r["doc_id"], r["component_id"]) for r in minhash.near_duplicates(docs).collect()}
    assert near == {(1, 1), (2, 1), (3, 3), (4, 4), (5, 5)} and minhash.near_duplicates(docs).count() == 5 * copies
    cut = fuzzy_lines.dedup_lines(docs).collect()
    assert len(cut) == 5 * copies and all(r["dropped"] == ([0] if r["doc_id"] == 2 else []) for r in cut)
    assert line_rules.line_first(docs).count() == 5 * copies
    items = spark.createDataFrame([(7, "x " * 40), (8, " ".join(long.split()[15_000:15_030]))], "item_id long, text string")
    found = {(r["doc_id"], r["item_id"]) for r in decontaminate.overlaps(docs, items).collect()}
    assert found == {(1, 8), (2, 8), (3, 7)}
    packed = packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json")).collect()
    assert len({r["sequence_id"] for r in packed}) >= 2 and sum(r["length"] == 1 for r in packed if r["doc_id"] == 5) == copies


def test_lines_of_rows_with_one_id_and_two_texts(spark):
    a, b = "the first line of some row here\nand the second line of it", "another text under that very id\nthe first line of some row here"
    rows = [(1, a), (1, b), (2, "the first line of some row here\nalone in the second document")]
    got = sorted((r["doc_id"], r["text"]) for r in fuzzy_lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert (1, a) in got and (2, "alone in the second document") in got and len(got) == 3


def test_chat_query_holds_the_forged_conversation(spark):
    rows = {r["conv_id"]: r for r in queries.op5_chat_format(spark, SF).collect()}
    assert rows[-7]["n_turns"] == 2 and rows[-7]["loss_chars"] == len("</s>[INST] ok [/INST]")
