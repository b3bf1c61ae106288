"""run() against the stages worked out by plain loops."""

import itertools
import random

import pytest
from edgemine.llm import fuzzy_lines, minhash, toxicity

corpus_pipeline = pytest.importorskip("corpus_pipeline")
WORDS = [a + b for a in ("ka", "lo", "mi", "ru", "ten", "sol", "var") for b in ("an", "el", "is", "or", "um", "ax", "ite")]


def shingles(text):
    w = minhash.words_of(text or "")
    return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()


def test_stages_do_what_plain_loops_do(spark, tmp_path):
    draw = random.Random(9)
    said = lambda n: " ".join(draw.choice(WORDS) for _ in range(n))
    item = said(30)
    shared = said(60)
    texts = [said(40) + "\n" + said(25) for _ in range(90)]
    for k in range(0, 90, 6):
        texts[k] += " grumbok " + said(5)
    texts[1] += "\n" + shared
    texts[2] += "\n" + shared
    texts[7] = texts[8]
    near = texts[9].replace("\n", " ").split()
    near[5] = "zzz"
    texts[10] = " ".join(near)
    texts[11] += "\n" + item
    texts[13], texts[14], texts[15] = None, "", "tiny"
    rows = [(k, t, "en", "s", 0 if t is None else len(t)) for k, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(k, 1, int(k % 6 == 0)) for k in range(90)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(0, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")

    docs, seen = spark.read.parquet(f"{tmp_path}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, str(tmp_path))
        seen[name] = docs.collect()
        docs = spark.createDataFrame(seen[name], docs.schema)

    assert {r["doc_id"] for r in seen["toxicity"]} == {k for k in range(90) if k % 6}
    plan = fuzzy_lines.LinePlan()
    lines = [(k, n, line) for k in range(90) if k % 6 and texts[k] for n, line in enumerate(fuzzy_lines.folded_lines(texts[k])) if len(line) >= plan.least_chars]
    sims = fuzzy_lines.simhashes([x[2] for x in lines])
    first = list(range(len(lines)))
    for i, j in itertools.combinations(range(len(lines)), 2):
        same = lines[i][2] == lines[j][2] or ((int(sims[i]) ^ int(sims[j])) & (2**64 - 1)).bit_count() <= 3 and fuzzy_lines.alike(lines[i][2].decode(), lines[j][2].decode(), plan)
        if same:
            first = [min(first[i], first[j]) if f in (first[i], first[j]) else f for f in first]
    gone = {(k, n) for x, (k, n, _) in enumerate(lines) if first[x] != x}
    want = {}
    for k in range(90):
        if k % 6:
            left = None if texts[k] is None else [x for n, x in enumerate(texts[k].split("\n")) if (k, n) not in gone]
            if left is None or left:
                want[k] = None if left is None else "\n".join(left)
    got = {r["doc_id"]: r for r in seen["line_dedup"]}
    assert {k: r["text"] for k, r in got.items()} == want and all(r["n_chars"] == len(r["text"] or "") for r in got.values())
    assert shared in want[1] and shared not in want[2] and 8 not in want
    sets = {k: shingles(t) for k, t in want.items()}
    root = {k: k for k in want}
    for a, b in itertools.combinations(sorted(want), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            root = {k: min(root[a], root[b]) if r in (root[a], root[b]) else r for k, r in root.items()}
    kept = {k for k in want if root[k] == k}
    assert {r["doc_id"] for r in seen["near_dedup"]} == kept and 10 not in kept
    assert {r["doc_id"] for r in seen["decontamination"]} == kept - {11}
    packed = seen["packing"]
    assert {r["doc_id"] for r in packed} == kept - {11}
    key = lambda r: (r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])
    assert sorted(map(key, corpus_pipeline.run(spark, str(tmp_path)).collect())) == sorted(map(key, packed))
    assert toxicity.LexiconPlan().threshold == 0.7


def test_no_husk_of_a_copy_is_left(spark):
    draw = random.Random(10)
    said = lambda n: " ".join(draw.choice(WORDS) for _ in range(n))
    a, b, short = said(30), said(40), "ka lo"
    texts = [f"{a}\n{short}\n\n{b}\n", f"{a}\n{short}\n\n{b}\n", f"{a}\n\n{b}\nmi ru", short, "", None, f"{a}\n{said(30)}"]
    docs = spark.createDataFrame([(k, t, 0 if t is None else len(t)) for k, t in enumerate(texts)], "doc_id long, text string, n_chars long")
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.drop_repeated_lines(spark, docs, "").collect()}
    assert got == {0: texts[0], 2: "\nmi ru", 3: short, 4: "", 5: None, 6: texts[6].split("\n")[1]}
