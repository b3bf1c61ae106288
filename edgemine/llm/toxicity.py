"""Toxicity by a weighted lexicon, matched with an Aho-Corasick automaton after folding.

Folding undoes homoglyphs and digit substitutions. The lexicon's terms are word beginnings and whole words, weighted by
log odds in labelled texts; phrases that excuse a term hide the hits inside them. The hits of a text, weighted and
normalised by its length, become a score by a logistic curve.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import ahocorasick
import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, only, small_batches

#: Letters that look like Latin ones, and signs written in their place.
HOMOGLYPHS = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ј": "j", "ѕ": "s", "ԁ": "d", "һ": "h", "ո": "n", "т": "t", "м": "m", "к": "k", "в": "b", "н": "h",
    "α": "a", "ο": "o", "ρ": "p", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "τ": "t", "υ": "u", "χ": "x", "ı": "i", "ɡ": "g", "ӏ": "l", "ⅼ": "l",
    "0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g",
}
#: Signs that stand for letters only inside a word.
INNER_SIGNS = {"@": "a", "$": "s", "!": "i", "|": "l", "€": "e", "£": "l"}
_INVISIBLE = "­​‌‍⁠﻿"
_FOLD = {ord(k): v for k, v in HOMOGLYPHS.items()} | {ord(c): None for c in _INVISIBLE} | {0xFF00 + k: chr(0x20 + k).lower() for k in range(0x21, 0x5F)}
_INNER = re.compile(r"(?<=[^\W_])[" + re.escape("".join(INNER_SIGNS)) + r"]+(?=[^\W_])")
_WORD = re.compile(r"[^\W_]+")


@dataclass(frozen=True)
class LexiconPlan:
    """sample_rows: about the most labelled texts that are learned from, chosen by a hash of the id. least_texts: toxic
    texts that hold a term. least_weight: log odds of a term. prefixes: lengths of word beginnings. terms: the most
    terms. excuse_texts: other texts, and no toxic one, in which a phrase hides a term. threshold: score of a toxic text.
    """

    sample_rows: int = 15_000
    least_texts: int = 4
    least_weight: float = 2.5
    prefixes: tuple[int, ...] = (4, 5, 6, 7, 8)
    terms: int = 5_000
    excuse_texts: int = 3
    threshold: float = 0.7


@dataclass(frozen=True)
class Lexicon:
    """terms: folded terms with weights; one starts with a space, and ends with one if it is a whole word. excuses: folded
    phrases, between spaces. slope, shift: of the logistic curve.
    """

    terms: tuple[tuple[str, float], ...]
    excuses: tuple[str, ...] = ()
    slope: float = 1.0
    shift: float = 0.0


def folded_words(text: str) -> list[str]:
    """The words of a text as the lexicon knows them."""
    text = text.lower()
    if any(c in text for c in INNER_SIGNS):
        text = _INNER.sub(lambda m: "".join(INNER_SIGNS[c] for c in m[0]), text)
    return _WORD.findall(text.translate(_FOLD))


def automaton(lexicon: Lexicon) -> ahocorasick.Automaton:
    machine = ahocorasick.Automaton()
    for term, weight in lexicon.terms:
        machine.add_word(term, (len(term), weight))
    for phrase in lexicon.excuses:
        machine.add_word(f" {phrase} ", (len(phrase) + 2, None))
    machine.make_automaton()
    return machine


def strength(text: str | None, machine: ahocorasick.Automaton) -> float:
    """Weighted hits, normalised by length; 0 for a text without hits."""
    words = folded_words(text) if text else []
    if not words or not len(machine):
        return 0.0
    hits, hidden = [], []
    for stop, (length, weight) in machine.iter(" " + " ".join(words) + " "):
        if weight is None:
            hidden.append((stop - length + 1, stop))
        else:
            hits.append((stop - length + 1, stop, weight))
    if not hits:
        return 0.0
    best: dict[int, float] = {}  # of the terms that begin at a place the weightiest counts
    for start, stop, weight in hits:
        if not any(a <= start and stop <= b for a, b in hidden):
            best[start] = max(best.get(start, 0.0), weight)
    return sum(best.values()) / (1 + math.log1p(len(words) / 100))


def term_counter(plan: LexiconPlan):
    """Numbers of toxic and other texts by term, summed within each partition."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        counts: tuple[Counter, Counter] = (Counter(), Counter())

        def told() -> pd.DataFrame:
            terms = counts[0].keys() | counts[1].keys()
            made = pd.DataFrame([(t, counts[1][t], counts[0][t]) for t in terms], columns=["term", "toxic", "other"])
            counts[0].clear(), counts[1].clear()
            return made

        for batch in batches:
            for text, toxic in zip(batch["text"], batch["toxic"], strict=True):
                words = set(folded_words(text or ""))
                terms = {f" {w} " for w in words}
                for n in plan.prefixes:
                    terms |= {" " + w[:n] for w in words if len(w) >= n}
                counts[int(toxic)].update(terms)
            if len(counts[0]) + len(counts[1]) > 500_000:
                yield told()
        yield told()

    return run


def excuse_counter(lexicon: Lexicon):
    """Numbers of toxic and other texts by phrase of a term's word and one word beside it."""
    machine_terms = {t for t, _ in lexicon.terms}
    lengths = sorted({len(t) for t in machine_terms})

    def known(word: str) -> bool:
        whole = f" {word} "
        return any(whole[:n] in machine_terms for n in lengths)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for text, toxic in zip(batch["text"], batch["toxic"], strict=True):
                words = folded_words(text or "")
                near = set()
                for k, w in enumerate(words):
                    if known(w):
                        near |= {" ".join(words[k - 1 : k + 1])} if k else set()
                        near |= {" ".join(words[k : k + 2])} if k + 1 < len(words) else set()
                rows += [(p, int(toxic), 1 - int(toxic)) for p in near]
            yield pd.DataFrame(rows, columns=["term", "toxic", "other"])

    return run


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a regularised logistic curve, by Newton steps; the slope is not negative."""
    w = np.zeros(2)
    a = np.stack([x, np.ones_like(x)], axis=1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        gradient = a.T @ (p - y) + 0.1 * w * [1, 0]
        hessian = (a * (p * (1 - p))[:, None]).T @ a + np.diag([0.1, 1e-6])
        step = np.linalg.solve(hessian, gradient)
        w -= np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-6:
            break
    return max(float(w[0]), 0.0), float(w[1])


def learn(labelled: DataFrame, plan: LexiconPlan = LexiconPlan()) -> Lexicon:
    """A lexicon from rows (id, text, toxic 0 or 1). Only a sample of about plan.sample_rows rows is read more than once; the
    model is bounded by plan.terms. Without toxic rows the lexicon is empty and every score is below the threshold.
    """
    small_batches(labelled.sparkSession)
    n = labelled.count()
    share = min(1.0, plan.sample_rows / n) if n else 1.0
    sample = labelled.where(F.pmod(F.xxhash64(F.lit("sample"), "id"), F.lit(1_000_000)) < math.ceil(share * 1_000_000)).select("text", "toxic")
    classes = {r["toxic"]: r["n"] for r in sample.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    toxic, other = classes.get(1, 0), classes.get(0, 0)
    if not toxic:
        return Lexicon((), (), 1.0, -20.0)
    summed = sample.mapInPandas(term_counter(plan), "term string, toxic long, other long").groupBy("term").agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other"))
    odds = F.log((F.col("toxic") + 0.5) / (toxic + 1.0)) - F.log((F.col("other") + 0.5) / (other + 1.0))
    rows = summed.where(F.col("toxic") >= plan.least_texts).withColumn("weight", odds).where(F.col("weight") >= plan.least_weight).orderBy(F.desc("weight"), "term").limit(plan.terms).collect()
    weights = {r["term"]: r["weight"] for r in rows}
    terms = tuple((t, w) for t, w in sorted(weights.items()) if not any(weights.get(t[:k], -1.0) >= w for k in range(4, len(t))))
    bare = Lexicon(terms)
    phrases = sample.mapInPandas(excuse_counter(bare), "term string, toxic long, other long").groupBy("term").agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other"))
    excuses = phrases.where((F.col("toxic") == 0) & (F.col("other") >= plan.excuse_texts)).orderBy(F.desc("other"), "term").limit(plan.terms).collect()
    excused = Lexicon(terms, tuple(r["term"] for r in excuses))
    points = sample.mapInPandas(_measurer(excused), "x double, toxic int").toPandas()
    slope, shift = _logistic(points["x"].to_numpy(), points["toxic"].to_numpy(float))
    return Lexicon(excused.terms, excused.excuses, slope, shift)


def _measurer(lexicon: Lexicon):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        machine = automaton(lexicon)
        for batch in batches:
            yield pd.DataFrame({"x": [strength(t, machine) for t in batch["text"]], "toxic": batch["toxic"].astype("int32")})

    return run


def scorer(lexicon: Lexicon):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        machine = automaton(lexicon)
        for batch in batches:
            x = np.array([strength(t, machine) for t in batch["text"]])
            yield pd.DataFrame({"id": batch["id"].astype("Int64"), "score": 1 / (1 + np.exp(-np.clip(lexicon.slope * x + lexicon.shift, -30, 30)))})

    return run


def score(docs: DataFrame, lexicon: Lexicon, plan: LexiconPlan = LexiconPlan(), id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, score, predicted: one row per row of docs. Null and empty texts have no hits and get the lowest score.

    Null and repeated ids are scored like any other; columns other than id and text are not read.
    """
    rows = only(docs, id=id, text=text).withColumn("id", F.col("id").cast("long"))
    return rows.mapInPandas(scorer(lexicon), "id long, score double").select(F.col("id").alias("doc_id"), "score", (F.col("score") >= plan.threshold).cast("int").alias("predicted"))


def learn_from_tables(docs: DataFrame, labels: DataFrame, plan: LexiconPlan = LexiconPlan()) -> Lexicon:
    """The lexicon of documents and their labels; the sample is drawn from the labels, so other texts are not kept.

    Labels of ids whose crc32, as text, leaves 1 when divided by 3 are held out.
    """
    marks = only(labels, id="doc_id", toxic="toxic").where("id is not null and toxic is not null")
    marks = marks.where(F.crc32(F.col("id").cast("string").cast("binary")) % 3 != 1).withColumn("toxic", (F.col("toxic") > 0).cast("int"))
    n = marks.count()
    share = min(1.0, plan.sample_rows / n) if n else 1.0
    drawn = marks.where(F.pmod(F.xxhash64(F.lit("draw"), "id"), F.lit(1_000_000)) < math.ceil(share * 1_000_000))
    texts = only(docs, doc_id="doc_id", text="text")
    joined = Scratch(docs.sparkSession).save(texts.join(drawn, texts["doc_id"] == drawn["id"]).select("id", "text", "toxic"))
    return learn(joined, plan)


def score_column(text, lexicon: Lexicon):
    """The score of a text column, for filters that keep all columns of a table; nulls score as empty."""

    @F.pandas_udf("double")
    def scored(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        machine = automaton(lexicon)
        for batch in batches:
            x = np.array([strength(t, machine) for t in batch])
            yield pd.Series(1 / (1 + np.exp(-np.clip(lexicon.slope * x + lexicon.shift, -30, 30))))

    return scored(text)
