"""Quality by ordinal regression: a cumulative-link model on hashed text, one weight vector and ordered thresholds.

P(grade > k) = logistic(s - t[k]) with t rising in k, where s is the mean weight of a text's chunks; each chunk has the
weights of its hashed word and of its hashed shape. Expected grade and tail probability select documents.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, only, pieces

_LETTERS = re.compile(r"[^\W\d_]+")
_DIGITS = re.compile(r"\d+")


@dataclass(frozen=True)
class GradePlan:
    """buckets: hashed weights. sample_rows: about the most labelled texts that are learned from, chosen by a hash of the id.
    steps, rate, decay: of the fit. keep: least probability of a grade of 1 or more with which a document is kept.
    """

    buckets: int = 1 << 14
    sample_rows: int = 8_000
    steps: int = 150
    rate: float = 0.3
    decay: float = 1e-4
    keep: float = 0.4


@dataclass(frozen=True)
class Grader:
    weights: np.ndarray
    thresholds: np.ndarray


def shape(chunk: str) -> str:
    """A chunk with its runs of letters as A, Aa or a, and its runs of digits as 0."""
    lettered = _LETTERS.sub(lambda m: "A" if m[0].isupper() and len(m[0]) > 1 else "Aa" if m[0][0].isupper() else "a", chunk)
    return _DIGITS.sub("0", lettered)


def chunk_buckets(chunk: str, buckets: int) -> tuple[int, int]:
    return xxhash.xxh3_64_intdigest("w" + chunk.lower()) % buckets, xxhash.xxh3_64_intdigest("s" + shape(chunk)[:16]) % buckets


class BucketSums(dict):
    """For chunks as they come, `of` their two buckets; it forgets all when full."""

    def __init__(self, buckets: int, of) -> None:
        self.buckets, self.of = buckets, of

    def __missing__(self, chunk: str):
        if len(self) > 300_000:
            self.clear()
        self[chunk] = value = self.of(*chunk_buckets(chunk, self.buckets))
        return value


def tails(scores: np.ndarray, thresholds: np.ndarray) -> np.ndarray:
    """P(grade > k) for each text and k."""
    return 1 / (1 + np.exp(-np.clip(scores[:, None] - thresholds, -30, 30)))


def fit(texts: list[str], grades: np.ndarray, levels: int, plan: GradePlan) -> Grader:
    """Weights and thresholds of most likelihood, by Adam on all texts at once; the gaps of thresholds are exponentials, so they stay ordered."""
    known = BucketSums(plan.buckets, lambda w, s: (w, s))
    rows, cols, vals = [], [], []
    for k, text in enumerate(texts):
        chunks = text.split()
        if chunks:
            at, n = np.unique(np.array([known[c] for c in chunks]).ravel(), return_counts=True)
            rows.append(np.full(len(at), k, np.int32)), cols.append(at.astype(np.int32)), vals.append(n / len(chunks))
    row, col, val = (np.concatenate(x) if x else np.empty(0, t) for x, t in ((rows, np.int32), (cols, np.int32), (vals, float)))
    n, w = len(texts), np.zeros(plan.buckets)
    share = np.array([np.mean(grades > k) if n else 0.5 for k in range(levels - 1)]).clip(0.01, 0.99)
    edges = np.log((1 - share) / share)
    free = np.r_[edges[0], np.log(np.maximum(np.diff(edges), 0.05))]
    one = np.zeros(plan.buckets + levels - 1)
    two = one.copy()
    for step in range(1, plan.steps + 1):
        gaps = np.exp(free[1:])
        t = free[0] + np.r_[0, gaps.cumsum()]
        scores = np.bincount(row, val * w[col], n)
        p = tails(scores, t)
        bounded = np.c_[np.ones(n), p, np.zeros(n)]
        chance = np.maximum(bounded[np.arange(n), grades] - bounded[np.arange(n), grades + 1], 1e-9)
        slope = np.c_[np.zeros(n), p * (1 - p), np.zeros(n)]
        above, below = slope[np.arange(n), grades], slope[np.arange(n), grades + 1]
        by_score = -(above - below) / chance / max(n, 1)
        by_t = np.zeros(levels - 1)
        np.add.at(by_t, np.maximum(grades - 1, 0), np.where(grades > 0, above / chance, 0) / max(n, 1))
        np.add.at(by_t, np.minimum(grades, levels - 2), np.where(grades < levels - 1, -below / chance, 0) / max(n, 1))
        by_free = np.r_[by_t.sum(), [by_t[k:].sum() * gaps[k - 1] for k in range(1, levels - 1)]]
        gradient = np.r_[np.bincount(col, val * by_score[row], plan.buckets) + plan.decay * w / plan.buckets, by_free]
        one = 0.9 * one + 0.1 * gradient
        two = 0.999 * two + 0.001 * gradient**2
        move = plan.rate * (one / (1 - 0.9**step)) / (np.sqrt(two / (1 - 0.999**step)) + 1e-8)
        w -= move[: plan.buckets]
        free -= move[plan.buckets :]
    return Grader(w, free[0] + np.r_[0, np.exp(free[1:]).cumsum()])


def fitter(levels: int, plan: GradePlan):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches), ignore_index=True).sort_values("id", kind="stable")  # a bounded sample
        made = fit([t or "" for t in rows["text"]], rows["grade"].to_numpy(np.int64), levels, plan)
        yield pd.DataFrame({"weights": [made.weights], "thresholds": [made.thresholds]})

    return run


def held_out(id) -> Column:
    """Rows whose labels are never learned from: every third by the checksum of the id."""
    return F.crc32(id.cast("string").cast("binary")) % 3 == 1


def learn(docs: DataFrame, labels: DataFrame, plan: GradePlan = GradePlan()) -> Grader:
    """A grader from documents and labels (doc_id, quality, toxic): grade 0 for poor quality, 1 for good quality in a toxic
    text, 2 for good quality in another. The sample is fitted in one task, whose size plan.sample_rows bounds.

    Labels that are held out, and those with a null id or quality, teach nothing; a null toxic counts as 0. Without labelled rows every document is kept.
    """
    graded = labels.select(labels["doc_id"].alias("id"), (labels["quality"] * (2 - F.coalesce(labels["toxic"], F.lit(0)))).cast("int").alias("grade")).where("id is not null and grade between 0 and 2").where(~held_out(F.col("id")))
    n = graded.count()
    share = min(1.0, plan.sample_rows / n) if n else 1.0
    drawn = graded.where(F.pmod(F.xxhash64(F.lit("draw"), "id"), F.lit(1_000_000)) < math.ceil(share * 1_000_000))
    texts = only(docs, doc_id="doc_id", text="text")
    sample = Scratch(docs.sparkSession).save(texts.join(drawn, texts["doc_id"] == drawn["id"]).select("id", "text", "grade"))
    if not n or sample.isEmpty():
        return Grader(np.zeros(plan.buckets), np.array([-9.0, -8.0]))
    row = sample.repartition(1).mapInPandas(fitter(3, plan), "weights array<double>, thresholds array<double>").first()
    return Grader(np.array(row["weights"]), np.array(row["thresholds"]))


def grade_scorer(grader: Grader, plan: GradePlan):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        weights = grader.weights.tolist()
        known = BucketSums(plan.buckets, lambda w, s: weights[w] + weights[s])
        for batch in pieces(batches):
            scores = np.zeros(len(batch))
            for k, text in enumerate(batch["text"]):
                chunks = text.split() if text else []
                if chunks:
                    scores[k] = sum(map(known.__getitem__, chunks)) / len(chunks)
            p = tails(scores, grader.thresholds)
            yield pd.DataFrame({"id": batch["id"].astype("Int64"), "expected_grade": p.sum(axis=1), "tail_probability": p[:, 0], "top_probability": p[:, -1]})

    return run


def grade(docs: DataFrame, grader: Grader, plan: GradePlan = GradePlan(), id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, expected_grade (0 to 2), tail_probability (of 1 or more), top_probability (of 2), kept: one row per row of docs.

    Null, empty and blank texts score 0 before the thresholds. Null and repeated ids are graded like any other; columns
    other than id and text are not read.
    """
    rows = only(docs, id=id, text=text).withColumn("id", F.col("id").cast("long"))
    graded = rows.mapInPandas(grade_scorer(grader, plan), "id long, expected_grade double, tail_probability double, top_probability double")
    return graded.select(F.col("id").alias("doc_id"), "expected_grade", "tail_probability", "top_probability", (F.col("tail_probability") >= plan.keep).alias("kept"))
