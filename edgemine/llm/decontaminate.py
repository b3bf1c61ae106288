"""Benchmark passages in documents, found by spaced seeds, with DataFrame functions only.

A seed hashes a few tokens of a short span and passes over the others, so a substituted token spoils only some seeds.
Seeds of the documents meet those of the benchmark in a hash join; around every hit the two texts are laid over each
other and compared token by token.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, bound, only, sent_if_small


@dataclass(frozen=True)
class SeedPlan:
    """masks: the token places a seed reads, of `span` tokens. window: tokens laid over each other of which `equal` are
    to be the same; of an item shorter than that, all its tokens and as many equal in proportion, rounded up.

    The two masks are chosen so that no two substitutions in thirteen tokens spoil all seeds in them: with the given
    window and equal, no overlap goes unseen with items of ten tokens or more. Items of eight or nine may be missed when
    a token is substituted, shorter ones have no seeds. broadcast_rows: the most benchmark seeds, or documents with hits, that are sent to every task; more of them are joined by
    a shuffle.
    """

    masks: tuple[tuple[int, ...], ...] = ((0, 1, 2, 3, 6, 7), (0, 1, 3, 5, 6, 7))
    span: int = 8
    window: int = 13
    equal: int = 11
    broadcast_rows: int = 500_000


def tokens(text: Column) -> Column:
    """Lower-cased runs of letters and digits."""
    return F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda t: t != "")


def seeds(text: Column, plan: SeedPlan) -> Column:
    """array<struct<place int, seed long>> of every seed of a text; empty if it has fewer tokens than a span."""

    def all_seeds(hashes: Column) -> Column:
        last = F.size(hashes) - plan.span
        return F.when(
            last >= 0,
            F.flatten(
                F.transform(
                    F.sequence(F.lit(0), last),
                    lambda at: F.array(*[F.struct(at.alias("place"), F.xxhash64(F.lit(k), *[F.get(hashes, at + step) for step in mask]).alias("seed")) for k, mask in enumerate(plan.masks)]),
                )
            ),
        ).otherwise(F.array().cast("array<struct<place int, seed bigint>>"))

    return bound(F.transform(tokens(text), lambda t: F.xxhash64(t)), all_seeds)


def overlaps(docs: DataFrame, benchmark: DataFrame, plan: SeedPlan = SeedPlan()) -> DataFrame:
    """(doc_id, item_id, best_window, most_equal, alignments) for every document and item that overlap.

    They overlap when, laid over each other at some offset, `plan.window` successive tokens have `plan.equal` equal ones.
    best_window is the largest such count, most_equal the largest number of equal tokens at one offset, alignments the
    number of offsets that qualify. Null and empty texts, and items below plan.span tokens, overlap nothing; rows with a
    null id are left out. Rows that share an id each count, their best figures and the sum of alignments are given.
    """
    scratch = Scratch(docs.sparkSession)
    texts = only(docs, doc_id="doc_id", text="text").where("doc_id is not null and text is not null")
    items = only(benchmark, item_id="item_id", item_text="text").where("item_id is not null and item_text is not null")
    sized = items.select("item_id", F.size(tokens(F.col("item_text"))).alias("size"), F.explode(seeds(F.col("item_text"), plan)).alias("s"))
    asked = scratch.save(sized.select("s.seed", "item_id", "size", F.col("s.place").alias("item_place")).distinct())
    made = texts.select("doc_id", F.explode(seeds(F.col("text"), plan)).alias("s")).select("doc_id", "s.seed", "s.place")
    hits = made.join(sent_if_small(asked, plan.broadcast_rows), "seed").select("doc_id", F.struct("item_id", "size", (F.col("place") - F.col("item_place")).alias("offset")).alias("hit")).distinct()
    per_doc = scratch.save(hits.groupBy("doc_id").agg(F.collect_list("hit").alias("hits")))
    named = texts.join(sent_if_small(per_doc, plan.broadcast_rows), "doc_id").select("doc_id", bound(tokens(F.col("text")), _cut_out).alias("cuts"))
    cut = named.select("doc_id", F.explode("cuts").alias("c")).select("doc_id", "c.item_id", "c.first", "c.part")
    return _compared(cut, items, plan)


def _cut_out(words: Column) -> Column:
    """For each hit, the document's tokens from the item's start on (`first` is the item's token there), as many as the item has."""
    return F.transform(
        F.col("hits"),
        lambda h: F.struct(
            h["item_id"].alias("item_id"),
            F.greatest(F.lit(0), -h["offset"]).alias("first"),
            F.slice(words, F.greatest(F.lit(0), h["offset"]) + 1, h["size"]).alias("part"),
        ),
    )


def _compared(cut: DataFrame, items: DataFrame, plan: SeedPlan) -> DataFrame:
    worded = items.select("item_id", tokens(F.col("item_text")).alias("item"))
    both = cut.join(worded, "item_id").withColumn("item_part", F.slice("item", F.col("first") + 1, F.size("item")))
    length = F.least(F.size("part"), F.size("item_part"))
    laid = both.select(
        "doc_id",
        "item_id",
        F.least(F.lit(plan.window), F.size("item")).alias("window"),
        F.zip_with(F.slice("part", F.lit(1), length), F.slice("item_part", F.lit(1), length), lambda a, b: (a == b).cast("int")).alias("same"),
    )
    counted = laid.select(
        "doc_id",
        "item_id",
        "window",
        F.aggregate("same", F.lit(0), lambda n, x: n + x).alias("most"),
        F.when(
            F.size("same") >= F.col("window"),
            F.array_max(F.transform(F.sequence(F.lit(1), F.size("same") - F.col("window") + 1), lambda at: F.aggregate(F.slice("same", at, F.col("window")), F.lit(0), lambda n, x: n + x))),
        ).alias("best"),
    )
    return (
        counted.where(F.col("best") * plan.window >= F.col("window") * plan.equal)
        .groupBy("doc_id", "item_id")
        .agg(F.max("best").cast("long").alias("best_window"), F.max("most").cast("long").alias("most_equal"), F.count("*").alias("alignments"))
    )


def without_benchmark(docs: DataFrame, benchmark: DataFrame, plan: SeedPlan = SeedPlan()) -> DataFrame:
    """The documents that overlap no benchmark item."""
    found = overlaps(docs, benchmark, plan).select(F.col("doc_id").alias("found_id")).distinct()
    found = sent_if_small(Scratch(docs.sparkSession).save(found), plan.broadcast_rows)
    return docs.join(found, docs["doc_id"] == found["found_id"], "left_anti")
