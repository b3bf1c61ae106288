"""Near-duplicate documents by b-bit MinHash.

Signatures keep the low bits of the minima, packed in bit planes. Bands of whole minima give candidate groups; inside
a group, bit counts give a similarity corrected for chance collisions, and every pair that it leaves open is decided
on the full shingle sets.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, only, pieces, sent_if_small, small_batches
from .components import connected_components

M64 = (1 << 64) - 1
SIGNED = "shingles long, content binary, sketch binary, bands array<long>"


@dataclass(frozen=True)
class MinHashPlan:
    """words: words a shingle. similar: least similarity in hundredths. rows: minima a band. miss: chance that a pair at
    the least similarity shares no band. bits: low bits kept of each minimum. sigmas: how far below the least similarity
    an estimate may lie before its pair is dropped. block: documents of one candidate group that meet in one task.
    """

    words: int = 5
    similar: int = 80
    rows: int = 7
    miss: float = 1e-6
    bits: int = 2
    sigmas: float = 5.0
    block: int = 256
    seed: int = 0x5EED

    @property
    def bands(self) -> int:
        return math.ceil(math.log(self.miss) / math.log1p(-((self.similar / 100) ** self.rows)))

    @property
    def hashes(self) -> int:
        return self.bands * self.rows

    @property
    def plane_words(self) -> int:
        return -(-self.hashes // 64)


class WordHashes(dict):
    """Hashes of words as they come; it forgets all when full, so its memory is bounded."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 400_000:
            self.clear()
        self[word] = value = xxhash.xxh3_64_intdigest(word)
        return value


def words_of(text: str) -> list[bytes]:
    """Words of a text, A-Z lower-cased: runs of bytes that are not ASCII white space."""
    return text.encode("utf-8", "surrogatepass").lower().split()


def shingle_hashes(words: list[bytes], size: int, known: WordHashes) -> np.ndarray:
    """Distinct hashes of the shingles, sorted; a text of fewer words is one shingle, an empty one has none."""
    if not words:
        return np.empty(0, np.uint64)
    one = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    size = min(size, len(words))
    mixed = np.full(len(words) - size + 1, size, np.uint64)
    for k in range(size):
        mixed = (mixed ^ one[k : k + len(mixed)]) * np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(29)
    return np.unique(mixed)


def permutations(plan: MinHashPlan) -> tuple[np.ndarray, np.ndarray]:
    draw = np.random.default_rng(plan.seed)
    return draw.integers(0, 1 << 32, (plan.hashes, 1), np.uint32), draw.integers(0, 1 << 31, (plan.hashes, 1), np.uint32) * np.uint32(2) + np.uint32(1)


def minima(shingles: np.ndarray, flips: np.ndarray, factors: np.ndarray) -> np.ndarray:
    low = (shingles ^ (shingles >> np.uint64(32))).astype(np.uint32)
    least = np.full(len(flips), 0xFFFFFFFF, np.uint32)
    for at in range(0, len(low), 2048):
        part = low[at : at + 2048] ^ flips
        part *= factors
        np.minimum(least, part.min(axis=1), out=least)
    return least


def packed(least: np.ndarray, plan: MinHashPlan) -> bytes:
    """Bit planes of the low bits, each filled up to whole 64-bit words."""
    planes = np.zeros((plan.bits, plan.plane_words * 64), np.uint8)
    for k in range(plan.bits):
        planes[k, : plan.hashes] = (least >> np.uint32(k)) & np.uint32(1)
    return np.packbits(planes, axis=1, bitorder="little").tobytes()


def band_keys(least: np.ndarray, plan: MinHashPlan) -> np.ndarray:
    grid = least.reshape(plan.bands, plan.rows).astype(np.uint64)
    key = np.arange(1, plan.bands + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    for k in range(plan.rows):
        key = (key ^ grid[:, k]) * np.uint64(0x9E3779B97F4A7C15)
        key ^= key >> np.uint64(31)
    return key.view(np.int64)


def differing(left: np.ndarray, right: np.ndarray, plan: MinHashPlan) -> np.ndarray:
    """Numbers of minima whose kept bits differ, for every left and right sketch."""
    count = np.zeros((len(left), len(right)), np.uint16)
    for w in range(plan.plane_words):
        apart = np.zeros((len(left), len(right)), np.uint64)
        for k in range(plan.bits):
            at = k * plan.plane_words + w
            apart |= left[:, at, None] ^ right[None, :, at]
        count += np.bitwise_count(apart)
    return count


def estimate(apart: np.ndarray, plan: MinHashPlan) -> np.ndarray:
    """Similarity from the share of equal minima, less the collisions that `bits` bits give by chance."""
    chance = 0.5**plan.bits
    return (1 - apart / plan.hashes - chance) / (1 - chance)


def most_apart(plan: MinHashPlan) -> int:
    """More differing minima than this put a pair `sigmas` deviations below the least similarity."""
    chance, near = 0.5**plan.bits, plan.similar / 100
    equal = near + (1 - near) * chance
    return math.floor(plan.hashes * (1 - equal) + plan.sigmas * math.sqrt(plan.hashes * equal * (1 - equal)))


class Groups:
    """Union-find over positions."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def root(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = x = self.up[self.up[x]]
        return x


def forest(pairs: Iterator[tuple[int, int]], n: int, linked) -> list[tuple[int, int]]:
    """Links that join all positions which chains of linked pairs join; pairs already joined aren't examined."""
    groups, kept = Groups(n), []
    for i, j in pairs:
        a, b = groups.root(i), groups.root(j)
        if a != b and linked(i, j):
            groups.up[a] = b
            kept.append((i, j))
    return kept


def signer(plan: MinHashPlan):
    def sign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known = WordHashes()
        flips, factors = permutations(plan)
        for batch in pieces(batches):
            rows = []
            for text in batch["text"]:
                words = words_of(text) if text else []
                shingles = shingle_hashes(words, plan.words, known)
                if len(shingles):
                    least = minima(shingles, flips, factors)
                    rows.append((len(shingles), xxhash.xxh3_128_digest(b" ".join(words)), packed(least, plan), band_keys(least, plan)))
                else:
                    rows.append((0, None, None, None))
            yield pd.concat([batch[["id"]].reset_index(drop=True), pd.DataFrame(rows, columns=["shingles", "content", "sketch", "bands"])], axis=1)

    return sign


def open_pairs(sketches: np.ndarray, sizes: np.ndarray, blocks: np.ndarray, lo: int, hi: int, plan: MinHashPlan) -> np.ndarray:
    """(differing minima, place, place) of the pairs of a block, or of two, that sketches and sizes leave open; the closest first."""
    limit, own = most_apart(plan), lo == hi
    first = np.arange(len(sizes)) if own else np.flatnonzero(blocks == lo)
    second = first if own else np.flatnonzero(blocks == hi)
    found = [np.empty((3, 0), np.int64)]
    for at in range(0, len(first), 512):
        part = first[at : at + 512]
        apart = differing(sketches[part], sketches[second], plan)
        open_ = (apart <= limit) & (100 * np.minimum(sizes[part, None], sizes[second]) >= plan.similar * np.maximum(sizes[part, None], sizes[second]))
        if own:
            open_ &= part[:, None] < second
        x, y = np.nonzero(open_)
        found.append(np.stack([apart[x, y].astype(np.int64), part[x], second[y]]))
    pairs = np.concatenate(found, axis=1)
    return pairs[:, np.argsort(pairs[0], kind="stable")]


def groups_of(batch: pd.DataFrame) -> Iterator[tuple[pd.DataFrame, np.ndarray]]:
    """The components of a batch, with their sketches."""
    for _, group in batch.groupby("component", sort=False):
        yield group, np.frombuffer(b"".join(group["sketch"]), np.uint64).reshape(len(group), -1)


def opener(plan: MinHashPlan):
    """Of two blocks that meet, the documents that some pair leaves open: the others' texts need not come."""

    def run(batch: pd.DataFrame) -> pd.DataFrame:
        lo, hi = int(batch["lo"].iloc[0]), int(batch["hi"].iloc[0])
        kept = []
        for group, sketches in groups_of(batch):
            pairs = open_pairs(sketches, group["shingles"].to_numpy(), group["block"].to_numpy(), lo, hi, plan)
            kept.append(group.iloc[np.unique(pairs[1:])])
        return pd.concat(kept)[["id", "component", "block", "lo", "hi", "shingles", "sketch"]]

    return run


def linker(plan: MinHashPlan):
    """Links between documents of a component, or of two of its blocks, decided on full sets. A batch may hold many components."""

    def links(batch: pd.DataFrame) -> pd.DataFrame:
        known = WordHashes()
        lo, hi = int(batch["lo"].iloc[0]), int(batch["hi"].iloc[0])
        found: list[tuple[int, int]] = []
        for group, sketches in groups_of(batch):
            sets: dict[int, np.ndarray] = {}
            texts, ids = group["text"].tolist(), group["id"].tolist()

            def shingles(k: int, texts=texts, sets=sets) -> np.ndarray:
                if k not in sets:
                    sets[k] = shingle_hashes(words_of(texts[k]), plan.words, known)
                return sets[k]

            def linked(i: int, j: int, shingles=shingles) -> bool:
                both = np.concatenate([shingles(i), shingles(j)])
                both.sort(kind="stable")
                common = int(np.count_nonzero(both[1:] == both[:-1]))
                return 100 * common >= plan.similar * (len(both) - common)

            pairs = open_pairs(sketches, group["shingles"].to_numpy(), group["block"].to_numpy(), lo, hi, plan)
            kept = forest(zip(pairs[1].tolist(), pairs[2].tolist(), strict=True), len(group), linked)
            found += [(ids[i], ids[j]) for i, j in kept]
        return pd.DataFrame(found, columns=["a", "b"], dtype="int64")

    return links


def in_blocks(candidates: DataFrame, block: int) -> DataFrame:
    """(node, component) becomes a row for each pair of blocks that a node meets: columns lo, hi and its own block."""
    sizes = candidates.groupBy("component").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    dealt = candidates.join(sizes, "component").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    return dealt.select(F.col("node").alias("id"), "component", "block", "blocks")


def met(blocks: DataFrame) -> DataFrame:
    meets = blocks.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return meets.withColumns({"lo": F.least("block", "other"), "hi": F.greatest("block", "other")}).drop("other")


def near_duplicates(docs: DataFrame, plan: MinHashPlan = MinHashPlan(), id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept.

    Two documents are linked when their shingle sets are at least `plan.similar` hundredths alike; component_id is the
    smallest id that links reach, kept marks that document. Every link is decided on full sets; a linked pair goes unseen
    only if it shares no band (chance `plan.miss` at the least similarity, less above it) and no third text joins it.

    Null, empty and blank texts have n_shingles 0 and stand alone. Copies of a text meet by an aggregate, never pairwise.
    A null id cannot be named: such a row has a null component, or that of its copies, and kept false. Repeated rows are
    repeated in the result. Columns other than id and text are not read.
    """
    scratch = Scratch(docs.sparkSession)
    small_batches(docs.sparkSession)
    rows = only(docs, id=id, text=text).withColumn("id", F.col("id").cast("long"))
    signed = scratch.save(rows.mapInPandas(signer(plan), f"id long, {SIGNED}"))
    heads = scratch.save(signed.where("content is not null").groupBy("content").agg(F.min("id").alias("head")))
    sketched = signed.join(heads.select(F.col("head").alias("id")), "id", "left_semi")
    keyed = sketched.select("id", F.explode("bands").alias("band"))
    buckets = keyed.groupBy("band").agg(F.min("id").alias("pivot"), F.max("id").alias("last")).where("pivot < last").drop("last")
    stars = keyed.join(buckets, "band").where("id <> pivot").select(F.col("id").alias("a"), F.col("pivot").alias("b")).distinct()
    candidates = connected_components(stars, scratch)
    blocks, count = scratch.save_counted(in_blocks(candidates, plan.block))
    known = signed.select("id", "shingles", "sketch").where("sketch is not null").dropDuplicates(["id"])
    sketched = scratch.save(blocks.join(known, "id"))
    # Components of one block share tasks, some hundreds of documents each; those of more meet by sketches first.
    one = sketched.where("blocks = 1").select("*", F.lit(0).alias("lo"), F.lit(0).alias("hi")).drop("blocks")
    more = met(sketched.where("blocks > 1")).drop("blocks")
    need = "id long, component long, block int, lo int, hi int, shingles long, sketch binary"
    asked = one.unionByName(more.groupBy("component", "lo", "hi").applyInPandas(opener(plan), need))
    texts = rows.where("text is not null").join(blocks.select("id"), "id", "left_semi").dropDuplicates(["id"])
    small = F.col("lo") + F.col("hi") + F.col("block") == 0
    deal = F.when(small, F.pmod(F.xxhash64("component"), F.lit(count // plan.block + 1))).otherwise(F.col("component"))
    edges = texts.join(asked, "id").withColumn("deal", deal).groupBy("deal", "lo", "hi").applyInPandas(linker(plan), "a long, b long")
    joined = connected_components(scratch.save(edges), scratch)
    members = signed.select("id", "shingles", "content").join(heads, "content", "left")
    return members.join(joined, members["head"] == joined["node"], "left").select(
        F.col("id").alias("doc_id"),
        F.col("shingles").alias("n_shingles"),
        (component := F.coalesce("component", "head", "id")).alias("component_id"),
        F.coalesce(F.col("id") == component, F.lit(False)).alias("kept"),
    )


def keep_one_of_each(docs: DataFrame, plan: MinHashPlan = MinHashPlan()) -> DataFrame:
    """The documents without those that near_duplicates() does not keep; documents with a null id stay."""
    gone = near_duplicates(docs, plan).where("not kept and doc_id is not null").select(F.col("doc_id").alias("gone_id")).distinct()
    gone = sent_if_small(Scratch(docs.sparkSession).save(gone), 1_000_000)
    return docs.join(gone, docs["doc_id"] == gone["gone_id"], "left_anti")
