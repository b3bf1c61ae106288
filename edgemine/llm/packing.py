"""Packing of tokenised documents into sequences by vector best-fit.

Documents become pieces of at most the sequence length. Pieces of the full length are sequences; the others are dealt
into groups of bounded size by a hash, and in each group, longest first, a piece goes to the open sequence whose
remaining capacities, as a weighted vector, it leaves smallest - among those that have room for it in every capacity.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, only, small_batches
from .common import pieces as chunks

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
#: Fixed value: how byte-level tokenizers split a text before merging.
PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


@dataclass(frozen=True)
class PackPlan:
    """tokens, documents, attention: what a sequence holds at most; a piece of n tokens has an attention cost of n * n.
    score: "norm" takes the sequence with the least weighted norm of what remains after the piece, "dot" the one with the
    largest weighted product of the piece and what remains before. weights: of tokens, documents and attention, each as a
    share of its capacity; the defaults let every one of the three tell between sequences. group: pieces packed in one task.

    By default a sequence holds any number of documents and any attention that its tokens allow, so these two capacities act through the
    score alone; lower documents to cap the documents of a sequence.
    """

    tokens: int = 2048
    documents: int = 2048
    attention: int = 2048 * 2048
    score: str = "norm"
    weights: tuple[float, float, float] = (1.0, 0.1, 0.1)
    group: int = 16_000


class TextIds:
    """Ids of texts, as bytes, by the byte-pair ranks of a byte-level tokenizer file.

    The ranks run in tiktoken, which is several times faster than the file's own library and gives the same ids where, as
    is checked, every merge makes the next id. A text with one of the file's added tokens goes through the library, which is
    loaded, as large as the ranks are, when the first of them comes.
    """

    def __init__(self, path: str) -> None:
        import tiktoken

        with open(path, encoding="utf-8") as file:
            told = json.load(file)
        before, model = told["pre_tokenizer"], told["model"]
        if before["type"] != "ByteLevel" or before.get("add_prefix_space") or not before.get("use_regex", True) or told["normalizer"] or model.get("ignore_merges"):
            raise ValueError("a plain byte-level tokenizer is needed")
        self.path = path
        self.added = [x["content"] for x in told["added_tokens"]]
        byte_of = {c: k for k, c in byte_letters().items()}
        ranks = {bytes(byte_of[c] for c in token): k for token, k in model["vocab"].items() if token not in self.added}
        merged = [model["vocab"]["".join(m.split(" ") if isinstance(m, str) else m)] for m in model["merges"]]
        if any(x >= y for x, y in zip(merged, merged[1:], strict=False)):
            raise ValueError("merges have to be in the order of their ids")
        self.fast = tiktoken.Encoding("file", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})

    @cached_property
    def library(self):
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def __call__(self, text: str) -> bytes:
        if any(x in text for x in self.added):
            ids = self.library.encode(text, add_special_tokens=False).ids
        else:
            ids = self.fast.encode_ordinary(text)
        return np.array(ids, "<u4").tobytes()


def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: printable ones for themselves, the others from U+0100 on."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(0x100 + k) for k, b in enumerate(hidden)}


def cutter(path: str, plan: PackPlan, end: int):
    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids = TextIds(path)
        stop, size = np.array([end], "<u4").tobytes(), 4 * plan.tokens
        for batch in chunks(batches):
            rows = []
            for doc, text in zip(batch["id"], batch["text"], strict=True):
                data = (ids(text) if text else b"") + stop
                first = len(data) % size or size
                edges = [0, *range(first, len(data) + 1, size)]
                for k, (a, b) in enumerate(zip(edges, edges[1:], strict=False)):
                    rows.append((doc, k, a // 4, (b - a) // 4, zlib.crc32(data[a:b])))
            made = pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"])
            yield made.astype({"doc_id": "Int64"})

    return cut


def best_fit(lengths: np.ndarray, plan: PackPlan) -> tuple[np.ndarray, np.ndarray]:
    """Sequence and offset of each piece, in the order given."""
    full = np.array([plan.tokens, plan.documents, plan.attention], float)
    weight = np.array(plan.weights)
    room = np.empty((3, max(16, len(lengths))))
    used, places, offsets = 0, np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    least = lengths.min() if len(lengths) else 0
    live, n_live = np.empty(max(16, len(lengths)), np.int64), 0  # sequences with room for the smallest piece
    for k, n in enumerate(lengths.tolist()):
        need = (n, 1, n * n)
        t, d, a = room[0, :n_live], room[1, :n_live], room[2, :n_live]
        fits = (t >= n) & (d >= 1) & (a >= need[2])
        if n_live and fits.any():
            if plan.score == "norm":
                left = weight[0] * ((t - n) / full[0]) ** 2
                if weight[1]:
                    left = left + weight[1] * ((d - 1) / full[1]) ** 2
                if weight[2]:
                    left = left + weight[2] * ((a - need[2]) / full[2]) ** 2
                best = int(np.where(fits, left, np.inf).argmin())
            else:
                gain = weight[0] * n * t / full[0] ** 2 + weight[1] * d / full[1] ** 2 + weight[2] * need[2] * a / full[2] ** 2
                best = int(np.where(fits, gain, -np.inf).argmax())
        else:
            best, n_live = n_live, n_live + 1
            live[best] = used
            room[:, best] = full
            used += 1
        places[k] = live[best]
        offsets[k] = plan.tokens - room[0, best]
        room[:, best] -= need
        if room[0, best] < least or room[1, best] < 1 or room[2, best] < least * least:
            n_live -= 1
            room[:, best] = room[:, n_live]
            live[best] = live[n_live]
    return places, offsets


#: Bits of a sequence's number within its group; the group's number stands above them.
PLACE_BITS = 20


def packer(plan: PackPlan):
    def pack(batch: pd.DataFrame) -> pd.DataFrame:
        batch = batch.sort_values(["length", "doc_id", "piece", "ids_crc32"], ascending=[False, True, True, True], kind="stable")
        places, offsets = best_fit(batch["length"].to_numpy(), plan)
        if len(batch) >= 1 << PLACE_BITS:
            raise ValueError("a group of pieces is larger than the numbers of its sequences")
        return batch.assign(sequence_id=batch["deal"].to_numpy(np.int64) << PLACE_BITS | places, offset=offsets)[["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]]

    return pack


def pack(docs: DataFrame, tokenizer: str, plan: PackPlan = PackPlan(), end: int = 0) -> DataFrame:
    """A row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    tokenizer: file of a byte-level BPE tokenizer; a document's ids are its text's and then `end`. A longer document is
    cut into pieces of plan.tokens, the first of which may be shorter. Null and empty texts are one piece of one token.
    Repeated rows are packed each; a null id is kept as null. Groups of plan.group pieces share no sequence, which costs
    less than one sequence a group. An empty table gives no rows.
    """
    if plan.attention < plan.tokens**2 or plan.documents < 1:
        raise ValueError("a piece of full length has to fit a sequence")
    scratch = Scratch(docs.sparkSession)
    small_batches(docs.sparkSession)
    rows = only(docs, id="doc_id", text="text").withColumn("id", F.col("id").cast("long"))
    pieces = scratch.save(rows.mapInPandas(cutter(tokenizer, plan, end), PIECES))
    whole = F.col("length") == plan.tokens
    short = pieces.where(~whole)
    groups = max(1, -(-short.count() // plan.group))
    # The row's place in its file tells repeated rows apart, and is the same when a task runs again.
    dealt = short.withColumn("deal", F.pmod(F.xxhash64("doc_id", "piece", "_metadata.file_name", "_metadata.row_index"), F.lit(groups)))
    packed = dealt.groupBy("deal").applyInPandas(packer(plan), f"{PIECES}, sequence_id long, offset long")
    alone = pieces.where(whole).select("*", (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return packed.unionByName(alone)
