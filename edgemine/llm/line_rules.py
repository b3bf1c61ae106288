"""Quality rules that look at lines first: failing lines go, then documents that lost too much of their text."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import only, pieces

#: Parts of lines that belong to a page rather than to its text.
BOILERPLATE = (
    "all rights reserved", "cookie policy", "cookies to", "enable javascript", "javascript is disabled", "privacy policy", "terms of use", "terms of service",
    "click here to", "sign up for our", "subscribe to our", "skip to content", "back to top", "powered by", "lorem ipsum", "share on facebook", "follow us on",
)
_BOILERPLATE = re.compile("|".join(map(re.escape, BOILERPLATE)))
_NAVIGATION = re.compile(r"[\x20\x09-\x0D][|›»•·>][\x20\x09-\x0D]")
_WORDS = re.compile(r"[^\x20\x09-\x0D]+")
_SMALL, _CAPITAL = re.compile(r"[a-zß-öø-ÿ]"), re.compile(r"[A-Z]")
_MARKS = re.compile(r"[#*$%&|<>]")
_ENDS = tuple(".!?…:;\"'”’»)]。！？")
SCHEMA = (
    "id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, "
    "n_lines long, lines_removed long, chars_removed long, clean_text string"
)


@dataclass(frozen=True)
class RulePlan:
    """A line fails as navigation with `separators` marks between its words; as marked when `marks` or more of its words
    in a hundred carry a symbol of [#*$%&|<>]; as shouted when it has `shouted` words, all in capitals and half of them
    ending in !; as unfinished when it has `unfinished` words or more and no mark of an end; as boilerplate when it holds such a
    phrase; as common when it stands after `contexts` different lines or more in the corpus, and after one for every thousand
    documents times `common`: a line that copies of a text repeat has one line before it, one of a site's frame has many.
    A document fails when the failing lines hold over `lost` of a hundred characters of its lines.
    """

    separators: int = 3
    marks: int = 30
    shouted: int = 3
    unfinished: int = 40
    contexts: int = 20
    common: int = 2
    lost: int = 50


#: Spark's xxhash64 begins with this seed; the second hash of a line begins with that of a word.
SEED = 42
SECOND = xxhash.xxh64_intdigest(b"line", SEED)


def common_lines(docs: DataFrame, plan: RulePlan) -> dict[int, int]:
    """Two hashes of each common line of a table (text). By the share that makes a line common there are at most
    1000 / plan.common times the mean number of lines of a document, whatever the number of documents.
    """
    texts = docs.where("text is not null").select(F.split("text", "\n", -1).alias("lines"))
    before = F.concat(F.array(F.lit("")), F.slice("lines", 1, F.size("lines") - 1))
    told = texts.select(F.explode(F.arrays_zip(F.col("lines").alias("line"), before.alias("before"))).alias("x")).select("x.line", "x.before")
    worded = told.where(F.col("line").rlike("[^\\x20\\x09-\\x0D]"))
    seen = worded.select(F.xxhash64("line").alias("one"), F.xxhash64(F.lit("line"), "line").alias("two"), F.xxhash64("before").alias("before")).distinct()
    least = max(plan.contexts, -(-plan.common * docs.count() // 1000))
    rows = seen.groupBy("one", "two").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("one", "two").collect()
    return {r["one"] % (1 << 64): r["two"] % (1 << 64) for r in rows}


def line_fails(line: str, plan: RulePlan, common: dict[int, int] | None = None) -> str | None:
    """The rule that a line with a word fails first."""
    n = len(_NAVIGATION.findall(line))
    if n >= plan.separators:
        return "navigation"
    words = _WORDS.findall(line)
    if len(words) >= 3 and 100 * sum(1 for w in words if _MARKS.search(w)) >= plan.marks * len(words):
        return "marked"
    if len(words) >= plan.shouted and not _SMALL.search(line) and _CAPITAL.search(line) and 2 * sum(w[-1] == "!" for w in words) >= len(words):
        return "shouted"
    if len(words) >= plan.unfinished and not words[-1].endswith(_ENDS):
        return "unfinished"
    if _BOILERPLATE.search(line.lower()):
        return "boilerplate"
    if common:
        data = line.encode("utf-8", "surrogatepass")
        two = common.get(xxhash.xxh64_intdigest(data, SEED))
        if two is not None and two == xxhash.xxh64_intdigest(data, SECOND):
            return "common"
    return None


def repeated_words(words: list[bytes], size: int = 8) -> int:
    """Words in windows of `size` that occur twice or more."""
    if len(words) <= size:
        return 0
    ids: dict[bytes, int] = {}
    codes = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, len(words))
    if len(ids) == len(words):
        return 0
    # Windows are renumbered as pairs of shorter ones, so equal numbers are equal windows, not equal hashes.
    span = 1
    while span < size:
        pairs = codes[: len(codes) - span] * (int(codes.max()) + 1) + codes[span:]
        seen, codes, counts = np.unique(pairs, return_inverse=True, return_counts=True)
        span *= 2
        if len(seen) == len(pairs):
            return 0
    starts = np.flatnonzero(counts[codes] > 1)
    edge = np.zeros(len(words) + 1, np.int64)
    np.add.at(edge, starts, 1)
    np.add.at(edge, starts + size, -1)
    return int((edge.cumsum() > 0).sum())


def judge(text: str | None, plan: RulePlan, common: dict[int, int] | None = None) -> tuple:
    data = (text or "").encode("utf-8", "surrogatepass")
    words = data.split()
    chars = len(b"".join(words).translate(None, _TRAILING))
    symbols = sum(data.count(c) for c in b"#*$%&|<>")
    seen: set[str] = set()
    lines = (text or "").split("\n")
    repeats = failing = lost = held = 0
    kept_lines = []
    for line in lines:
        worded = bool(line.encode("utf-8", "surrogatepass").split()) if line else False
        if worded:
            repeats += line in seen
            seen.add(line)
            held += len(line)
            if line_fails(line, plan, common):
                failing += 1
                lost += len(line)
                continue
        kept_lines.append(line)
    again = repeated_words(words)
    base = len(words) < 20 or 100 * again > 30 * len(words)
    kept = not base and 100 * lost <= plan.lost * held
    return len(words), chars, symbols, repeats, again, base, kept, len(lines) if text else 0, failing, lost, None if text is None else "\n".join(kept_lines)


#: Bytes of UTF-8 that start no code point.
_TRAILING = bytes(range(0x80, 0xC0))


def judged(plan: RulePlan, common: dict[int, int]):
    names = [x.split()[0] for x in SCHEMA.split(", ")][1:]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in pieces(batches):
            rows = pd.DataFrame([judge(t, plan, common) for t in batch["text"]], columns=names)
            yield pd.concat([batch["id"].astype("Int64").reset_index(drop=True), rows], axis=1)

    return run


def line_first(docs: DataFrame, plan: RulePlan = RulePlan()) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, n_lines, lines_removed,
    chars_removed, clean_text: one row per row of docs.

    A null or empty text has no words, fails the base and is not kept; the clean text of a null is null. Words are runs of
    characters other than ASCII white space. Rows with a null or repeated id are judged like any other. Columns other
    than doc_id and text are not read.
    """
    rows = only(docs, id="doc_id", text="text").selectExpr("cast(id as long) as id", "text")
    return rows.mapInPandas(judged(plan, common_lines(rows, plan)), SCHEMA).withColumnRenamed("id", "doc_id")
