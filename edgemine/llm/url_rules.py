"""URL filtering: fixed host and path rules, and association rules that FP-growth mines from labelled URLs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, only

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: The item that stands for a label in a basket; no URL token contains a space.
BAD = "label bad"


@dataclass(frozen=True)
class HostRule:
    host: str
    path: str
    verdict: str


#: The list of the production query.
HOST_RULES = (
    HostRule("org", "/", "allow"),
    HostRule("example.org", "/es/", "block"),
    HostRule("example.org", "/en/1", "block"),
    HostRule("com", "/fr/", "allow"),
    HostRule("com", "/de/", "block"),
)


@dataclass(frozen=True)
class MiningPlan:
    """least_support, least_rows: share and number of labelled URLs that hold a rule's tokens and the bad label. least_confidence:
    share of bad ones among the URLs with the rule's tokens. broadcast_rules: the most rules that are sent to every task.
    """

    least_support: float = 0.002
    least_rows: int = 10
    least_confidence: float = 0.6
    broadcast_rules: int = 100_000


def host_of(url: Column) -> Column:
    after = F.substr(url, F.instr(url, "://") + F.lit(3))
    return F.when(F.contains(url, F.lit("://")), F.translate(F.regexp_extract(after, r"^([^/?#]*)", 1), UPPER, LOWER)).otherwise("")


def path_of(url: Column) -> Column:
    after = F.substr(url, F.instr(url, "://") + F.lit(3))
    return F.when(F.contains(url, F.lit("://")), F.regexp_extract(after, r"^[^/?#]*([^?#]*)", 1)).otherwise("")


def url_tokens(host: Column, path: Column) -> Column:
    """Distinct tokens of a URL: its host, the labels of the host, and the segments of its path with digits as #."""
    labels = F.transform(F.split(host, r"\."), lambda x: F.concat(F.lit("host:"), x))
    parts = F.transform(F.split(F.regexp_replace(path, "[0-9]+", "#"), "/"), lambda x: F.concat(F.lit("path:"), x))
    return F.array_distinct(F.filter(F.concat(labels, parts), lambda t: ~F.endswith(t, F.lit(":"))))


def fitting_rule(host: Column, path: Column, rules: tuple[HostRule, ...]) -> Column:
    """The longest rule (host and path together) that fits, as struct<rule, verdict>; null if none does."""
    found = F.lit(None).cast("struct<rule: string, verdict: string>")
    for r in sorted(rules, key=lambda r: len(r.host + r.path)):
        fits = ((host == r.host) | F.endswith(host, F.lit("." + r.host))) & F.startswith(path, F.lit(r.path))
        found = F.when(fits, F.struct(F.lit(r.host + r.path).alias("rule"), F.lit(r.verdict).alias("verdict"))).otherwise(found)
    return found


def mine(labelled: DataFrame, scratch: Scratch, plan: MiningPlan = MiningPlan()) -> DataFrame:
    """Rules (items, confidence, rows) that name bad URLs, from rows (tokens, bad).

    Rules that a shorter rule makes needless are left out. Without labelled rows there are no rules.
    """
    baskets = scratch.save(labelled.select(F.when(F.col("bad"), F.array_append("tokens", F.lit(BAD))).otherwise(F.col("tokens")).alias("items")).where(F.size("items") > 0))
    rows = baskets.count()
    empty = baskets.limit(0).select("items", F.lit(0.0).alias("confidence"), F.lit(0).cast("long").alias("rows"))
    if not rows:
        return empty
    support = max(plan.least_support, min(1.0, plan.least_rows / rows))
    model = FPGrowth(itemsCol="items", minSupport=support, minConfidence=plan.least_confidence).fit(baskets)
    rules = model.associationRules.where((F.size("consequent") == 1) & (F.col("consequent")[0] == BAD))
    frequent = model.freqItemsets.select(F.array_sort("items").alias("both"), F.col("freq").alias("rows"))
    named = rules.select(F.array_sort("antecedent").alias("items"), F.array_sort(F.array_append("antecedent", F.lit(BAD))).alias("both"), "confidence")
    saved = scratch.save(named.join(frequent, "both").select("items", "confidence", "rows"))
    # A rule is needless if a shorter one's tokens are all among its own; they meet by the shorter one's first token.
    shorter = saved.select(F.col("items").alias("less"), F.col("items")[0].alias("token"))
    longer = saved.where(F.size("items") > 1).select("items", F.explode("items").alias("token"))
    needless = longer.join(shorter, "token").where((F.size("less") < F.size("items")) & (F.size(F.array_except("less", "items")) == 0)).select("items").distinct()
    return saved.join(needless, "items", "left_anti")


def judge_urls(pages: DataFrame, labels: DataFrame, plan: MiningPlan = MiningPlan(), rules: tuple[HostRule, ...] = HOST_RULES) -> DataFrame:
    """page_id, host, path, rule, verdict: one row per page.

    A host rule that fits decides; else a page is blocked when all tokens of a mined rule are in its URL. Labels (doc_id,
    quality) are those of the pages with that page_id; quality 0 is bad. A null URL, and one without ://, has an empty
    host and path, no rule and no tokens, and is allowed. Repeated pages are judged each; null ids are kept. Labels
    with null values, and those without a page, teach nothing.
    """
    scratch = Scratch(pages.sparkSession)
    urls = only(pages, page_id="page_id", url="url").select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    known = only(labels, page_id="doc_id", quality="quality").where("page_id is not null and quality is not null")
    parts = ("host", "path")
    labelled = urls.join(known, "page_id").select(url_tokens(*map(F.col, parts)).alias("tokens"), (F.col("quality") == 0).alias("bad"))
    mined = scratch.save(mine(labelled, scratch, plan))
    index = mined.select(F.col("items")[0].alias("token"), "items")
    tokened = urls.select(*parts).distinct().select(*parts, url_tokens(*map(F.col, parts)).alias("tokens"))
    posted = tokened.select(*parts, "tokens", F.explode("tokens").alias("token"))
    hit = posted.join(F.broadcast(index) if mined.count() <= plan.broadcast_rules else index, "token").where(F.size(F.array_except("items", "tokens")) == 0).select(*[F.col(c).alias(f"hit_{c}") for c in parts]).distinct()
    ruled = urls.withColumn("fit", fitting_rule(F.col("host"), F.col("path"), rules))
    joined = ruled.join(hit, (ruled["host"] == hit["hit_host"]) & (ruled["path"] == hit["hit_path"]), "left")
    verdict = F.coalesce("fit.verdict", F.when(F.col("hit_host").isNotNull(), "block").otherwise("allow"))
    return joined.select("page_id", "host", "path", F.col("fit.rule").alias("rule"), verdict.alias("verdict"))
