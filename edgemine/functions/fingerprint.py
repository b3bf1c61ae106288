"""Hash vectors of features, the tables of vectors seen, and the choice of moduli."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The moduli of the published runs.
PAPER_MODULI = (53, 53, 43, 43, 13, 13)


def hash_vector(vec: Column, moduli: tuple[int, ...]) -> Column:
    return F.array(*[F.pmod(vec[k], F.lit(m)).cast("int") for k, m in enumerate(moduli)])


def packed_hash(vec: Column, moduli: tuple[int, ...]) -> Column:
    """All residues as one long, in mixed radix."""
    if math.prod(moduli) >= 1 << 63:
        raise ValueError("the residues have to fit a long")
    h = F.lit(0).cast("long")
    for k, m in enumerate(moduli):
        h = h * m + F.pmod(vec[k], F.lit(m)).cast("long")
    return h


def is_prime(n: int) -> bool:
    return n > 1 and all(n % p for p in range(2, math.isqrt(n) + 1))


def nearest_prime(x: float) -> int:
    n = max(2, round(x))
    for step in range(n + 2):
        for candidate in (n - step, n + step):
            if is_prime(candidate):
                return candidate
    return 2


def plan_moduli(space: float, ranges: list[float]) -> tuple[int, ...]:
    """Primes in proportion to the features' numbers of values, whose product is about `space`."""
    widths = [max(float(r), 2.0) for r in ranges]
    scale = (space / math.prod(widths)) ** (1 / len(widths))
    free = [max(w * scale, 2.0) for w in widths]
    return tuple(nearest_prime(x) for x in free)


def feature_ranges(vectors: DataFrame, column: str = "f", count: int = 6) -> list[float]:
    """Numbers of possible values of each feature, as max - min + 1, by one aggregate."""
    row = vectors.agg(*[(F.max(F.col(column)[k]) - F.min(F.col(column)[k]) + 1).alias(f"r{k}") for k in range(count)]).first()
    return [float(x or 1) for x in row]


def bitmap(seen: DataFrame) -> DataFrame:
    """(cls, bucket, bits): the vectors seen as bitmaps of one bit each."""
    return seen.groupBy("cls", F.bitmap_bucket_number("h").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("h")).alias("bits"))


def bitmap_total(maps: DataFrame) -> DataFrame:
    return maps.agg(F.sum(F.bitmap_count("bits")).alias("vectors"))


def unseen(candidates: DataFrame, seen: DataFrame | None) -> DataFrame:
    """Candidates (cls, h, …) whose vector is not in the table of seen ones."""
    return candidates if seen is None else candidates.join(seen.select("cls", "h").distinct(), ["cls", "h"], "left_anti")
