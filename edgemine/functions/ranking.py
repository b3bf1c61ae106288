"""Dense ids in key order without a window over all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch


def dense_ids(keys: DataFrame, name: str, scratch: Scratch) -> DataFrame:
    """Distinct rows of keys with their place, from 0, in the order of all columns.

    Rows are range partitioned and numbered within partitions; a count per partition is all that is added up.
    """
    order = keys.columns
    local = scratch.save(
        keys.distinct().repartitionByRange(*order).sortWithinPartitions(*order).select("*", F.spark_partition_id().alias("_part"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("_nth"))
    )
    counts = {r["_part"]: r["n"] for r in local.groupBy("_part").agg(F.count("*").alias("n")).collect()}
    before, total = [], 0
    for part in range(max(counts, default=-1) + 1):
        before.append(total)
        total += counts.get(part, 0)
    offset = F.get(F.array(*map(F.lit, before or [0])).cast("array<long>"), F.col("_part"))
    return local.select(*order, (F.col("_nth") + offset).alias(name))
