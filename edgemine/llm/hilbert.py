"""Sharding along a Hilbert curve: metadata are quantised, rows ordered by their place on the curve, and the order cut into runs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, bound


@dataclass(frozen=True)
class CurvePlan:
    """bits: of each quantised dimension. shards: runs that the order is cut into."""

    bits: int = 5
    shards: int = 16


def hilbert_index(coordinates: list[Column], bits: int) -> Column:
    """Place on the Hilbert curve through the grid of 2 ** bits cells a side, for coordinates from 0.

    The coordinates are turned, bit plane by bit plane from the top, into Gray-coded steps of the curve; the planes
    interleaved are the index. One expression, whatever the number of dimensions; bits * dimensions below 63.
    """
    n = len(coordinates)
    if n * bits > 62:
        raise ValueError("the index has to fit a long")

    def gray(x: list[Column]) -> list[Column]:
        out = [x[0]]
        for k in range(1, n):
            out.append(x[k].bitwiseXOR(out[k - 1]))
        turn = F.lit(0).cast("long")
        for top in range(bits - 1, 0, -1):
            turn = F.when(out[n - 1].bitwiseAND(F.lit(1 << top)) != 0, turn.bitwiseXOR(F.lit((1 << top) - 1))).otherwise(turn)
        return [c.bitwiseXOR(turn) for c in out]

    def index(x: list[Column]) -> Column:
        place = F.lit(0).cast("long")
        for top in range(bits - 1, -1, -1):
            for k in range(n):
                place = place * 2 + F.shiftright(x[k], top).bitwiseAND(F.lit(1).cast("long"))
        return place

    state = F.array(*[c.cast("long") for c in coordinates])
    for top in range(bits - 1, 0, -1):
        state = bound(state, _steps(n, top))
    grayed = bound(state, lambda s: F.array(*gray([s[k] for k in range(n)])))
    return bound(grayed, lambda s: index([s[k] for k in range(n)]))


def _steps(n: int, top: int):
    """One bit plane: where a coordinate has the bit, the first is inverted below it; else the two swap what is below."""

    def step(state: Column) -> Column:
        low = F.lit((1 << top) - 1).cast("long")
        x = [state[k] for k in range(n)]
        for k in range(n):
            high = x[k].bitwiseAND(F.lit(1 << top).cast("long")) != 0
            swap = x[0].bitwiseXOR(x[k]).bitwiseAND(low)
            first = F.when(high, x[0].bitwiseXOR(low)).otherwise(x[0].bitwiseXOR(swap))
            if k:
                x[k] = F.when(high, x[k]).otherwise(x[k].bitwiseXOR(swap))
            x[0] = first
        return F.array(*x)

    return step


def logarithmic(value: Column, bits: int) -> Column:
    """A size of 1 or more, up to 2 ** 31, as its logarithm, two steps a doubling, cut to the grid: the binary digits of its square say it exactly."""
    square = F.greatest(value, F.lit(1)).cast("long") * F.greatest(value, F.lit(1)).cast("long")
    return F.least(F.length(F.bin(square)) - 1, F.lit((1 << bits) - 1)).cast("long")


def spread(value: Column, bits: int) -> Column:
    """A name as the top bits of its digest; null like an empty name."""
    digits = F.substring(F.md5(F.coalesce(value.cast("string"), F.lit("")).cast("binary")), 1, 8)
    return F.shiftrightunsigned(F.conv(digits, 16, 10).cast("long"), 32 - bits)


def ordered(rows: DataFrame, key: Column, ties: list[str], scratch: Scratch) -> tuple[DataFrame, int]:
    """Rows with their `place` in the global order of key and ties, from 0, and their number.

    Rows are range partitioned by all of key and ties, so a hot key is spread over many tasks; only the partitions' counts are summed.
    """
    keyed = rows.withColumn("curve", key).repartitionByRange("curve", *ties).sortWithinPartitions("curve", *ties)
    local = scratch.save(keyed.select("*", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("nth")))
    counts = {r["part"]: r["n"] for r in local.groupBy("part").agg(F.count("*").alias("n")).collect()}  # a row per partition
    before, total = [], 0
    for part in range(max(counts, default=-1) + 1):
        before.append(total)
        total += counts.get(part, 0)
    offsets = F.array(*map(F.lit, before)).cast("array<long>") if before else F.array(F.lit(0).cast("long"))
    return local.withColumn("place", F.col("nth") + F.get(offsets, F.col("part"))).drop("part", "nth"), total


def cut_runs(placed: DataFrame, total: int, shards: int) -> DataFrame:
    """shard and slot from the place: runs whose lengths differ by one at most."""
    short, longer = total // shards, total % shards
    edge = longer * (short + 1)
    shard = F.when(F.col("place") < edge, F.floor(F.col("place") / (short + 1))).otherwise(longer + F.floor((F.col("place") - edge) / max(short, 1))).cast("int")
    start = F.least(F.col("shard"), F.lit(longer)) * (short + 1) + F.greatest(F.col("shard") - longer, F.lit(0)) * short
    return placed.withColumn("shard", shard).withColumn("slot", F.col("place") - start)


def document_shards(docs: DataFrame, plan: CurvePlan = CurvePlan(), at: str | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, curve, and the dimensions lang, source, chars of a row.

    Rows are ordered along the curve through (language, source, size), copies of a text next to each other within a cell,
    and cut into plan.shards runs; the law is `rows`: their lengths differ by one at most. Nulls are quantised like empty
    names, a null text has size 1. Repeated rows each take a slot; an empty table gives no rows. `at` names a column that is carried along.
    """
    scratch = Scratch(docs.sparkSession)
    size = (F.coalesce(F.octet_length(docs["text"]), F.lit(0)) + 1).cast("long")
    rows = docs.select(
        docs["doc_id"].alias("doc_id"),
        *([docs[at]] if at else []),
        size.alias("size"),
        F.crc32(F.coalesce(docs["text"], F.lit("")).cast("binary")).alias("text_crc32"),
        spread(docs["lang"], plan.bits).alias("lang_cell"),
        spread(docs["source"], plan.bits).alias("source_cell"),
        logarithmic(size, plan.bits).alias("size_cell"),
    )
    key = hilbert_index([F.col("lang_cell"), F.col("source_cell"), F.col("size_cell")], plan.bits)
    placed, total = ordered(rows, key, ["text_crc32", "doc_id"], scratch)
    return cut_runs(placed, total, plan.shards).select(
        "doc_id", *([at] if at else []), "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve", "lang_cell", "source_cell", "size_cell"
    )


def write_shards(docs: DataFrame, path: str, plan: CurvePlan = CurvePlan()) -> DataFrame:
    """Writes the documents, a folder per shard, in slot order; returns each shard's bounds, for prune().

    Each row takes one slot: rows are told apart by their place in a written copy, so repeated ids stay as many as they are.
    The columns that this adds are shard_of_row, the folder, and slot_of_row; others of the input may have any names but these.
    """
    scratch = Scratch(docs.sparkSession)
    copy = scratch.save(docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row")))
    named = scratch.save(copy.select("row", F.concat_ws("/", "_metadata.file_name", "_metadata.row_index").alias("at")))
    placed = document_shards(named.select("row.*", F.col("at").alias("at_of_row")), plan, "at_of_row")
    slots = placed.select("at_of_row", F.col("shard").alias("shard_of_row"), F.col("slot").alias("slot_of_row"))
    joined = named.join(slots, named["at"] == slots["at_of_row"]).select("row.*", "shard_of_row", "slot_of_row")
    joined.repartitionByRange("shard_of_row", "slot_of_row").sortWithinPartitions("shard_of_row", "slot_of_row").write.partitionBy("shard_of_row").parquet(path)
    cells = ["lang_cell", "source_cell", "size_cell"]
    return placed.groupBy("shard").agg(F.count("*").alias("rows"), *[f(c).alias(f"{n}_{c}") for c in cells for n, f in (("least", F.min), ("most", F.max))])


def prune(bounds: DataFrame, **box: tuple[int, int]) -> DataFrame:
    """The shards whose bounds meet a box of cells, given as cell=(least, most)."""
    for cell, (least, most) in box.items():
        bounds = bounds.where((F.col(f"least_{cell}") <= most) & (F.col(f"most_{cell}") >= least))
    return bounds.select("shard")
