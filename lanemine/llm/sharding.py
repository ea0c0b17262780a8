"""Sharding by sampled splitters, in DataFrame functions only.

Records are ordered by (hash of the text, id), so copies lie together. A size-weighted sample of these keys gives
quantile boundaries of some 64 ranges a shard, or of a range for each ``RANGE_ROWS`` rows where that is more; exact totals of each range follow in one aggregate. Ranges that hold more than
twice their share, as a text that a third of all rows repeat makes them, are subdivided by a hash of the id. Running totals
inside a range plus the totals of all earlier ranges place each record at its exact byte, and a shard is an equal stretch of
bytes: sizes differ by one record at most. Only the sample (``SAMPLE_A_RANGE`` keys a range) and the ranges' totals reach the driver; a sort
inside a range holds a bounded number of rows, whatever the table's size.

Nulls: a null text has no bytes (size 1). An empty table gives an empty result. Rows of equal id and text are placed one after another.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, Scratch, public_id, table

SAMPLE_A_RANGE = 16
RANGES_A_SHARD = 64
RANGE_ROWS = 1_000_000


def _literal(values: list[int]):
    """An array of longs as one constant: a literal for each value would take the planner longer than the sort."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>") if values else F.array().cast("array<bigint>")


def range_of(bounds: list[tuple[int, int]]):
    """How many boundaries lie at or below (_th, _id): a binary search as one expression."""
    if not bounds:
        return F.lit(0)
    hashes, ids, n = _literal([b[0] for b in bounds]), _literal([b[1] for b in bounds]), len(bounds)
    steps = F.array(*[F.lit(1 << k) for k in range(n.bit_length() - 1, -1, -1)])

    def forward(at, step):
        to = at + step
        th, i = F.get(hashes, to - 1), F.get(ids, to - 1)
        return F.when((to <= n) & ((th < F.col("_th")) | ((th == F.col("_th")) & (i <= F.col("_id")))), to).otherwise(at)

    return F.aggregate(steps, F.lit(0), forward)


def shard_by_size(docs: DataFrame, shards: int = 16, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, shard, slot: shards of near equal bytes, slots gapless from 0 in each."""
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "shards")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = scratch.save(docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("_id"), (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text).alias("text_crc32"), F.xxhash64(text).alias("_th")))
    n, total = rows.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    mean = total / max(n, 1)
    ranges = max(shards * RANGES_A_SHARD, -(-n // RANGE_ROWS))
    # a row's weight is its size and, so that rows are spread too, the mean size
    chance = (F.col("size") / F.lit(max(mean, 1.0)) + 1) * F.lit(SAMPLE_A_RANGE * ranges / 2 / max(n, 1))
    drawn = rows.where(F.pmod(F.xxhash64("_id", "_th", F.lit(5)), F.lit(1 << 30)) < chance * F.lit(float(1 << 30)))
    sample = sorted((r._th, r._id) for r in drawn.select("_th", "_id").collect())
    step = max(1, -(-len(sample) // ranges))
    ranged = rows.withColumn("range", range_of(sorted(set(sample[step::step]))))
    totals = {r.range: (r.b, r.n) for r in ranged.groupBy("range").agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect()}
    pieces = [max(1, round(max(totals.get(k, (0, 0))[0] / max(total / ranges, 1), totals.get(k, (0, 0))[1] / max(n / ranges, 1)))) for k in range(max(totals, default=0) + 1)]
    pieces = [p if p > 2 else 1 for p in pieces]
    starts = [sum(pieces[:k]) for k in range(len(pieces))]
    placed = ranged.withColumn("piece", F.get(_literal(starts), F.col("range")) + F.pmod(F.xxhash64("_id", "_th"), F.get(_literal(pieces), F.col("range"))))
    sums = {r.piece: (r.b, r.n) for r in placed.groupBy("piece").agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect()}
    bytes_before, rows_before, b, c = [], [], 0, 0
    for k in range(sum(pieces)):
        bytes_before.append(b)
        rows_before.append(c)
        b, c = b + sums.get(k, (0, 0))[0], c + sums.get(k, (0, 0))[1]
    inside = Window.partitionBy("piece").orderBy("_th", "_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    at = F.get(_literal(bytes_before), F.col("piece").cast("int")) + F.sum("size").over(inside) - F.col("size")
    order = F.get(_literal(rows_before), F.col("piece").cast("int")) + F.count("*").over(inside) - 1
    dealt = scratch.save(placed.select("_id", "size", "text_crc32", F.least(F.lit(shards - 1), F.floor(at * shards / F.lit(float(max(total, 1))))).cast("int").alias("shard"), order.alias("order")))
    first = {r.shard: r.o for r in dealt.groupBy("shard").agg(F.min("order").alias("o")).collect()}
    slot = F.col("order") - F.get(_literal([first.get(k, 0) for k in range(shards)]), F.col("shard"))
    return dealt.select(public_id(name="doc_id"), "size", "text_crc32", "shard", slot.cast("long").alias("slot"))


def op2_sharding(spark, sf_dir: str) -> DataFrame:
    out = shard_by_size(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
