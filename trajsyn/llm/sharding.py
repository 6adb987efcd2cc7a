"""Sharding by sampled splitters: byte-balanced shards in the order of a content key, from SQL functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import staged, unstage

SALT = 12
"""Low bits of a place that tell equal texts apart; the 40 bits above are a hash of the text.

52 bits in all, which a double holds exactly, so a quantile of places is a place of the table.
"""


def _range(bounds: list[int]) -> Column:
    """How many of the sorted bounds are <= place: a binary search folded over its halving steps."""
    if not bounds:
        return F.lit(0)
    arr, n = F.lit(bounds), len(bounds)
    steps = F.lit([1 << p for p in range(n.bit_length() - 1, -1, -1)])

    def step(pos: Column, half: Column) -> Column:
        return F.when((pos + half <= n) & (F.try_element_at(arr, pos + half) <= F.col("place")), pos + half).otherwise(pos)

    return F.aggregate(steps, F.lit(0), step)


def _ranged(rows: DataFrame, bounds: list[int]) -> DataFrame:
    return rows.withColumn("range", _range(bounds).cast("int"))


def range_totals(rows: DataFrame, bounds: list[int]) -> dict[int, tuple[int, int]]:
    """range -> (bytes, rows); as many entries as there are ranges at most."""
    sums = _ranged(rows, bounds).groupBy("range").agg(F.sum("size").alias("b"), F.count(F.lit(1)).alias("n"))
    return {r["range"]: (r["b"], r["n"]) for r in sums.collect()}


def splitters(rows: DataFrame, total: int, n_rows: int, n_ranges: int, draws: int, rounds: int) -> list[int]:
    """Sorted places that cut rows(place, size) into ranges of nearly equal bytes, none crowded in bytes or rows.

    First quantiles of a size-weighted sample; then ranges over twice their share of bytes or four times their
    share of rows are cut at quantiles of their own rows, up to `rounds` times, sixteen ways each.
    """
    unit = (F.xxhash64("place", F.lit("draw")).bitwiseAND((1 << 52) - 1)) / F.lit(float(1 << 52))
    sample = rows.where(unit < F.col("size") * F.lit(draws * n_ranges / max(total, 1)))
    cuts = F.lit([i / n_ranges for i in range(1, n_ranges)])
    found = sample.agg(F.percentile_approx("place", cuts, F.lit(200 * n_ranges))).first()[0]
    bounds = sorted(set(found or []))
    for _ in range(rounds):
        over = [i for i, (b, n) in range_totals(rows, bounds).items() if n > 1 and (b > 2.0 * total / n_ranges or n > 4.0 * n_rows / n_ranges)]
        if not over:
            break
        own = _ranged(rows, bounds).where(F.col("range").isin(over)).groupBy("range")
        parts = own.agg(F.percentile_approx("place", F.lit([i / 16 for i in range(1, 16)]), F.lit(2000))).collect()
        more = sorted({*bounds, *(k for p in parts for k in p[1])})
        if more == bounds:
            break
        bounds = more
    return bounds


def shard_by_bytes(docs: DataFrame, shards: int = 40, overhead: int = 16, per_shard: int = 16, draws: int = 24, keep_group: float = 0.2, rounds: int = 3) -> DataFrame:
    """All rows of docs(doc_id, text) dealt to `shards` shards of nearly equal bytes.

    A row weighs its UTF-8 bytes (null: 0) + `overhead`.  Its place is a hash of the text, so equal texts are
    adjacent, followed by a few bits that tell equal texts apart, so that splitters cut through a crowd of them.
    Splitters come from a size-weighted sample (`draws` per range are expected, `per_shard` ranges a shard);
    overfull ranges are subdivided.  Exact running bytes inside each range then give each row its position in
    the whole order, and the position its shard.  Equal texts of at most `keep_group` of a shard stay in one
    shard; larger groups are split.  What reaches the driver is bounded by the number of ranges.

    Returns doc_id, size, text_crc32, shard, slot (gapless from 0 in a shard).  Null ids, null and
    empty texts and repeated rows are ordinary rows; an empty table gives an empty result.  The order of rows
    that repeat id and text follows the order in which they were read.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    apart = F.xxhash64("doc_id", F.monotonically_increasing_id()).bitwiseAND((1 << SALT) - 1)
    rows = staged(
        docs.select(
            F.col("doc_id").cast("long").alias("doc_id"),
            (F.octet_length(text).cast("long") + overhead).alias("size"),
            F.crc32(text.cast("binary")).alias("text_crc32"),
            F.shiftleft(F.shiftrightunsigned(F.xxhash64(text), 24), SALT).bitwiseOR(apart).alias("place"),
        ),
        "shard-rows",
    )
    whole = rows.agg(F.sum("size"), F.count(F.lit(1))).first()
    total, n_rows = whole[0] or 0, whole[1]
    bounds = splitters(rows, total, n_rows, shards * per_shard, draws, rounds)
    # a text that a splitter cuts through gets ranges of its own, so its position is known from their totals
    cut = {b >> SALT for b in bounds if b & ((1 << SALT) - 1)}
    bounds = sorted({*bounds, *(k << SALT for k in cut), *((k + 1) << SALT for k in cut)})

    totals = range_totals(rows, bounds)
    size = len(bounds) + 1
    base, first, group_at, group_bytes = [0] * size, [0] * size, [0] * size, [0] * size
    at = row = 0
    groups: dict[int, list[int]] = {}
    for i in range(size):
        base[i], first[i] = at, row
        b, n = totals.get(i, (0, 0))
        at, row = at + b, row + n
        if i and bounds[i - 1] >> SALT in cut:
            groups.setdefault(bounds[i - 1] >> SALT, []).append(i)
    for mine in groups.values():
        for i in mine:
            group_at[i] = base[mine[0]]
            group_bytes[i] = sum(totals.get(j, (0, 0))[0] for j in mine)

    def look(values: list[int]) -> Column:
        return F.element_at(F.lit(values).cast("array<bigint>"), F.col("range") + 1)

    order = W.partitionBy("range").orderBy("place", F.xxhash64("doc_id"), "doc_id", "size")
    upto = order.rowsBetween(W.unboundedPreceding, 0)
    same = W.partitionBy("range", F.shiftright("place", SALT))
    share = max(total, 1) / shards
    out = (
        _ranged(rows, bounds)
        .withColumns({"__end": F.sum("size").over(upto), "__row": F.row_number().over(order)})
        .withColumns({"__g0": F.min(F.col("__end") - F.col("size")).over(same), "__gb": F.sum("size").over(same)})
        .withColumns({"__spread": look(group_bytes), "__base": look(base)})
        .withColumns({"__gb": F.when(F.col("__spread") > 0, F.col("__spread")).otherwise(F.col("__gb")), "__g0": F.when(F.col("__spread") > 0, look(group_at)).otherwise(F.col("__base") + F.col("__g0"))})
    )
    middle = F.when(F.col("__gb") <= keep_group * share, F.col("__g0") + F.col("__gb") / 2).otherwise(F.col("__base") + F.col("__end") - F.col("size") / 2)
    out = staged(
        out.select("doc_id", "size", "text_crc32", F.least(F.floor(middle / share), F.lit(shards - 1)).cast("int").alias("shard"), (look(first) + F.col("__row") - 1).alias("__at")),
        "shard-placed",
    )
    starts = {r["shard"]: r["lo"] for r in out.groupBy("shard").agg(F.min("__at").alias("lo")).collect()}
    unstage(rows)
    return out.select("doc_id", "size", "text_crc32", "shard", (F.col("__at") - F.element_at(F.lit([starts.get(i, 0) for i in range(shards)]).cast("array<bigint>"), F.col("shard") + 1)).alias("slot"))
