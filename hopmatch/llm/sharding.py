"""Sharding by sampled splitters, with DataFrame functions only."""

from __future__ import annotations

import json
from math import ceil, log2

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import carried, materialise

LEAST = -(1 << 63)


def _range_of(key: Column, uid: Column, splitters: list[tuple[int, int]]) -> Column:
    """Number of splitters at or below (key, uid), by binary search in a constant array."""
    if not splitters:
        return F.lit(0)
    rows = F.from_json(F.lit(json.dumps([{"k": k, "u": u} for k, u in splitters])), "array<struct<k:bigint,u:bigint>>")
    n = len(splitters)

    def halve(acc: Column, _: Column) -> Column:
        mid = F.shiftright(acc["lo"] + acc["hi"], 1)
        at = F.get(rows, mid)
        below = (at["k"] < key) | ((at["k"] == key) & (at["u"] <= uid))
        done = acc["lo"] >= acc["hi"]
        return F.struct(
            F.when(~done & below, mid + 1).otherwise(acc["lo"]).alias("lo"), F.when(done | below, acc["hi"]).otherwise(mid).alias("hi")
        )

    steps = F.sequence(F.lit(1), F.lit(ceil(log2(n + 1)) + 1))
    return F.aggregate(steps, F.struct(F.lit(0).alias("lo"), F.lit(n).alias("hi")), halve, lambda acc: acc["lo"])


def _draw(rows: DataFrame, per_byte: float, seed: int) -> list[tuple[int, int]]:
    """Size-weighted sample of keys: a row is drawn with a chance proportional to its size (1 at most)."""
    chance = F.least(F.lit(1.0), F.col("size") * F.lit(per_byte))
    dice = F.shiftrightunsigned(F.xxhash64("uid", "key", F.lit(seed)), 11) / F.lit(float(1 << 53))
    return sorted((r[0], r[1]) for r in rows.filter(dice < chance).select("key", "uid").collect())


def shard_records(df: DataFrame, key: str, size: Column, shards: int = 8, carry: tuple[str, ...] = (), ranges: int | None = None, oversample: int = 32, seed: int = 1) -> DataFrame:
    """Deal every row of ``df`` into ``shards`` key ranges of near equal size (law ``bytes``: shards differ by one record's
    size at most).

    Draws a size-weighted key sample of about ``ranges * oversample`` rows (the only data the driver sees; its expected
    size is this parameter and does not follow the input, but for one range per 4 million rows), takes quantiles as range
    bounds, and subdivides ranges that turn out overfull, with a finer sample of just these. Rows of equal keys are told
    apart by a row id, so a key with a third of all rows spreads over several ranges. Exact positions come from running
    sums within ranges and offsets of ranges.

    A null key sorts first; null or negative sizes count 0; repeated rows are kept; an empty table gives an empty result.
    Returns key, ``carry`` columns, size, shard, slot (gapless from 0 within a shard, in key order). A carried column of one
    of these names gets ``_own`` at its end; other columns of ``df`` are not looked at. Ranges that four rounds could not
    subdivide (rows of very unequal size) make larger tasks, no other result."""
    names = carried(carry, (key, "size", "shard", "slot"))
    slim = df.select(
        F.coalesce(F.col(key).cast("long"), F.lit(LEAST)).alias("key"),
        F.greatest(F.coalesce(size, F.lit(0)), F.lit(0)).cast("long").alias("size"),
        F.monotonically_increasing_id().alias("uid"),
        F.struct(F.col(key).alias("_key"), *[F.col(c).alias(names[c]) for c in carry]).alias("kept"),
    )
    slim = materialise(slim, "shard-rows")
    n, total = slim.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    ranges = ranges or max(8 * shards, ceil(n / 4_000_000))
    weight = max(total, 1)
    drawn = _draw(slim, ranges * oversample / weight, seed)
    step = max(1, len(drawn) // ranges)
    splitters = sorted(set(drawn[step - 1 :: step]))
    for again in range(1, 5):
        filled = slim.groupBy(_range_of(F.col("key"), F.col("uid"), splitters).alias("range")).agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect()
        full = [r["range"] for r in filled if r["b"] > 2 * weight / ranges and r["n"] > 1]
        if not full:
            break
        inside = slim.filter(_range_of(F.col("key"), F.col("uid"), splitters).isin(full))
        more = _draw(inside, ranges * oversample * 4**again / weight, seed + again)
        fresh = sorted(set(splitters) | set(more[oversample - 1 :: oversample]))
        if fresh == splitters:
            break
        splitters = fresh
    placed = slim.withColumn("range", _range_of(F.col("key"), F.col("uid"), splitters))
    ends = Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.groupBy("range").agg(F.sum("size").alias("b"), F.count("*").alias("n"))
    starts = starts.select("range", F.coalesce(F.sum("b").over(ends), F.lit(0)).alias("bytes_before"), F.coalesce(F.sum("n").over(ends), F.lit(0)).alias("rows_before"))
    within = Window.partitionBy("range").orderBy("key", "uid")
    run = within.rowsBetween(Window.unboundedPreceding, -1)
    # one row for each range, whose number was bounded above: small enough to send everywhere
    ranked = placed.withColumns({"run": F.coalesce(F.sum("size").over(run), F.lit(0)), "rank": F.row_number().over(within) - 1}).join(F.broadcast(starts), "range")
    at = (F.col("run") + F.col("bytes_before")).cast("decimal(38,0)") * shards
    ranked = ranked.select(
        "kept", "size", (F.col("rank") + F.col("rows_before")).alias("rank"), F.least(F.floor(at / F.lit(weight).cast("decimal(20,0)")), F.lit(shards - 1)).cast("int").alias("shard")
    )
    ranked = materialise(ranked, "shard-ranks")
    first = ranked.groupBy("shard").agg(F.min("rank").alias("first"))
    out = ranked.join(F.broadcast(first), "shard")  # one row for each shard
    return out.select(F.col("kept._key").alias(key), *[F.col(f"kept.{c}") for c in names.values()], "size", "shard", (F.col("rank") - F.col("first")).alias("slot"))


def write_shards(df: DataFrame, path: str, key: str, size: Column, shards: int = 8, carry: tuple[str, ...] = ()) -> None:
    """Write the rows in one folder for each shard, in slot order within files."""
    out = shard_records(df, key, size, shards, carry)
    out.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
