"""Mixing sources to target weights by Pareto order sampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import carried, materialise

#: Steps into which the rank range of a source is cut; only the step where the target is met is sorted.
STEPS = 4096


def source_targets(sizes: DataFrame, weights: tuple[float, ...], most: float) -> DataFrame:
    """source, source_size -> and target: shares of the total by weight, in code-point order of the sources (null last),
    none above ``most`` times its size; what is cut off is shared again by weight. The level at which this ends is found in
    closed form: with sources in ascending order of most * size / weight, those below the level are full."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(order) - 1) % len(weights)
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (turn + 1).cast("int"))
    known = sizes.withColumn("w", w).withColumn("cap", most * F.col("source_size"))
    ends = Window.orderBy(F.col("cap") / F.col("w"), F.col("source").asc_nulls_last())
    whole = Window.partitionBy()
    known = known.withColumns(
        {
            "rest": F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(ends.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)),
            "open": F.sum("w").over(ends.rowsBetween(0, Window.unboundedFollowing)),
        }
    )
    level = F.min(F.when(F.col("rest") / F.col("open") <= F.col("cap") / F.col("w"), F.struct(F.col("cap") / F.col("w"), F.col("rest") / F.col("open")))).over(whole)
    return known.withColumn("level", level["col2"]).select("source", "source_size", F.least(F.col("cap"), F.coalesce(F.col("level") * F.col("w"), F.col("cap"))).alias("target"))


def mix_sources(df: DataFrame, source: str, size: Column, ident: str, weights: tuple[float, ...] = (5, 2, 1), most: float = 3.0, seed: str = "mix", carry: tuple[str, ...] = ()) -> DataFrame:
    """How much of every row the mix takes: whole copies that are certain (the integer part of target / source size), and
    one more for the rows that a Pareto order sample picks. A row's rank is its random odds U/(1-U) over its inclusion
    odds p/(1-p); rows are taken in ascending rank up to the source's target in words, the one at the end when that comes
    nearer. U is a digest of the id and ``seed``: reruns agree, and no random state is kept.

    A source with a third of all rows is no bottleneck: ranks are cut into steps, summed for each (source, step) with
    partial aggregation, and only the one step of a source where its target is met is sorted. Null source: a source of its
    own, last. Null or empty texts have size 0 and are taken 0 times; repeated rows share U and are told apart by order
    only. Empty table: empty result.

    Returns ident, ``carry``, size, source_size, target, copies, taken; a carried column of one of these names gets ``_own``
    at its end."""
    names = carried(carry, (ident, "size", "source_size", "target", "copies", "taken"))
    rows = df.select(F.col(ident).alias("_id"), F.col(source).alias("source"), F.coalesce(size, F.lit(0)).cast("long").alias("size"), F.struct(F.col(ident).alias("_own_id"), *[F.col(c).alias(names[c]) for c in carry]).alias("kept"))
    rows = materialise(rows, "mix-rows")
    goals = source_targets(rows.groupBy("source").agg(F.sum("size").alias("source_size")), weights, most)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    goals = goals.withColumn("whole", F.floor(ratio)).withColumns({"p": ratio - F.col("whole"), "need": F.col("target") - F.col("whole") * F.col("source_size")})
    u = (F.conv(F.substring(F.md5(F.concat(F.coalesce(F.col("_id").cast("string"), F.lit("")), F.lit(seed))), 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)
    odds = (u / (1 - u)) / (F.col("p") / (1 - F.col("p")))
    goals = goals.withColumnRenamed("source", "goal_source")
    ranked = rows.join(goals, F.col("source").eqNullSafe(F.col("goal_source"))).drop("goal_source")
    ranked = ranked.withColumn("rank", F.when(F.col("p") > 0, odds).otherwise(F.lit(float("inf"))))
    ranked = ranked.withColumn("step", F.when(F.col("p") > 0, F.floor(F.col("rank") / (1 + F.col("rank")) * STEPS)).otherwise(F.lit(STEPS)))
    so_far = Window.partitionBy("step_source").orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
    steps = ranked.groupBy(F.col("source").alias("step_source"), "step", "need").agg(F.sum("size").alias("step_size"))
    steps = steps.withColumn("before", F.coalesce(F.sum("step_size").over(so_far), F.lit(0)))
    # the step where the need is met: before it everything is taken, after it nothing
    steps = steps.filter((F.col("before") <= F.col("need")) & (F.col("before") + F.col("step_size") > F.col("need")))
    steps = steps.select("step_source", F.col("step").alias("cut"), "before")
    ranked = ranked.join(steps, F.col("source").eqNullSafe(F.col("step_source")), "left").drop("step_source")
    here = Window.partitionBy("source").orderBy("rank", "_id").rowsBetween(Window.unboundedPreceding, 0)
    columns = [F.col("kept._own_id").alias(ident), *[F.col(f"kept.{c}") for c in names.values()], "size", "source_size", "target"]
    clear = ranked.filter(F.col("cut").isNull() | (F.col("step") != F.col("cut")))
    clear = clear.withColumn("extra", F.when((F.col("p") > 0) & (F.col("cut").isNull() | (F.col("step") < F.col("cut"))), 1).otherwise(0))
    edge = ranked.filter(F.col("step") == F.col("cut"))
    edge = edge.withColumn("extra", F.when(F.col("before") + F.sum("size").over(here) - F.col("size") / 2 <= F.col("need"), 1).otherwise(0))
    out = clear.unionByName(edge)
    out = out.withColumn("copies", (F.col("whole") + F.col("extra")).cast("int"))
    return out.select(*columns, "copies", (F.col("size") * F.col("copies")).alias("taken"))
