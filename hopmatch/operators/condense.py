"""Strong components as DataFrame rounds: trimming, then colours forward and back."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph
from ..plans.lineage import counted, materialise


def _trimmed(edges: DataFrame) -> DataFrame:
    """Edges whose ends both lie on some path that comes in and goes out; what falls away is a component of its own."""
    while True:
        ends = edges.select(F.col("src").alias("vid")).intersect(edges.select(F.col("dst").alias("vid")))
        kept = edges.join(ends.withColumnRenamed("vid", "src"), "src", "left_semi").join(ends.withColumnRenamed("vid", "dst"), "dst", "left_semi").select("src", "dst")
        n = edges.count()
        edges, m = counted(kept, "core")
        if m in (0, n):
            return edges


def _spread(edges: DataFrame, start: DataFrame) -> DataFrame:
    """vid and the least ``color`` that reaches it over ``edges``, its own included; only what fell is sent on."""
    state = new = materialise(start, "colors")
    while True:
        sent = edges.join(new, F.col("src") == F.col("vid")).groupBy(F.col("dst").alias("vid")).agg(F.min("color").alias("got"))
        new, n = counted(sent.join(state, "vid").filter("got < color").select("vid", F.col("got").alias("color")), "fallen")
        if not n:
            return state
        state = materialise(state.unionByName(new).groupBy("vid").agg(F.min("color").alias("color")), "colors")


def condense(graph: DataGraph) -> DataFrame:
    """vid, comp (the least vertex of its strong component), cyclic (whether a nonempty path leads back to it).

    A round gives every vertex the least vertex that reaches it; those that reach their own colour's vertex back, within the
    colour, are its component. They leave, the rest is trimmed, and the next round goes on. Vertices without edges, and an
    empty graph, need no round."""
    loops = graph.plain_edges().filter("src = dst").select(F.col("src").alias("vid")).distinct()
    edges = _trimmed(materialise(graph.plain_edges().filter("src <> dst").distinct(), "core"))
    found = None
    while not edges.isEmpty():
        ids = edges.select(F.col("src").alias("vid")).distinct()
        colors = _spread(edges, ids.withColumn("color", F.col("vid")))
        one, two = colors.select(F.col("vid").alias("src"), F.col("color").alias("cs")), colors.select(F.col("vid").alias("dst"), F.col("color").alias("cd"))
        inside = materialise(edges.join(one, "src").join(two, "dst").filter("cs = cd").select(F.col("dst").alias("src"), F.col("src").alias("dst")), "inside")
        # against the edges, from each colour's own vertex
        back = new = materialise(colors.filter("vid = color"), "back")
        while True:
            step = inside.join(new, F.col("src") == F.col("vid")).select(F.col("dst").alias("vid"), "color").distinct()
            new, n = counted(step.join(back, "vid", "left_anti"), "back")
            if not n:
                break
            back = back.unionByName(new)
        back = materialise(back, "component")
        found = back if found is None else found.unionByName(back)
        gone = back.select("vid")
        rest = edges.join(gone.withColumnRenamed("vid", "src"), "src", "left_anti").join(gone.withColumnRenamed("vid", "dst"), "dst", "left_anti").select("src", "dst")
        edges = _trimmed(materialise(rest, "core"))
    vertices = graph.vertices.select("vid")
    if found is None:
        found = vertices.select("vid", F.col("vid").alias("color")).limit(0)
    sizes = found.groupBy("color").agg(F.count("*").alias("n"))
    known = found.join(sizes, "color")
    out = vertices.join(known, "vid", "left").join(loops.withColumn("loop", F.lit(True)), "vid", "left")
    return out.select("vid", F.coalesce("color", "vid").alias("comp"), (F.coalesce(F.col("n") > 1, F.lit(False)) | F.coalesce("loop", F.lit(False))).alias("cyclic"))
