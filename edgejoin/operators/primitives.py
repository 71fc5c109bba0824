"""Graph primitives as iterated joins: breadth-first levels, shortest paths, spanning forest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgejoin.functions.session import cut
from edgejoin.sources.graph import LabeledGraph


def bfs(g: LabeledGraph, start: int, most: int | None = None) -> DataFrame:
    """id, level of every vertex that can be reached."""
    seen = cut(g.vertices.where(F.col("id") == start).select("id", F.lit(0).alias("level")))
    front, level = seen, 0
    while (most is None or level < most) and front.take(1):
        level += 1
        ahead = front.join(g.edges.select(F.col("src").alias("id"), "dst"), "id").select(F.col("dst").alias("id")).distinct()
        front = cut(ahead.join(seen, "id", "left_anti").withColumn("level", F.lit(level)))
        seen = seen.union(front)
    return seen


def sssp(weighted: DataFrame, start: int) -> DataFrame:
    """id, distance over edges (src, dst, weight above 0), to the fixpoint."""
    best = cut(weighted.sparkSession.createDataFrame([(start, 0.0)], "id bigint, distance double"))
    front = best
    while front.take(1):
        ahead = front.join(weighted.withColumnRenamed("src", "id"), "id").groupBy(F.col("dst").alias("id")).agg(F.min(F.col("distance") + F.col("weight")).alias("distance"))
        joined = ahead.join(best.withColumnRenamed("distance", "before"), "id", "left")
        front = cut(joined.where("before is null or distance < before").select("id", "distance"))
        best = cut(best.union(front).groupBy("id").agg(F.min("distance").alias("distance")))
    return best


def apsp(weighted: DataFrame) -> DataFrame:
    """src, dst, distance of all pairs by repeated squaring; for small graphs, as the result has V squared rows."""
    best = cut(weighted.groupBy("src", "dst").agg(F.min("weight").alias("distance")))
    while True:
        two = best.alias("x").join(best.alias("y"), F.expr("x.dst = y.src and x.src <> y.dst")).select(F.col("x.src"), F.col("y.dst"), (F.col("x.distance") + F.col("y.distance")).alias("distance"))
        after = cut(best.union(two).groupBy("src", "dst").agg(F.min("distance").alias("distance")))
        if not after.exceptAll(best).take(1):
            return after
        best = after


def mst(weighted: DataFrame) -> DataFrame:
    """a, b, weight of a minimum spanning forest: every component takes its lightest edge out, ties by ends, until none is left."""
    e = cut(weighted.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), "weight").groupBy("a", "b").agg(F.min("weight").alias("weight")))
    part = cut(e.select(F.col("a").alias("id")).union(e.select("b")).distinct().withColumn("c", F.col("id")))
    chosen = e.limit(0)
    while True:
        named = e.join(part.select(F.col("id").alias("a"), F.col("c").alias("ca")), "a").join(part.select(F.col("id").alias("b"), F.col("c").alias("cb")), "b").where("ca <> cb")
        best = F.min(F.struct("weight", "a", "b", "ca", "cb")).alias("m")
        light = cut(named.select(F.col("ca").alias("c"), "weight", "a", "b", "ca", "cb").union(named.select(F.col("cb").alias("c"), "weight", "a", "b", "ca", "cb")).groupBy("c").agg(best).select("m.*").distinct())
        if not light.take(1):
            return chosen.distinct()
        chosen = cut(chosen.union(light.select("a", "b", "weight")))
        links = light.select("ca", "cb")
        while True:
            near = part.join(links.select(F.col("ca").alias("c"), F.col("cb").alias("o")).union(links.select("cb", "ca")), "c", "left").groupBy("c").agg(F.least(F.min("o"), F.first("c")).alias("n"))
            near = near.select("c", F.coalesce("n", "c").alias("n"))
            after = cut(part.join(near, "c").select("id", F.col("n").alias("c")))
            relinked = cut(links.join(near.select(F.col("c").alias("ca"), F.col("n").alias("na")), "ca").join(near.select(F.col("c").alias("cb"), F.col("n").alias("nb")), "cb").where("na <> nb").select(F.col("na").alias("ca"), F.col("nb").alias("cb")).distinct())
            part = after
            links = relinked
            if not links.take(1):
                break
