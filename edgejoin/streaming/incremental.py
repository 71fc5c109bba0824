"""Matching over edges that arrive: the delta rule, and stream sources of edges."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.operators.match import schema_of
from edgejoin.plans.query import QueryGraph
from edgejoin.sources.graph import LabeledGraph
from edgejoin.baselines.local_dfs import connected_order
from edgejoin.baselines.methods import steps_along
from edgejoin.operators.joining import join_candidate_edges


def delta_matches(q: QueryGraph, vertices: DataFrame, old: DataFrame, new: DataFrame, directed: bool = False) -> DataFrame:
    """Matches of the graph of old and new edges that use a new one, each once.

    Of query edges e1 ... em, the i-th part takes ei from the new edges, earlier ones from the old, later ones from both.
    old and new hold an undirected edge in both orientations and share no edge.
    """
    both = old.union(new)
    label = lambda c: vertices.select(F.col("id").alias(c), F.col("label").alias(f"l_{c}"))

    def slice_of(edges: DataFrame, e: int) -> DataFrame:
        a, b = q.edges[e]
        rows = edges.join(label("src"), "src").join(label("dst"), "dst").where((F.col("l_src") == q.labels[a]) & (F.col("l_dst") == q.labels[b]))
        return rows.select(F.lit(e).alias("qe"), "src", "dst")

    out = None
    for i, (a, _) in enumerate(q.edges):
        ce = None
        for e in range(len(q.edges)):
            part = slice_of(new if e == i else old if e < i else both, e)
            ce = part if ce is None else ce.union(part)
        rest = connected_order(q, a, lambda v, b=q.edges[i][1]: v != b)
        steps = steps_along(q, rest)
        found = join_candidate_edges(q, ce, steps)
        out = found if out is None else out.union(found)
    return out if out is not None else vertices.sparkSession.createDataFrame([], schema_of(q))


def incremental_match(q: QueryGraph, vertices: DataFrame, edges: DataFrame, state: str, directed: bool = False):
    """Starts a query over a stream of edges (src, dst): each batch's new matches go to state/matches, its edges to state/edges.

    A batch that runs again after a failure overwrites its own part, so each match is written once.
    """
    spark = vertices.sparkSession

    def step(batch: DataFrame, number: int) -> None:
        rows = batch.select("src", "dst").where("src <> dst")
        rows = rows if directed else rows.union(rows.select("dst", "src"))
        parts = [f"{state}/edges/batch={k}" for k in range(number)]
        old = spark.read.schema("src bigint, dst bigint").parquet(*parts) if parts else spark.createDataFrame([], "src bigint, dst bigint")
        fresh = rows.distinct().join(old, ["src", "dst"], "left_anti")
        fresh.write.mode("overwrite").parquet(f"{state}/edges/batch={number}")
        fresh = spark.read.schema("src bigint, dst bigint").parquet(f"{state}/edges/batch={number}")
        delta_matches(q, vertices, old, fresh, directed).write.mode("overwrite").parquet(f"{state}/matches/batch={number}")

    return edges.writeStream.foreachBatch(step).option("checkpointLocation", f"{state}/progress").trigger(availableNow=True).start()


def event_stream(spark: SparkSession, folder: str) -> DataFrame:
    """Events of a folder of Parquet files as a stream, with a watermark of an hour."""
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")


def contact_stream(events: DataFrame, seconds: int) -> DataFrame:
    """src, dst, ts of users who act within `seconds`: a stream-stream interval join."""
    a = events.select(F.col("user_id").alias("src"), F.col("ts").alias("t"))
    b = events.select(F.col("user_id").alias("dst"), F.col("ts").alias("u"))
    near = F.expr(f"u between t and t + interval {seconds} seconds and src <> dst")
    return a.withWatermark("t", "1 hour").join(b.withWatermark("u", "1 hour"), near).select("src", "dst", F.col("t").alias("ts"))


def windowed_edges(edges: DataFrame, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Edges (src, dst, ts) of each tumbling or sliding window, each once a window."""
    return edges.groupBy(F.window("ts", width, slide) if slide else F.window("ts", width), "src", "dst").agg(F.count("*").alias("n"))


def session_edges(edges: DataFrame, gap: str = "10 minutes") -> DataFrame:
    return edges.groupBy(F.session_window("ts", gap), "src", "dst").agg(F.count("*").alias("n"))


def degree_state(edges: DataFrame) -> DataFrame:
    """Running number of edges of each source, for update mode."""
    return edges.groupBy("src").agg(F.count("*").alias("degree"))


def distinct_edges(edges: DataFrame) -> DataFrame:
    """Edges less those seen within the watermark of ts."""
    return edges.dropDuplicatesWithinWatermark(["src", "dst"])


def replay(q: QueryGraph, g: LabeledGraph, folder: str, batches: int) -> DataFrame:
    """All matches of g, found by streaming its edges in `batches` files: the batch result, by the delta rule."""
    state = f"{folder.rstrip('/')}/replay-{uuid.uuid4().hex}"
    # Both orientations of an edge arrive together.
    key = F.pmod(F.xxhash64(F.least("src", "dst"), F.greatest("src", "dst")), F.lit(batches))
    kept = g.kept()
    for k in range(batches):
        kept.edges.where(key == k).write.mode("append").parquet(f"{state}/incoming")
    stream = g.spark.readStream.schema("src bigint, dst bigint").option("maxFilesPerTrigger", 1).parquet(f"{state}/incoming")
    query = incremental_match(q, kept.vertices, stream, state, g.directed)
    query.awaitTermination()
    if query.exception() is not None:
        raise query.exception()
    return g.spark.read.schema(schema_of(q)).parquet(f"{state}/matches").select(*(f"u{v}" for v in q.vertices))
