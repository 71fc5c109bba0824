"""Graphs over the given tables. Every view reads its tables whole; what makes an edge sets the density."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.sources.graph import LabeledGraph, TypedGraph


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _part_labels(spark: SparkSession, sf_dir: str, scheme: str = "size") -> DataFrame:
    part = load(spark, sf_dir, "part")
    label = ((F.col("p_size") - 1) % 10) if scheme == "size" else F.regexp_extract("p_brand", r"(\d+)", 1).cast("int") * 4 + F.col("p_size") % 4
    return part.select(F.col("p_partkey").alias("id"), label.cast("string").alias("label"))


def coline(spark: SparkSession, sf_dir: str, same: tuple[str, ...] = ("l_linenumber",)) -> LabeledGraph:
    """Parts joined by lines of one order that agree on the columns `same`; 10 labels by size.

    Mean adjacency sizes on the tables: l_linenumber 17, l_tax 14, l_discount 11, (l_discount, l_returnflag) 4, l_quantity 2.
    """
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", *same).distinct()
    a, b = line.withColumnRenamed("l_partkey", "src"), line.withColumnRenamed("l_partkey", "dst")
    edges = a.join(b, ["l_orderkey", *same]).where("src <> dst").select("src", "dst").distinct()
    return LabeledGraph(_part_labels(spark, sf_dir), edges)


def coline_directed(spark: SparkSession, sf_dir: str, same: tuple[str, ...] = ("l_linenumber",), scheme: str = "brand") -> LabeledGraph:
    """The same pairs from the earlier to the later shipping date; 100 labels by brand and size, or 10 by size."""
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate", *same).distinct()
    a = line.select("l_orderkey", *same, F.col("l_partkey").alias("src"), F.col("l_shipdate").alias("at"))
    b = line.select("l_orderkey", *same, F.col("l_partkey").alias("dst"), F.col("l_shipdate").alias("then"))
    edges = a.join(b, ["l_orderkey", *same]).where("src <> dst and at < then").select("src", "dst").distinct()
    return LabeledGraph(_part_labels(spark, sf_dir, scheme), edges, True)


def copart(spark: SparkSession, sf_dir: str, m: int) -> LabeledGraph:
    """Parts of one order, of every m-th order: a density dial for tests; no registered query thins its tables so."""
    line = load(spark, sf_dir, "lineitem").where(F.col("l_orderkey") % m == 0).select("l_orderkey", "l_partkey").distinct()
    edges = line.withColumnRenamed("l_partkey", "src").join(line.withColumnRenamed("l_partkey", "dst"), "l_orderkey").where("src <> dst").select("src", "dst").distinct()
    return LabeledGraph(_part_labels(spark, sf_dir), edges)


def copart_directed(spark: SparkSession, sf_dir: str, m: int = 8, scheme: str = "size") -> LabeledGraph:
    line = load(spark, sf_dir, "lineitem").where(F.col("l_orderkey") % m == 0)
    a = line.select("l_orderkey", F.col("l_partkey").alias("src"), F.col("l_shipdate").alias("at")).distinct()
    b = line.select("l_orderkey", F.col("l_partkey").alias("dst"), F.col("l_shipdate").alias("then")).distinct()
    return LabeledGraph(_part_labels(spark, sf_dir, scheme), a.join(b, "l_orderkey").where("src <> dst and at < then").select("src", "dst").distinct(), True)


_SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]


def peer(spark: SparkSession, sf_dir: str, m: int = 1) -> LabeledGraph:
    """Customers of one nation who bought a part in common; 20 labels by segment and key. m thins the orders, for tests."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    orders = orders if m == 1 else orders.where(F.col("o_orderkey") % m == 0)
    customer = load(spark, sf_dir, "customer")
    segment = F.array_position(F.array(*map(F.lit, _SEGMENTS)), F.col("c_mktsegment")) - 1
    v = customer.select(F.col("c_custkey").alias("id"), (segment * 4 + F.col("c_custkey") % 4).cast("string").alias("label"))
    bought = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey").join(orders, "o_orderkey")
    bought = bought.join(customer.select(F.col("c_custkey").alias("o_custkey"), "c_nationkey"), "o_custkey").select("o_custkey", "l_partkey", "c_nationkey").distinct()
    edges = bought.withColumnRenamed("o_custkey", "src").join(bought.withColumnRenamed("o_custkey", "dst"), ["l_partkey", "c_nationkey"]).where("src <> dst").select("src", "dst").distinct()
    return LabeledGraph(v, edges)


def contact(spark: SparkSession, sf_dir: str, micros: int) -> LabeledGraph:
    """Users who act within `micros` of each other, bounds included; 10 labels. The interval join is an equality join on
    time buckets of that width with the next bucket added, and a residual test."""
    events = load(spark, sf_dir, "events").select("user_id", F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(ts as timestamp_ntz))").alias("t")).where("user_id is not null and t is not null")
    a = events.select(F.col("user_id").alias("src"), F.col("t"), F.expr(f"t div {micros}").alias("bucket"))
    b = events.select(F.col("user_id").alias("dst"), F.col("t").alias("u"), F.explode(F.expr(f"array(t div {micros} - 1, t div {micros})")).alias("bucket"))
    pairs = a.join(b, "bucket").where(f"u >= t and u - t <= {micros} and src <> dst").select("src", "dst")
    edges = pairs.union(pairs.select("dst", "src")).distinct()
    v = events.select(F.col("user_id").alias("id")).distinct().select("id", (F.col("id") % 10).cast("string").alias("label"))
    return LabeledGraph(v, edges)


_TYPES = {"customer": 1, "orders": 2, "part": 3, "supplier": 4, "nation": 5, "region": 6}
SHIFT = 1_000_000_000_000


def trade_typed(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Customers, orders, parts, suppliers, nations and regions, with a relation for each foreign key."""
    t = lambda name: load(spark, sf_dir, name)
    node = lambda kind, c: F.lit(_TYPES[kind] * SHIFT) + F.col(c).cast("bigint")
    keys = {"customer": "c_custkey", "orders": "o_orderkey", "part": "p_partkey", "supplier": "s_suppkey", "nation": "n_nationkey", "region": "r_regionkey"}
    relations = {}
    for table, (a, x), (b, y) in (
        ("orders", ("customer", "o_custkey"), ("orders", "o_orderkey")),
        ("lineitem", ("orders", "l_orderkey"), ("part", "l_partkey")),
        ("lineitem", ("orders", "l_orderkey"), ("supplier", "l_suppkey")),
        ("lineitem", ("part", "l_partkey"), ("supplier", "l_suppkey")),
        ("customer", ("customer", "c_custkey"), ("nation", "c_nationkey")),
        ("supplier", ("supplier", "s_suppkey"), ("nation", "s_nationkey")),
        ("nation", ("nation", "n_nationkey"), ("region", "n_regionkey")),
    ):
        relations[a, b] = t(table).select(node(a, x).alias("src"), node(b, y).alias("dst"))
    return TypedGraph({kind: t(kind).select(node(kind, key).alias("id")) for kind, key in keys.items()}, relations)


def trade(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Customers, orders, parts, suppliers, nations and regions, typed, with the foreign keys as edges."""
    typed = trade_typed(spark, sf_dir)
    v = reduce(DataFrame.union, (rows.select("id", F.lit(kind).alias("label")) for kind, rows in typed.vertices.items()))
    e = reduce(DataFrame.union, (rows.distinct() for rows in typed.relations.values()))
    return LabeledGraph(v, e.union(e.select("dst", "src")).distinct())


def dialog(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Turns of conversations, each to the next turn; labels are roles. Ids are conv_id * 1000 + turn."""
    c = load(spark, sf_dir, "conversations").where("conv_id is not null and turn is not null and role is not null")
    v = c.select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), F.col("role").alias("label"))
    e = c.select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), "conv_id", (F.col("turn") + 1).alias("turn")).join(c.select("conv_id", "turn"), ["conv_id", "turn"])
    return LabeledGraph(v, e.select("src", (F.col("conv_id") * 1000 + F.col("turn")).alias("dst")), True)


def page_links(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Pages and the distinct addresses they link to; labels page and target; ids of addresses are hashes."""
    pages = load(spark, sf_dir, "pages")
    links = pages.select(F.col("page_id").alias("src"), F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]+)"'), F.lit(1))).alias("url"))
    e = links.select("src", F.expr("xxhash64(url) | (1L << 62)").alias("dst")).distinct()
    v = pages.select(F.col("page_id").alias("id"), F.lit("page").alias("label")).union(e.select("dst", F.lit("target")).distinct())
    return LabeledGraph(v, e, True)


def doc_overlap(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Documents of one source joined by a line that both have (lines of 20 characters up); labels are languages."""
    docs = load(spark, sf_dir, "documents").where("doc_id is not null and text is not null")
    lines = docs.select("doc_id", "source", F.explode(F.split("text", "\n")).alias("line")).where("length(line) >= 20")
    keyed = lines.select("doc_id", "source", F.xxhash64("line").alias("k"), F.md5("line").alias("m")).distinct()
    pairs = keyed.withColumnRenamed("doc_id", "src").join(keyed.withColumnRenamed("doc_id", "dst"), ["source", "k", "m"]).where("src <> dst").select("src", "dst").distinct()
    return LabeledGraph(docs.select(F.col("doc_id").alias("id"), F.coalesce("lang", F.lit("")).alias("label")).distinct(), pairs)


def similarity(spark: SparkSession, sf_dir: str, least: float = 0.5) -> LabeledGraph:
    """Vectors of equal label whose cosine is at least `least`; all pairs within a label, by equality join."""
    e = load(spark, sf_dir, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("x"))
    norm = F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, v: s + v * v))
    unit = e.select("vec_id", "label", F.transform("x", lambda v: v / norm).alias("x"))
    a, b = unit.select(F.col("vec_id").alias("src"), "label", F.col("x").alias("p")), unit.select(F.col("vec_id").alias("dst"), "label", F.col("x").alias("r"))
    dot = F.aggregate(F.zip_with("p", "r", lambda u, v: u * v), F.lit(0.0), lambda s, v: s + v)
    edges = a.join(b, "label").where(F.col("src") < F.col("dst")).where(dot >= least).select("src", "dst")
    return LabeledGraph(e.select(F.col("vec_id").alias("id"), F.col("label").cast("string").alias("label")), edges.union(edges.select("dst", "src")))
