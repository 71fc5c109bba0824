"""Mixing sources to target weights by weighted sampling without replacement.

Each document has the key -ln(u) / w, with u in (0, 1] from the MD5 of its id and w its quality weight; within a source,
documents in the order of keys are a weighted sample without replacement, however many are taken. A source's budget of
tokens is its share of the total. Whole epochs of the source come first; what is left of the budget takes documents in the
order of keys while the running sum of tokens stays within it.

The order is (key, doc_id), and rows equal in both form a tie that is taken whole or not. So what is taken of a source is
known from one cutoff, and the texts are never moved: the sums are made of light rows, the cutoffs joined back by source.
Running sums are of two levels, within classes of keys and over the classes, so that no task sorts a source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgejoin.functions.session import cut
from edgejoin.llm.text import small_side

POWER = 0.8
UNLABELLED, GOOD, BAD = 0.6, 1.0, 0.25
CLASSES = 4096
#: Sources up to this many are joined by broadcast; beyond it Spark chooses.
BROADCAST_SOURCES = 100_000


def uniform(column: Column) -> Column:
    """In (0, 1], from the first 48 bits of the MD5 of a string; the same in any engine."""
    return (F.conv(F.substring(F.md5(column), 1, 12), 16, 10).cast("double") + 1.0) / F.lit(float(1 << 48))


def keyed(docs: DataFrame, labels: DataFrame | None) -> DataFrame:
    """docs with __source, __id, __tokens and __key.

    Tokens are words parted by white space, 1 at least; a null source is a source of its own; a document without an id is
    known by the MD5 of its text. The weight is GOOD or BAD by the label's quality, UNLABELLED without one.
    """
    words = F.greatest(F.size(F.split(F.trim(F.regexp_replace(F.coalesce(F.col("text").cast("string"), F.lit("")), r"[\x00-\x20]+", " ")), " ")), F.lit(1))
    ident = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("t"), F.md5(F.coalesce(F.col("text").cast("string"), F.lit("")))))
    out = docs.withColumns({"__source": F.coalesce(F.col("source").cast("string"), F.lit("")), "__id": ident, "__tokens": words.cast("bigint")})
    if labels is None:
        weight = F.lit(UNLABELLED)
    else:
        marks = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").cast("string").alias("__id")).agg(F.min("quality").alias("__quality"))
        out = out.join(small_side(marks), "__id", "left")
        weight = F.when(F.col("__quality") >= 1, GOOD).when(F.col("__quality") < 1, BAD).otherwise(UNLABELLED)
    return out.withColumn("__key", -F.log(uniform(F.col("__id"))) / weight).drop("__quality")


def budgets(light: DataFrame, targets: dict[str, float] | None = None, power: float = POWER) -> DataFrame:
    """source, its tokens, budget, whole epochs and remainder.

    targets: the share of each source, normalised; without it, shares follow tokens ** power. The total is the least that
    gives every source with a positive share one whole epoch, so that mixing adds copies and drops no document.
    """
    totals = light.groupBy("__source").agg(F.sum("__tokens").alias("source_tokens"))
    if targets is None:
        raised = F.pow(F.col("source_tokens").cast("double"), F.lit(power))
    else:
        pairs = [F.lit(x) for item in targets.items() for x in item]
        raised = F.coalesce(F.create_map(*pairs)[F.col("__source")].cast("double"), F.lit(0.0))
    shared = totals.withColumn("raised", raised)
    most = shared.where("raised > 0").agg(F.max(F.col("source_tokens") / F.col("raised")).alias("scale"))
    budget = F.floor(F.round(F.col("raised") * F.coalesce(F.col("scale"), F.lit(0.0)), 3)).cast("bigint")
    sized = shared.crossJoin(F.broadcast(most)).withColumn("budget", budget)  # one row of sums
    return sized.select("__source", "source_tokens", "budget", F.floor(F.col("budget") / F.col("source_tokens")).cast("bigint").alias("epochs"), (F.col("budget") % F.col("source_tokens")).alias("remainder"))


def cutoffs(light: DataFrame, plan: DataFrame) -> DataFrame:
    """source, epochs, and the last (key, id) that the remainder takes; null where it takes none."""
    # 1 - exp(-key) grows with the key and lies in [0, 1): classes follow the order.
    classed = light.withColumn("class", F.least(F.floor((1 - F.exp(-F.col("__key"))) * CLASSES), F.lit(CLASSES - 1)))
    sums = classed.groupBy("__source", "class").agg(F.sum("__tokens").alias("tokens"))
    before = Window.partitionBy("__source").orderBy("class").rowsBetween(Window.unboundedPreceding, -1)
    runs = sums.withColumn("before", F.coalesce(F.sum("tokens").over(before), F.lit(0))).join(plan, "__source")
    edge = runs.where("before <= remainder and before + tokens > remainder").select("__source", "class", "before", "remainder")
    below = runs.where("before + tokens <= remainder").groupBy("__source").agg(F.max("class").alias("last_class"))
    inside = classed.join(edge, ["__source", "class"])
    tied = Window.partitionBy("__source").orderBy("__key", "__id").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    taken = inside.withColumn("upto", F.col("before") + F.sum("__tokens").over(tied)).where("upto <= remainder")
    last = taken.groupBy("__source").agg(F.max(F.struct(F.col("__key").alias("k"), F.col("__id").alias("i"))).alias("last"))
    return plan.select("__source", "epochs").join(below, "__source", "left").join(last, "__source", "left")


def lightened(docs: DataFrame, labels: DataFrame | None) -> DataFrame:
    """doc_id, source, key and tokens of each row, from reliable storage: the only pass over the texts that sums need."""
    return cut(keyed(docs, labels).select("doc_id", "__source", "__id", "__key", "__tokens"))


def mixed(rows: DataFrame, light: DataFrame, targets: dict[str, float] | None = None, power: float = POWER) -> DataFrame:
    """rows (of keyed or lightened) with __epochs and __extra (whether the remainder takes the row).

    Every row comes back once; __epochs plus __extra is the number of times that the mix holds it. Of an empty table the
    result is empty.
    """
    last = cutoffs(light, budgets(light, targets, power))
    few = last.take(BROADCAST_SOURCES + 1)
    known = F.broadcast(rows.sparkSession.createDataFrame(few, last.schema)) if len(few) <= BROADCAST_SOURCES else last
    place = F.least(F.floor((1 - F.exp(-F.col("__key"))) * CLASSES), F.lit(CLASSES - 1))
    extra = (place <= F.coalesce(F.col("last_class"), F.lit(-1))) | (
        F.col("last").isNotNull() & ((F.col("__key") < F.col("last.k")) | ((F.col("__key") == F.col("last.k")) & (F.col("__id") <= F.col("last.i"))))
    )
    return rows.join(known, "__source").withColumn("__extra", F.coalesce(extra, F.lit(False)).cast("int")).withColumnRenamed("epochs", "__epochs").drop("last", "last_class")


def op3_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, source, tokens, key and the number of copies of each document that the mix holds."""
    light = lightened(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    out = mixed(light, light)
    return out.select("doc_id", F.col("__source").alias("source"), F.col("__tokens").alias("tokens"), F.round("__key", 9).alias("key"), F.col("__epochs").alias("epochs"), F.col("__extra").cast("bigint").alias("extra"), (F.col("__epochs") + F.col("__extra")).alias("copies")).where("copies > 0")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows of docs, each as often as the mix holds it."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    out = mixed(keyed(docs, labels), lightened(docs, labels))
    copies = F.explode(F.expr("sequence(1, cast(__epochs + __extra as int))"))
    return out.where("__epochs + __extra > 0").select(*(F.col(f"`{c}`") for c in docs.columns), copies.alias("__copy")).drop("__copy")


QUERIES = {"op3_source_mixing": op3_source_mixing}

_WORDS = r"greatest(len(string_split(trim(regexp_replace(coalesce(text, ''), '[\x00-\x20]+', ' ', 'g')), ' ')), 1)"
SQL = rf"""
WITH marks AS (SELECT CAST(doc_id AS VARCHAR) AS id, min(quality) AS quality FROM labels WHERE doc_id IS NOT NULL AND quality IS NOT NULL GROUP BY 1),
keyed AS (
  SELECT d.doc_id, coalesce(d.source, '') AS source, CAST({_WORDS} AS BIGINT) AS tokens, CAST(d.doc_id AS VARCHAR) AS id,
         -ln((CAST(CAST('0x' || substr(md5(CAST(d.doc_id AS VARCHAR)), 1, 12) AS BIGINT) AS DOUBLE) + 1.0) / 281474976710656.0)
           / CASE WHEN m.quality >= 1 THEN {GOOD} WHEN m.quality < 1 THEN {BAD} ELSE {UNLABELLED} END AS key
  FROM documents d LEFT JOIN marks m ON m.id = CAST(d.doc_id AS VARCHAR)),
totals AS (SELECT source, CAST(sum(tokens) AS BIGINT) AS source_tokens, pow(CAST(sum(tokens) AS DOUBLE), {POWER}) AS raised FROM keyed GROUP BY 1),
plan AS (
  SELECT source, source_tokens, CAST(floor(round(raised * (SELECT max(source_tokens / raised) FROM totals), 3)) AS BIGINT) AS budget FROM totals),
summed AS (SELECT k.*, budget // source_tokens AS epochs, budget % source_tokens AS remainder,
         sum(tokens) OVER (PARTITION BY k.source ORDER BY key, id RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto
  FROM keyed k JOIN plan USING (source))
SELECT doc_id, source, tokens, round(key, 9) AS key, epochs, CAST(upto <= remainder AS BIGINT) AS extra, epochs + CAST(upto <= remainder AS BIGINT) AS copies
FROM summed WHERE epochs + CAST(upto <= remainder AS BIGINT) > 0
"""
ORACLE = {"op3_source_mixing": SQL}
