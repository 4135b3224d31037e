"""Mix sources to target weights: repetition rates from per-source sizes, then whole copies plus one seeded Bernoulli copy. DataFrame functions only.

Sizes are counts of maximal runs of characters other than ASCII white space. Null texts have size 0; null sources are a source of their
own, ranked last. A null id draws like the empty id; repeated rows share their id's draw. Very long texts are counted whole, in one pass. An empty table gives an empty result. Columns besides the named
ones pass through unread, whatever their names, but for those in ADDED, which the operator sets.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicores.llm.store import persisted

WORD = r"[^\x20\x09-\x0D]+"
ADDED = ("size", "source_size", "target", "copies")
#: Sources up to this number are broadcast (a few dozen bytes each); beyond it the rates are joined by shuffle, where Spark splits hot sources.
BROADCAST_SOURCES = 100_000


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def draw(doc_id: Column, seed: str) -> Column:
    """Uniform in [0, 1), a function of seed and id alone: the first 52 bits of an MD5."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit(""))))
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") / F.lit(float(2**52))


def targets(sizes: DataFrame, weights=(3, 1, 2), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size) -> with target: share of all words dealt by weight, no source above cap times its size.

    Dealing out the excess again and again ends where every target is the lesser of its cap and one level times its weight. Ranked by cap over weight, the capped
    sources come first, so the level is the first one that doesn't pass the next source's own ratio. One row per source goes through the windows."""
    by_name, by_ratio = Window.orderBy(F.col("source").asc_nulls_last()), Window.orderBy("ratio", "rank")
    before, everything = by_ratio.rowsBetween(Window.unboundedPreceding, -1), Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    total = lambda c: F.sum(c).over(everything)
    earlier = lambda c: F.coalesce(F.sum(c).over(before), F.lit(0))
    ranked = sizes.withColumn("rank", F.row_number().over(by_name)).withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), ((F.col("rank") - 1) % len(weights) + 1).cast("int")))
    ranked = ranked.withColumn("most", F.col("source_size") * F.lit(cap)).withColumn("ratio", F.col("most") / F.col("weight"))
    level = (total("source_size") * F.lit(share) - earlier("most")) / (total("weight") - earlier("weight"))
    leveled = ranked.withColumn("level", level).withColumn("fits", F.col("level") <= F.col("ratio"))
    found = leveled.withColumn("level", F.min_by("level", F.when(F.col("fits"), F.struct("ratio", "rank"))).over(everything))
    return found.select("source", "source_size", F.least(F.col("most"), F.col("level") * F.col("weight")).alias("target"))


def mix(docs: DataFrame, id_col="doc_id", text_col="text", source_col="source", weights=(3, 1, 2), share: float = 1.5, cap: float = 2.0, seed: str = "mix") -> DataFrame:
    """Each row of docs with its size, its source's size and target, and copies: how often the mix takes it."""
    sized = docs.withColumn("size", n_words(F.col(text_col)))
    sums = sized.groupBy(F.col(source_col).alias("source")).agg(F.sum("size").alias("source_size"))
    rates = persisted(targets(sums, weights, share, cap)).select(F.col("source").alias("_rate_of"), "source_size", "target")
    few = rates.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES
    plain = sized.select(*[c for c in sized.columns if c not in ("source_size", "target", "copies", "_rate_of")])
    joined = plain.join(F.broadcast(rates) if few else rates, plain[source_col].eqNullSafe(rates["_rate_of"])).drop("_rate_of")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    copies = F.floor(rate) + (draw(F.col(id_col), seed) < rate - F.floor(rate)).cast("long")
    return joined.withColumn("copies", copies.cast("long"))


def emit(mixed: DataFrame, columns: list[str]) -> DataFrame:
    """The rows of the mix itself: each document as often as it is taken."""
    return mixed.where("copies > 0").select(*columns, F.explode(F.array_repeat(F.lit(1), F.col("copies").cast("int"))).alias("_copy")).select(*columns)


def op2_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


RATES_SQL = r"""
sized AS (SELECT *, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM {docs}),
sums AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (SELECT *, [3, 1, 2][(row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1] AS weight, row_number() OVER (ORDER BY source ASC NULLS LAST) AS rk FROM sums),
leveled AS (SELECT *, 2.0::DOUBLE * source_size AS most, 2.0::DOUBLE * source_size / weight AS ratio,
  (1.5::DOUBLE * sum(source_size) OVER () - coalesce(sum(2.0::DOUBLE * source_size) OVER w, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER w, 0)) AS lv
  FROM ranked WINDOW w AS (ORDER BY 2.0::DOUBLE * source_size / weight, rk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
level AS (SELECT arg_min(lv, (ratio, rk)) AS lv FROM leveled WHERE lv <= ratio),
rates AS (SELECT source, source_size, least(most, level.lv * weight) AS target FROM leveled, level),
mixed AS (SELECT s.*, r.source_size, r.target, CASE WHEN r.source_size > 0 THEN r.target / r.source_size ELSE 0 END AS rate,
  ('0x' || substr(md5('mix:' || coalesce(s.doc_id::VARCHAR, '')), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE AS u
  FROM sized s JOIN rates r ON s.source IS NOT DISTINCT FROM r.source)"""

ORACLES = {"op2_mix": "WITH " + RATES_SQL.format(docs="documents") + " SELECT doc_id, size, source_size, target, size * (floor(rate) + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END)::BIGINT AS taken FROM mixed"}
