"""Document fingerprints by consistent weighted sampling, in DataFrame functions only.

The terms of a text are its words (runs of signs other than ASCII white space) and weigh as often as they occur. Every sample draws, for each term, two gamma variates and a uniform
one from hashes of term and sample; they fix the level of the term's weight and its rank, and the term of lowest rank is the sample. Two texts agree on a sample with the probability of their generalised Jaccard similarity,
so the share of equal samples estimates it. A fingerprint is the row of samples, 24 bits each, as hex digits.

Null text counts as empty. Texts without a word have the fingerprint of f digits, alike among themselves and unlike all others. Equal texts have equal fingerprints. Rows that repeat an id and text give one
row each. The next document is that of the next larger id, after the largest that of the smallest; of rows that share that id, the one whose text has the least hash. A null id has no next document: nothing replaces the
end of its text, and its likeness to the next is 0. Very long texts are read whole: each is a row of its distinct words. An empty table gives an empty result. Other columns aren't read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicores.llm.store import persisted

SAMPLES, BLOCK = 40, 4
SPACE = r"[\x20\x09-\x0D]+"


def draws(term: Column, sample: Column) -> tuple[Column, Column, Column]:
    """Gamma(2, 1), the logarithm of another, and uniform in [0, 1)."""
    one = F.xxhash64(term, sample)
    two = F.xxhash64(one)
    bits = lambda h, at, n: (F.shiftrightunsigned(h, at).bitwiseAND(F.lit(2**n - 1)) + F.lit(0.5)) * F.lit(2.0**-n)
    return -F.log(bits(one, 0, 21) * bits(one, 21, 21)), F.log(-F.log(bits(two, 0, 32) * bits(two, 32, 32))), F.shiftrightunsigned(one, 42) * F.lit(2.0**-22)


def ranked(term: Column, log_weight: Column, r: Column, log_c: Column, beta: Column) -> Column:
    """Rank (high bits) and identity (low 24 bits) of a term at its level: the least is the sample."""
    level = F.floor(log_weight / r + beta)
    rank = log_c - r * (level - beta + 1)
    return F.shiftleft(((rank + 128) * F.lit(2.0**30)).cast("long"), 24).bitwiseOR(F.xxhash64(term, level).bitwiseAND(F.lit(2**24 - 1)))


def signatures(terms: DataFrame, keys: list[str], weights: list[str], samples: int = SAMPLES) -> DataFrame:
    """(keys, sig_<weight>: array of the samples) from (keys, term long, weights double, 0 or null: absent).

    A text's samples are minima, pre-aggregated; if terms are partitioned by some of the keys, nothing is shuffled. Blocks of samples are rows of their own, which keeps the compiled code small."""
    block = F.explode(F.array(*[F.lit(i) for i in range(0, samples, BLOCK)])).alias("block")
    rows = terms.select(*keys, "term", *[F.when(F.col(w) > 0, F.log(w)).alias(f"log_{w}") for w in weights], block)
    # draws are common subexpressions of the minima only as long as no branch guards them; an absent term's null logarithm makes its rank null
    least = [F.min(ranked(F.col("term"), F.col(f"log_{w}"), *draws(F.col("term"), F.col("block") + i))).alias(f"s{k}_{i}") for i in range(BLOCK) for k, w in enumerate(weights)]
    minima = rows.groupBy(*keys, "block").agg(*least)
    names = [f"s{k}_{i}" for k in range(len(weights)) for i in range(BLOCK)]
    blocks = minima.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("block", *names))).alias("blocks"))
    low = lambda c: F.coalesce(c.bitwiseAND(F.lit(2**24 - 1)), F.lit(-1)).cast("int")

    def row(k: int) -> Column:
        return F.flatten(F.transform("blocks", lambda b: F.array(*[low(b[f"s{k}_{i}"]) for i in range(BLOCK)])))

    return blocks.select(*keys, *[row(k).alias(f"sig_{w}") for k, w in enumerate(weights)])


def hexed(sig: Column) -> Column:
    return F.array_join(F.transform(sig, lambda x: F.lower(F.lpad(F.hex(x.bitwiseAND(F.lit(2**24 - 1)).cast("long")), 6, "0"))), "")


def likeness(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda n, x: n + x) / F.size(a).cast("double")


def next_ids(ids: DataFrame) -> DataFrame:
    """(doc_id, next_id) of distinct non-null ids: inside range partitions by a window, across them by the few smallest ids of each."""
    dealt = persisted(ids.repartitionByRange("doc_id").withColumn("slice", F.spark_partition_id()))
    edges = dealt.groupBy("slice").agg(F.min("doc_id").alias("low"))
    by_low = Window.orderBy("low")
    everything = by_low.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    after = edges.select("slice", F.coalesce(F.lead("low").over(by_low), F.first("low").over(everything)).alias("after"))
    inside = dealt.withColumn("inside", F.lead("doc_id").over(Window.partitionBy("slice").orderBy("doc_id")))
    return inside.join(after, "slice").select("doc_id", F.coalesce("inside", "after").alias("next_id"))


def fingerprints(docs: DataFrame, id_col="doc_id", text_col="text", samples: int = SAMPLES) -> DataFrame:
    """Per row of docs: its fingerprint, that of its edited text, and the likenesses; the contract's columns."""
    # a row's identity is (doc_id, key), never null: rows without id get 0 and a key of another kind
    told, text = F.col(id_col).cast("long"), F.coalesce(text_col, F.lit(""))
    base = docs.select(F.coalesce(told, F.lit(0)).alias("doc_id"), F.when(told.isNull(), F.xxhash64(text, F.lit(1))).otherwise(F.xxhash64(text)).alias("key"), told.isNull().alias("no_id"), text.alias("text"))
    rows = persisted(base.groupBy("doc_id", "key", "no_id").agg(F.max(F.length("text")).alias("n"), F.count("*").alias("times")))
    heads = rows.where("not no_id").groupBy("doc_id").agg(F.min(F.struct("key", "times")).alias("head"))
    following = next_ids(heads.select("doc_id")).join(heads.select(F.col("doc_id").alias("next_id"), F.col("head.key").alias("next_key"), F.col("head.times").alias("next_times")), "next_id").withColumn("no_id", F.lit(False))
    wanted = persisted(rows.join(following, ["doc_id", "no_id"], "left").withColumn("quarter", F.floor(F.col("n") / 4).cast("int")))

    texts_of = base.select("doc_id", "key", "text")
    asks = wanted.select(F.col("doc_id").alias("for_id"), F.col("key").alias("for_key"), F.col("next_id").alias("doc_id"), F.col("next_key").alias("key"), "n", "quarter", (F.col("times") * F.coalesce("next_times", F.lit(1))).alias("seen"))
    pieces = asks.join(texts_of, ["doc_id", "key"], "left").select(F.col("for_id").alias("doc_id"), F.col("for_key").alias("key"), "n", "quarter", "seen", F.coalesce(F.substring("text", F.lit(1), F.col("quarter")), F.lit("")).alias("piece"))
    both = texts_of.join(pieces, ["doc_id", "key"]).select("doc_id", "key", "seen", "text", F.concat(F.substring("text", F.lit(1), F.col("n") - F.col("quarter")), "piece").alias("edited"))

    texts = both.select("doc_id", "key", "seen", F.explode(F.array(F.struct(F.lit(0).alias("edit"), F.col("text").alias("t")), F.struct(F.lit(1).alias("edit"), F.col("edited").alias("t")))).alias("x"))
    words = texts.select("doc_id", "key", "seen", F.col("x.edit").alias("edit"), F.explode(F.split("x.t", SPACE)).alias("word")).where("word <> ''").select("doc_id", "key", "seen", "edit", F.xxhash64("word").alias("term"))
    counted = words.groupBy("doc_id", "key", "seen", "term").agg(F.sum(1 - F.col("edit")).alias("a"), F.sum("edit").alias("b"))
    terms = counted.select("doc_id", "key", "term", (F.col("a") / F.col("seen")).alias("own"), (F.col("b") / F.col("seen")).alias("edited"))
    sigs = persisted(signatures(terms, ["doc_id", "key"], ["own", "edited"], samples))

    empty = F.array_repeat(F.lit(-1), samples)
    digests = both.groupBy("doc_id", "key").agg(F.max(F.sha2("edited", 256)).alias("edited_sha256"))
    out = wanted.join(digests, ["doc_id", "key"]).join(sigs, ["doc_id", "key"], "left")
    out = out.join(sigs.select(F.col("doc_id").alias("next_id"), F.col("key").alias("next_key"), F.col("sig_own").alias("sig_next")), ["next_id", "next_key"], "left")
    own, edited, after = (F.coalesce(c, empty) for c in ("sig_own", "sig_edited", "sig_next"))
    return out.select(
        F.when(~F.col("no_id"), F.col("doc_id")).alias("doc_id"), F.col("n").cast("long").alias("n_chars"), "edited_sha256", hexed(own).alias("fingerprint"), hexed(edited).alias("edited_fingerprint"),
        likeness(own, edited).alias("near_edited"), F.when(F.col("next_id").isNull(), F.lit(0.0)).otherwise(likeness(own, after)).alias("near_next"), F.explode(F.array_repeat(F.lit(0), F.col("times").cast("int"))).alias("_copy"),
    ).drop("_copy")


def op6_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints(spark.read.parquet(f"{sf_dir}/documents.parquet"))
