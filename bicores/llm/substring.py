"""Substring dedup: hash normalised units of text, group digests over all documents, keep the earliest occurrence, cut out the rest with their offsets.

Units are lines, paragraphs, or lines refined into sentences, each with the white space after it, so that the units of a text make up the whole text; a line that repeats goes with all its sentences. Units of fewer than
``min_words`` words and fewer than MIN_SIGNS signs never count (text without spaces counts by its signs): such sentences are joined with the next ones of their line first, such lines and paragraphs stay. A unit is normalised to lower case with single spaces and hashed to 128 bits. Occurrences rank by document id (nulls last),
offset, then text.

Null and empty texts have no units and come back as they are. Repeated rows (same id and text) are one document: all keep what the first keeps. A very common unit is pre-aggregated, and its occurrences
meet their first one in a join that Spark can split; no task holds a unit's occurrences together. An empty table gives an empty result. Extra columns pass through, but for ``removed``, which is set.
"""

from __future__ import annotations

import re

import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm.store import bounded_batches, persisted, released

UNITS = {
    "line": re.compile(r"[^\n]*\n+|[^\n]+"),
    "paragraph": re.compile(r"(?:[^\n]+\n?)+\n*|\n+"),
    "sentence": re.compile(r"[^\n.!?\u3002\uff01\uff1f\uff0e]*[\n.!?\u3002\uff01\uff1f\uff0e]+[ \t\r\f\v]*|[^\n.!?\u3002\uff01\uff1f\uff0e]+"),
}
MIN_WORDS, MIN_SIGNS = 6, 40
#: Offsets in code points, and in bytes of UTF-8, by which text is cut in one pass.
SPANS = "doc long, text_key long, start int, end int, first_byte int, end_byte int, digest binary"
COLUMNS = [x.split()[0] for x in SPANS.split(", ")]


def unit_spans(text: str, unit: str = "sentence", min_words: int = MIN_WORDS):
    """(start, end, normalised) of each unit that counts."""
    start, words, signs = 0, [], 0
    for match in UNITS[unit].finditer(text):
        part, end = match.group(), match.end()
        some = part.lower().split()
        words += some
        signs += sum(map(len, some))
        if len(words) >= min_words or signs >= MIN_SIGNS:
            yield start, end, " ".join(words)
        elif unit == "sentence" and "\n" not in part:
            continue
        start, words, signs = end, [], 0


def span_rows(batches, unit: str, min_words: int):
    for batch in batches:
        rows = []
        for doc, key, text in zip(batch["doc"], batch["text_key"], batch["text"], strict=True):
            text, at, byte = text or "", 0, 0
            plain = text.isascii()
            for s, e, norm in unit_spans(text, unit, min_words):
                first = s if plain else byte + len(text[at:s].encode())
                at, byte = e, e if plain else first + len(text[s:e].encode())
                rows.append((doc, key, s, e, first, byte, xxhash.xxh3_128_digest(norm)))
            if len(rows) > 50_000:
                yield pd.DataFrame(rows, columns=COLUMNS).astype({"doc": "Int64"})
                rows = []
        yield pd.DataFrame(rows, columns=COLUMNS).astype({"doc": "Int64"})
    released()


def removed_spans(docs: DataFrame, unit: str = "sentence", min_words: int = MIN_WORDS, id_col="doc_id", text_col="text") -> DataFrame:
    """(doc, text_key, removed: [(start, end, first_byte, end_byte)] in order) of the documents that lose something."""
    bounded_batches(docs.sparkSession)
    texts = docs.select(F.col(id_col).cast("long").alias("doc"), F.xxhash64(text_col).alias("text_key"), F.col(text_col).alias("text")).where("text is not null")
    spans = persisted(texts.mapInPandas(lambda batches: span_rows(batches, unit, min_words), SPANS))
    rank = F.struct(F.coalesce("doc", F.lit(2**63 - 1)).alias("doc"), "start", "text_key")
    # stored, so that the join shuffles both sides and Spark can split a common unit's occurrences
    firsts = persisted(spans.groupBy("digest").agg(F.min(rank).alias("first"), F.count("*").alias("n")).where("n > 1").select("digest", "first"))
    again = spans.join(firsts, "digest").where(rank != F.col("first"))
    return again.groupBy("doc", "text_key").agg(F.array_sort(F.collect_set(F.struct("start", "end", "first_byte", "end_byte"))).alias("removed"))


def without(text, spans):
    """What stands before, between and after the spans. Pieces are slices of the text's bytes, so the time is the text's length."""
    raw, n = text.cast("binary"), F.size(spans)
    start = lambda i: F.when(i == 0, 0).otherwise(F.get(spans, i - 1)["end_byte"])
    end = lambda i: F.when(i == n, F.octet_length(text)).otherwise(F.get(spans, i)["first_byte"])
    pieces = F.filter(F.transform(F.sequence(F.lit(0), n), lambda i: F.struct(start(i).alias("s"), end(i).alias("e"))), lambda p: p["s"] < p["e"])
    return F.array_join(F.transform(pieces, lambda p: F.substring(raw, p["s"] + 1, p["e"] - p["s"]).cast("string")), "")


def dedup(docs: DataFrame, unit: str = "sentence", min_words: int = MIN_WORDS, id_col="doc_id", text_col="text") -> DataFrame:
    """docs with what is left of each text, and the removed spans of the original (null if none)."""
    spans = removed_spans(docs, unit, min_words, id_col, text_col).select(F.col("doc").alias("_span_doc"), F.col("text_key").alias("_span_key"), "removed")
    plain = docs.select(*[c for c in docs.columns if c != "removed"]).withColumn("_span_of", F.xxhash64(text_col))
    joined = plain.join(spans, F.col("_span_of").eqNullSafe(F.col("_span_key")) & F.col(id_col).eqNullSafe(F.col("_span_doc")), "left")
    cut = joined.withColumn(text_col, F.when(F.col("removed").isNull(), F.col(text_col)).otherwise(without(F.col(text_col), F.col("removed"))))
    return cut.withColumn("removed", F.transform("removed", lambda s: F.struct(s["start"], s["end"]))).drop("_span_of", "_span_doc", "_span_key")


def op3_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    gone = F.coalesce(F.aggregate("removed", F.lit(0), lambda n, s: n + s["end"] - s["start"]), F.lit(0))
    return dedup(docs).select("doc_id", "text", "removed", F.coalesce(F.size("removed"), F.lit(0)).alias("n_removed"), gone.alias("removed_chars"))
