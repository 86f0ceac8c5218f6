"""Filtering stages of the corpus pipeline: each takes documents and returns those it keeps, in the same columns.

Rows that repeat an id are one document and stay or go together; rows with a null id are never near
duplicates. Empty tables pass through every stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, common, decontaminate, langid, line_templates, minhash


#: The stage links at 0.8; with 46 bands of 6 rows a pair at 0.8 shares none with a chance of about 1e-6.
NEAR = {"percent": 80, "bands": 46}


#: Rows of an Arrow batch, at most: batches of whole texts are what the JVM and the workers hold besides their heaps.
BATCH = 2_000


def modest(spark: SparkSession) -> None:
    """Lowers the session's rows of an Arrow batch to BATCH, from the first stage on; results do not depend on it."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH:
        spark.conf.set(name, BATCH)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents without a letter, those in which no language holds half the letters, and those in no learned language."""
    modest(spark)
    model = langid.fit(docs)
    if not model.langs:  # nothing to learn from: no document can be judged
        return docs
    return langid.identified(docs, model)


#: A document that lost lines goes if fewer characters are left than this and less than this share of its own.
LEFT = {"chars": 100, "share": 0.1}


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops recurring lines; a document of which no word, or only a scrap, is left goes with them."""
    modest(spark)
    (had,) = common.unused(docs, "_had")
    out = line_templates.drop_templates(docs.withColumn(had, F.length("text")))
    left = F.length("text")
    stays = F.col("text").rlike(r"[^\x20\x09-\x0D]") & ((left >= LEFT["chars"]) | (left >= LEFT["share"] * F.col(had)))
    return out.where((F.col("n_dropped") == 0) | stays).select(*[left.cast("long").alias(c) if c == "n_chars" else c for c in docs.columns])


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the smallest id of each component."""
    modest(spark)
    gone = minhash.near_duplicates(docs, params=NEAR).where(~F.col("kept")).select("doc_id").distinct()
    return docs.join(common.lean(gone, minhash.PARAMS["max_broadcast"], "near-gone"), "doc_id", "left_anti").select(*docs.columns)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a test item."""
    modest(spark)
    return decontaminate.clean(docs, common.table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, n_tokens and the ids of each whole text."""
    modest(spark)
    own = docs.select("doc_id", "lang", "source", "text")
    return bpe.encode(own, bpe.default_vocabulary(), params={"max_words": 80_000, "max_pairs": 200_000}).select("doc_id", "lang", "source", F.size("tokens").cast("long").alias("n_tokens"), "tokens")
