"""From raw documents to packed bins, in five stages; each stage's result is written and read again as the next one's input."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sampleforge.llm.common import Scratch
from sampleforge.llm.minhash_forest import Forest, near_duplicates
from sampleforge.llm.packing import pack
from sampleforge.llm.secret_scan import find_secrets, redacted
from sampleforge.llm.tiling import uncontaminated
from sampleforge.llm.toxicity import fold, learn, with_scores
from sampleforge.llm.toxicity import Grammar

TOXIC = 0.3  # score from which a document is rejected
BROADCAST_IDS = 1_000_000


def _whole(docs: DataFrame) -> DataFrame:
    """What operators read, and the row as it is: other columns cannot clash with theirs."""
    return docs.select("doc_id", "text", F.struct(*docs.columns).alias("__row"))


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents with a toxicity score of TOXIC or more. Null and empty texts score 0 and stay, as do repeated rows and
    rows without an id; without labels nothing is rejected."""
    g = Grammar()
    lexicon = learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet").where(fold() != 2), g)
    scored = with_scores(_whole(docs), lexicon, g, keep=("__row",))
    return scored.where(F.col("score") < TOXIC).select("__row.*")


def near_duplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of least id of each group of near duplicates (five words, 80 %).

    Decisions are by id and text: where rows repeat an id with other texts, the text of least hash goes by the id and each other one
    counts as a document of its own, after all ids (from 2**62), so no text is lost with another. Of rows equal in id and
    text one stays, that of least hash. Rows without an id stay. Null and empty texts are in no group; an empty table stays
    empty.
    """
    named = docs.select(F.struct(*docs.columns).alias("__row"), F.col("doc_id").alias("__id"), F.col("text").cast("string").alias("__text"))
    named = named.withColumn("__t", F.xxhash64(F.coalesce("__text", F.lit(""))))
    again = named.where("__id is not null").groupBy("__id").agg(F.count("*").alias("__n"), F.min("__t").alias("__first")).where("__n > 1").select("__id", "__first")
    few = again.limit(BROADCAST_IDS + 1).count()
    if few:
        named = named.join(F.broadcast(again) if few <= BROADCAST_IDS else again, "__id", "left")
        other = F.lit(1 << 62) + F.xxhash64("__id", "__t").bitwiseAND((1 << 61) - 1)
        named = named.withColumn("__sid", F.when(F.col("__first") != F.col("__t"), other).otherwise(F.col("__id").cast("long")))
    else:
        named = named.withColumn("__sid", F.col("__id").cast("long"))
    gone = near_duplicates(named.select(F.col("__sid").alias("doc_id"), F.col("__text").alias("text")), Forest()).where("not kept").select(F.col("doc_id").alias("__sid")).distinct()
    small = gone.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    kept = named.join(F.broadcast(gone) if small else gone, "__sid", "left_anti")
    if not few:
        return kept.select("__row.*")
    once = kept.where("__first is not null").groupBy("__sid").agg(F.min_by("__row", F.xxhash64("__row")).alias("__row"))
    return kept.where("__first is null").select("__row").unionByName(once.select("__row")).select("__row.*")


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that cover half of a benchmark item's words. Null and empty texts stay, repeated rows are judged alike; an
    empty benchmark drops nothing."""
    return uncontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces secrets by a mark and counts the characters anew, where there is a column n_chars; texts without secrets stay as they
    are, null texts become empty ones."""
    found = find_secrets(_whole(docs), keep=("__row",)).select("__row", redacted(F.col("text"), F.col("spans")).alias("text"))
    new = {"text": F.col("text")}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.length("text").cast(docs.schema["n_chars"].dataType)
    return found.select(*[new.get(c, F.col(f"__row.`{c}`")).alias(c) for c in docs.columns])


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs what is left into bins: a row for each piece, one piece of length 0 for a text without words."""
    return pack(docs)


STAGES = [("toxicity", toxicity), ("near_duplicates", near_duplicate), ("decontamination", decontamination), ("secrets", secrets), ("packing", packing)]

# The first stage learns from labels, which SQL cannot express; tests compare all stages with plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents: the rows of the last."""
    scratch, docs = Scratch(spark, "pipeline"), spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.write(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
