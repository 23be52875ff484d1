"""A corpus pipeline over ``documents``: language ID, near-duplicates, repeated passages, mixing, packing.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept and, but for the last, returns
the columns of ``documents``.  :func:`run` writes every stage's rows as Parquet to the shared folder and
reads them again for the next one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from distsky.llm import language_id, mixing, packing, simhash_dedup, substring_dedup
from distsky.llm.shared import documents, written

#: A document is rejected if it has no letters or if no language reaches this probability.
LEAST_SCORE = 0.5


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects texts without a language; labels that are null are filled with the prediction."""
    path = language_id.vocabulary_path()
    model = language_id.train(docs, F.lit(True), path)
    found = language_id.predict(docs, model, path)
    kept = found.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE))
    return kept.withColumn("lang", F.coalesce("lang", "lang_pred")).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group stays, whatever its id: the smallest by id (nulls last), then by a digest of the row.  Of
    rows equal in every column, one."""
    digests = [F.coalesce(F.sha2(F.col(c).cast("string").cast("binary"), 256), F.lit("-")) for c in docs.columns]
    keyed = docs.withColumn("nd_row", F.sha2(F.concat_ws(",", *digests), 256))
    who = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "nd_row")
    found = simhash_dedup.near_duplicates(keyed.select(who.alias("nd_who"), "text"), id_col="nd_who")
    stay = found.where("nd_who.nd_row = component_id.nd_row").select("nd_who.nd_row").distinct()
    return keyed.join(stay, "nd_row", "left_semi").dropDuplicates(["nd_row"]).select(*docs.columns)


def remove_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts keep the words outside repeated passages, joined by one space; untouched texts stay as they are."""
    found = substring_dedup.remove_repeats(docs)
    text = F.when(F.col("n_removed") > 0, F.col("kept_text")).otherwise(F.col("text"))
    kept = found.withColumn("text", text).withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return kept.where((F.col("n_removed") == 0) | (F.col("text") != "")).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each repetition that the mix takes."""
    found = mixing.mix(docs).where("copies > 0")
    return found.withColumn("mx_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 4,096 tokens."""
    return packing.pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", identify_language),
    ("simhash_dedup", drop_near_duplicates),
    ("substring_dedup", remove_passages),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

#: Stages on language models, fingerprints and tokens are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
