"""From raw documents to packed sequences: language, exact copies, near copies, mix, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lowrank_pca.llm import exact, jaccard, language, mixing, packing
from lowrank_pca.llm.common import staged

#: Documents whose best cosine is below this are in no known language, if they hold n-grams enough to tell: with
#: fewer than the first number none is rejected, from the second on the bound holds in full. Chance alone gives a cosine
#: of 1 / sqrt(1,024) = 0.03 at any length, and the bound is three times that; a clean text's grows with the root of
#: its n-grams.
LEAST_COSINE = 0.1
TELLING = (20.0, 60.0)


def least_cosine(evidence):
    few, many = TELLING
    return LEAST_COSINE * F.least(F.lit(1.0), F.greatest(F.lit(0.0), (evidence - few) / (many - few)))


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without letters (null and empty texts too) and those far from every language; what is too short
    to tell is kept. Repeated rows, null ids and columns of any name stay as they are; of an empty table nothing is left."""
    profiles = language.learn(docs.where(~language.held_out()))
    own = docs.select(F.struct(*[docs[c] for c in docs.columns if c != "text"]).alias("row"), docs["text"])
    told = language.predict(own, profiles, carry=("row",), text="text")
    return told.where((F.col("lang_pred") != language.UNDETERMINED) & (F.col("score") >= least_cosine(F.col("evidence")))).select(*["text" if c == "text" else F.col("row")[c].alias(c) for c in docs.columns])


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each text, that of the smallest doc_id; see ``exact.dedupe`` for nulls and repeats."""
    return exact.dedupe(docs)


def ngram_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies; documents without words or doc_id all stay."""
    return jaccard.one_of_each(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's target takes them; a null source is a source."""
    return mixing.apply_mix(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their places in sequences."""
    return packing.pack(docs)


STAGES = [("language_id", language_id), ("exact_dedup", exact_dedup), ("ngram_join", ngram_join), ("source_mix", source_mix), ("best_fit_packing", best_fit_packing)]

#: Languages are learned and tokens counted, which SQL can't express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = staged(docs, name)
    return docs
