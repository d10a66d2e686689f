"""A corpus pipeline of five stages, each on all that its predecessor kept.

Counted as part of the `llm` subpackage. STAGES lists (name, function); a function takes
(spark, docs, sf_dir) and returns a DataFrame, which run() writes as Parquet and reads again as
the next one's docs. All but the last return the columns of `documents`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roomflow.llm.common import at_hand, new_folder, staged, word_count
from roomflow.llm.operators import exact_dedup, language_id, mixing, near_dedup, packing
from roomflow.llm.queries import MIX, tokenizer_path

OVER_CHANCE = 1.2  # of n languages, chance alone gives the best one 1 / n


def least_score(languages: int) -> float:
    """The score that a text must reach; with one language there is nothing to compare."""
    return OVER_CHANCE / languages if languages > 1 else 0.0


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter and those that no learned language explains better than
    chance; short but clear texts stay."""
    model, names = language_id.fit(docs), [f"c{i}" for i in range(len(docs.columns))]
    at = dict(zip(docs.columns, names, strict=True))  # names of documents may be those of a prediction
    judged = language_id.predict(docs.toDF(*names), model, id_col=at["doc_id"], text_col=at["text"], keep=names)
    return judged.where((F.col("lang_pred") != language_id.UNKNOWN) & (F.col("score") >= least_score(len(model.languages)))).select(*names).toDF(*docs.columns)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of texts that are equal without white space stays."""
    return exact_dedup.drop_copies(docs).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of similarity 0.8 or more, on five-word shingles, stays."""
    return near_dedup.drop_near_copies(docs, words=5, percent=80).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """As many copies of each document (0, 1 or 2) as its source's target asks for."""
    sizes = staged(docs.select("doc_id", "source", word_count(F.col("text")).alias("n")), "sizes")
    taken = mixing.mix(sizes, F.array("source"), F.col("n"), MIX).groupBy(F.col("doc_id").alias("_id")).agg(F.max("copies").alias("_copies"))
    out = docs.join(at_hand(staged(taken.where("_copies > 0"), "taken")), F.col("doc_id").eqNullSafe(F.col("_id")))
    return out.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies")))).select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, each with its place in a sequence of 2048 tokens."""
    return packing.pack_documents(docs, tokenizer_path(), capacity=2048)


STAGES = [
    ("language identification", identify_language),
    ("exact deduplication", drop_exact_copies),
    ("near deduplication", drop_near_copies),
    ("mixing sources", mix_sources),
    ("best-fit packing", pack_sequences),
]

#: No stage but the second can be told in SQL: the language model, the banded search and the seeded
#: choice have none. tests/llm holds each against a plain version on small inputs.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        path = new_folder(spark, f"pipeline-{i}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
