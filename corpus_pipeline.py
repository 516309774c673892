"""Five-stage corpus pipeline: language ID, line dedup, n-gram Jaccard join, source mix, SentencePiece.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each result as Parquet to the shared
folder and reads it again as the next stage's docs. All stages but the last return the columns of documents, whatever
further columns there are and whatever they are called; the mix repeats a document as often as it takes it and cuts the
last copy to the words taken. Every stage gives an empty table for an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reuse_graph.llm import jaccard, langid, linededup, mixing, sentencepiece_codec
from reuse_graph.llm.common import free_name, quoted, stage_table
from reuse_graph.session import prepare

#: Least share of the predicted language that a document needs to stay.
LEAST_SCORE = 0.3


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects what has no letters or no clear language; the rows kept are unchanged.

    Null and empty texts, and texts without a letter, go; a null language trains nothing and is no reason to go; equal
    scores go to the language first in order; repeated rows are judged alike and each kept or rejected.
    """
    prepare(spark)
    names = (free_name(docs.columns, "lang_pred"), free_name(docs.columns, "lang_score"))
    guessed = langid.predict(docs, langid.train(langid.train_split(docs)), keep=tuple(docs.columns), names=names)
    return guessed.filter((F.col(names[0]) != langid.UNDETERMINED) & (F.col(names[1]) >= LEAST_SCORE)).select(*quoted(docs.columns))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes repeated runs of two or more lines; n_chars follows the text.

    A text that loses all is left empty, null texts stay null; of equal runs the one with the least id stays; rows with
    one id and different texts are documents of their own, rows that repeat id and text are one and lose the same lines.
    """
    prepare(spark)
    return _with_lengths(linededup.dedup_passages(docs), docs.columns)


def jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each linked group stays: the one that names the group.

    Documents without words are linked with nothing and stay; of equal least ids one row stays, so rows that repeat id
    and text come out once.
    """
    prepare(spark)
    return jaccard.one_of_each(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole copies of a document as often as the mix takes it, and one cut to the words of a last, partial take.

    Documents without words are never taken; a null source is a source; repeated rows are taken each for itself; the
    seeded order is by id and text, so ties are only between equal rows.
    """
    prepare(spark)
    return _with_lengths(mixing.take(docs), docs.columns)


def _with_lengths(docs: DataFrame, columns: list[str]) -> DataFrame:
    return docs.select(*[F.length("text").cast("long").alias("n_chars") if c == "n_chars" else q for c, q in zip(columns, quoted(columns), strict=True)])


def sentencepiece(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids and digests of every row: null counts as empty, an empty text is the end id alone, repeated rows come each."""
    prepare(spark)
    encoded = sentencepiece_codec.encode_decode(docs)
    return sentencepiece_codec.digests(encoded)


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("jaccard_join", jaccard_join),
    ("source_mix", source_mix),
    ("sentencepiece", sentencepiece),
]

#: The first stage's model and the tokenizer are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stage_table(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
