"""Documents to training sequences, by five of the training-data operators in a row.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as
Parquet and read again before the next. All but the last return the columns of
documents. Rows that a stage has no reason to touch pass as they are."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shelljoin.llm import langid, neardup, packing, secretscan, suffixdedup
from shelljoin.llm.common import discard, fresh, materialize, remainder, scratch_made, sweep, table
from shelljoin.llm.queries import vocabulary

#: A text whose n-grams are this far from every language is none; clean texts stay above 0.39.
LEAST_LANGUAGE_SCORE = 0.2
#: Documents of this similarity are copies.
LEAST_SIMILARITY = (80, 100)


def _sized(docs: DataFrame) -> DataFrame:
    """n_chars follows the text, where there is such a column."""
    return docs.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else docs


def _columns(docs: DataFrame) -> list:
    return [F.col(f"`{c}`") for c in docs.columns]


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects texts without letters or far from every language; fills in missing languages.

    Null and empty texts have no letters and go. Repeated rows and null ids stay, and other columns, whatever their names."""
    profiles = langid.train(docs.filter(remainder(F.col("doc_id"), 4) != 2))
    names = tuple(fresh(docs, "lang_pred", "score"))
    said = langid.classify(docs, profiles, names=names).filter((F.col(names[0]) != "und") & (F.col(names[1]) >= LEAST_LANGUAGE_SCORE))
    return said.withColumn("lang", F.coalesce("lang", names[0])).select(_columns(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, the one with the smallest id.

    Rows that share a kept id all stay, with the texts they have; null ids and texts without words stay."""
    gone = neardup.groups(docs, least=LEAST_SIMILARITY).filter(~F.col("kept")).select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(_columns(docs))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes that an earlier document has go; what is left of a split character goes too.

    Rows stay, an emptied text as an empty one; null texts and rows with a null id as they are; repeated rows alike."""
    return _sized(suffixdedup.clean(docs))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets give way to the name of their kind. All rows stay; null texts as they are."""
    return _sized(secretscan.redact(docs))


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Null and empty texts are one end token; repeated rows are packed each; no rows: no rows."""
    return packing.pack(docs, vocabulary("word_bpe_49k.json"))


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("secrets", secrets),
    ("sequences", sequences),
]

#: Rank distances, MinHash, suffix sorting, automata and token ids are beyond SQL; tests/llm holds run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in a row; what a stage has left in scratch is deleted once its result is written."""
    docs = table(spark, sf_dir, "documents")
    begin = len(scratch_made)
    for _, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir))
        for path in [p for p in scratch_made[begin:] if p != docs.scratch]:
            discard(spark, path)
        sweep(spark)
    return docs
