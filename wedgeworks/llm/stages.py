"""The training-data operators as stages on whole rows of documents: each returns the columns that it gets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wedgeworks.llm import langid, line_dedup, near_copies, packing, substring_dedup

#: Posterior below which a language is no decision.
SURE = 0.5
#: A document that loses so much of its text as copied lines is a copy itself.
COPY = 0.8
#: Words in a shingle.
SHINGLE = 5


def recounted(docs: DataFrame) -> DataFrame:
    return docs.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else docs


def known_language(docs: DataFrame, vocabulary: str) -> DataFrame:
    """Rows whose text has a language: not those without letters, nor those whose language is no clear decision."""
    model = langid.fit(docs.where(~langid.held_out(F.col("doc_id"))), vocabulary)
    found = langid.annotate(docs, model, "lang pred", "lang score")
    return found.where((F.col("lang pred") != langid.UNDECIDED) & (F.col("lang score") >= SURE)).drop("lang pred", "lang score")


def fresh_lines(docs: DataFrame) -> DataFrame:
    """Rows without the lines that occur before; not those of which nearly nothing is left."""
    found = line_dedup.dedup(docs.withColumn("chars before", F.char_length("text")))
    left = F.char_length("text")
    stays = (F.trim("text") != "") & ((left == F.col("chars before")) | (left > F.col("chars before") * (1 - COPY)))
    return recounted(found.where(stays).drop("chars before"))


def no_near_copies(docs: DataFrame) -> DataFrame:
    """One row of each group of near copies: documents whose shingles have a similarity of 0.8 or more."""
    known = docs.withColumn("row of docs", F.monotonically_increasing_id())
    keepers = near_copies.keepers(known.select(F.col("row of docs").alias("uid"), "doc_id", "text"), SHINGLE)
    return known.join(keepers.withColumnRenamed("uid", "row of docs"), "row of docs", "left_semi").drop("row of docs")


def fresh_words(docs: DataFrame) -> DataFrame:
    """Rows without the windows of words that occur before; not those of which nothing is left."""
    found = substring_dedup.dedup(docs)
    return recounted(found.where((F.col("n_removed") == 0) | (F.trim("text") != "")).drop("n_removed"))


def packed(docs: DataFrame, tokenizer: str) -> DataFrame:
    return packing.best_fit(docs, tokenizer)
