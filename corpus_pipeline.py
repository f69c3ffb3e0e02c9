"""A corpus pipeline of five stages over documents; each stage's rows are written as Parquet and read by the next.

language_id    documents whose language is rejected go
quality_rules  documents that fail the base rules or are outliers of their language and source go
line_dedup     repeated lines go, but for one document that holds them
near_dup       of each group of near duplicates (five words, similarity 0.8) the least id stays
packing        what is left is packed into sequences of 1024 tokens
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsieve.llm.common import stored
from graphsieve.llm.jaccard_join import jaccard_representatives
from graphsieve.llm.language_id import learned, predict_language
from graphsieve.llm.line_dedup import dedup_lines
from graphsieve.llm.packing import pack_documents
from graphsieve.llm.quality import quality_verdicts

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Removed ids up to this many are broadcast; with more, documents are joined to them.
BROADCAST_IDS = 2_000_000


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is told with a clear margin stay, columns as they are.

    Null texts and texts without a letter have no language and go; null languages are not learned from; equal texts
    are told alike, and repeated rows stay rows; on a tie of sizes the margin is none and the document goes.  An
    empty table gives an empty table.  Other columns than those of documents are dropped, whatever their names.
    """
    docs = docs.select(*COLUMNS)
    return predict_language(docs, learned(docs)).filter(~F.col("rejected")).select(*COLUMNS)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and are no outliers of their language and source stay, columns as they are.

    Null and empty texts have no words and go; null languages and sources are groups of their own; equal texts of a
    group are judged alike, and repeated rows stay rows.  An empty table gives an empty table.  Other columns than
    those of documents are dropped.
    """
    return quality_verdicts(docs.select(*COLUMNS), keep=("text", "lang", "source", "n_chars")).filter("kept").select(*COLUMNS)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that three or more of them repeat, but for those of the largest id that holds them; n_chars is counted anew.

    Null text is one empty line and comes back as an empty text; a null id is the least; repeated rows are documents
    each, and of equal largest ids all keep the line.  An empty table gives an empty table.  Other columns than those
    of documents are dropped.
    """
    return dedup_lines(docs.select(*COLUMNS)).withColumn("n_chars", F.char_length("text").cast("long")).select(*COLUMNS)


def near_dup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document of the least id stays, columns as they are.

    Different texts that share an id are judged each; rows of equal id and text are one document.  Rows without an id
    stay only where their group has no id, one of equal ones.  Documents without words are copies of nothing and stay.
    An empty table gives an empty table.  Other columns than those of documents are dropped.
    """
    found = stored(jaccard_representatives(docs.select("doc_id", "text"), words=5, percent=80))
    gone = found.filter("not stays").select(F.col("doc_id").alias("_id"), F.col("text_hash").alias("_gone"))
    gone = F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone
    named = docs.select(*COLUMNS, F.xxhash64(F.coalesce("text", F.lit(""))).alias("_hash"))
    left = named.join(gone, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_hash") == F.col("_gone")), "left_anti")
    if not found.filter("stays and rows > 1").isEmpty():  # else there is nothing that dropDuplicates would find
        words = F.coalesce("text", F.lit("")).rlike("[^\\x20\\x09-\\x0D]")
        left = left.filter(words).dropDuplicates(["doc_id", "_hash"]).unionByName(left.filter(~words))
    return left.select(*COLUMNS)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their sequences and offsets, at most 1024 tokens a sequence.

    Null text is empty and still gives its end token; null ids stay null; repeated rows are packed each; which of
    pieces of equal length comes first does not matter.  An empty table gives an empty table.
    """
    return pack_documents(docs)


STAGES = [("language_id", language_id), ("quality_rules", quality_rules), ("line_dedup", line_dedup), ("near_dup", near_dup), ("packing", packing)]
#: Language, quality and token ids can't be told in SQL; a test holds every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
