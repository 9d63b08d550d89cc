"""Word-count matrices from text tables, and vocabularies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window as W, functions as F

from nnfactor.session import checkpoint
from nnfactor.sources.tables import read

#: Words of the real data set of the experiments.
TOP_WORDS = 5304


def words(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0))


def word_cells(rows: DataFrame, key: str, text: Column) -> DataFrame:
    """(i, word, v): how often each word stands in each row's text."""
    return rows.select(F.col(key).cast("bigint").alias("i"), F.explode(words(text)).alias("word")).groupBy("i", "word").agg(F.count("*").cast("double").alias("v"))


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_cells(read(spark, sf_dir, "documents"), "doc_id", F.col("text"))


def conv_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_cells(read(spark, sf_dir, "conversations"), "conv_id", F.col("text"))


def page_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_cells(read(spark, sf_dir, "pages"), "page_id", F.regexp_replace("html", "<[^>]*>", " "))


def item_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_cells(read(spark, sf_dir, "benchmark"), "item_id", F.col("text"))


def vocabulary(cells: DataFrame, size: int = TOP_WORDS) -> DataFrame:
    """word, df and id j (from 0) of the words in most rows, by df and then word."""
    df = cells.groupBy("word").agg(F.count("*").alias("df"))
    top = df.orderBy(F.desc("df"), "word").limit(size)
    return top.withColumn("j", (F.row_number().over(W.orderBy(F.desc("df"), "word")) - 1).cast("bigint"))


def doc_term(spark: SparkSession, sf_dir: str, size: int = TOP_WORDS) -> DataFrame:
    """(i, j, v) over the vocabulary of `size` words, a table of known small size."""
    cells = checkpoint(doc_words(spark, sf_dir))  # counted once, for the vocabulary and for the cells
    return cells.join(F.broadcast(vocabulary(cells, size).select("word", "j")), "word").select("i", "j", "v")


_WORDS = "select cast({k} as bigint) i, word, cast(count(*) as double) v from (select {k}, unnest(regexp_extract_all(lower({text}), '[a-z]+')) word from {t}) group by 1, 2"
WORD_SQL = {
    "doc_term": _WORDS.format(k="doc_id", text="text", t="documents"),
    "conv_term": _WORDS.format(k="conv_id", text="text", t="conversations"),
    "page_term": _WORDS.format(k="page_id", text="regexp_replace(html, '<[^>]*>', ' ', 'g')", t="pages"),
    "item_term": _WORDS.format(k="item_id", text="text", t="benchmark"),
}
VOCAB_SQL = f"""with c as ({WORD_SQL["doc_term"]}), d as (select word, count(*) df from c group by word)
select word, df, cast(row_number() over (order by df desc, word) - 1 as bigint) j from d order by df desc, word limit {TOP_WORDS}"""
DOC_TERM_SQL = f"with c as ({WORD_SQL['doc_term']}), vocab as ({VOCAB_SQL}) select i, j, v from c join vocab using (word)"
