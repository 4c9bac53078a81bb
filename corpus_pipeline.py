"""Documents cleaned in five stages: language, near duplicates, repeated passages, personal data, packing.

Each stage takes (spark, docs, sf_dir), works on all rows of docs and returns a DataFrame; its result is
written as Parquet and read again as the docs of the next.  All but the last return the columns of documents.
"""

from __future__ import annotations

from boxdraw import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxdraw.llm import langid, packing, paragraphs, sanitise, setjoin
from boxdraw.llm.common import keyed as _keyed
from boxdraw.llm.common import table, written

#: How far, in log-likelihood a code point, a document may fall below what held-out labelled texts reach.
MARGIN = 1.0


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents in no learnt language; learns from the labels of the documents themselves.

    Labels of the quarter that is not learnt from tell how likely a text of a learnt language is.
    """
    labelled = docs.select("doc_id", "lang", "text")
    model = langid.learnt(labelled.where(langid.part() != 2), _tokenizer_assets.path(langid.VOCABULARY))
    return langid.understood(docs, model, langid.reach(model, labelled.where((langid.part() == 2) & F.col("lang").isNotNull())), MARGIN)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each component of the Jaccard join: that with the smallest doc_id.

    Rows are told apart by a key of their own, so of rows that share this doc_id the first stays, and a row
    without doc_id stays only if its component has none with one.
    """
    rows = _keyed(docs)
    found = setjoin.join(rows.select(F.col("_row").alias("doc_id"), "text")).select(F.col("doc_id").alias("_row"), "component_id")
    order = F.struct(F.col("doc_id").isNull().alias("a"), F.col("doc_id").alias("b"), F.col("_row").alias("c"))
    kept = found.join(rows.select("_row", "doc_id"), "_row").groupBy("component_id").agg(F.min(order).alias("least"))
    return rows.join(written(kept.select(F.col("least.c").alias("_row")), "kept"), "_row", "left_semi").select(*docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts passages that another row keeps, also of rows without doc_id or with a repeated one; the first row keeps."""
    rows = _keyed(docs).withColumnsRenamed({"doc_id": "_doc_id", "_row": "doc_id"})
    return paragraphs.without_passages(rows).drop("doc_id").withColumnRenamed("_doc_id", "doc_id").select(*docs.columns)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data, and what gives it away, by the name of its class."""
    return sanitise.sanitise(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs all texts into training sequences."""
    return packing.pack(docs, _tokenizer_assets.path(packing.VOCABULARY))


STAGES = [
    ("language_id", language),
    ("ngram_jaccard_join", near_duplicates),
    ("substring_dedup", repeated_passages),
    ("pii", personal_data),
    ("packing", packed),
]

#: Tokenizer merges and learnt probabilities have no SQL; tests compare the stages with plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies all stages to documents."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
