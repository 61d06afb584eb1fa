"""A training corpus from raw documents: quality, toxicity, shared lines, near duplicates, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mapweave.llm import line_dedup, near_dup, packing, quality, toxicity
from mapweave.llm.common import Materialised, table
from mapweave.llm.queries import tokenizer_file


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that importance resampling selects. Rows that repeat an id are judged each, rows with a null id too;
    null and empty texts weigh 0. Without labels of both kinds all rows stay. An empty table stays empty."""
    return quality.keep_selected(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents under the toxicity threshold of their language (rows of a null or rare language share one). Null and
    empty texts are scored as one unknown word; repeated rows are scored each. An empty table stays empty."""
    return toxicity.keep_clean(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def drop_shared_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that ten or more of them share; n_chars follows the text. Documents stay when
    they lose all their lines, null texts stay null; rows of one id (or of a null id) count as one document. An empty
    table stays empty."""
    kept = line_dedup.deduplicate(docs)
    return kept.select(*[F.length("text").cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns])


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates, the one of the smallest id (null before all others). Null and empty
    texts are one class; of equal rows one stays. An empty table stays empty."""
    return near_dup.keep_one(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places of all token pieces in sequences of 4,096 tokens. Null and empty texts are one end token; rows that repeat
    an id are packed each. An empty table gives an empty table."""
    return packing.pack_documents(docs, tokenizer_file("word_bpe_49k.json"))


STAGES = [
    ("quality", keep_quality),
    ("toxicity", drop_toxic),
    ("line_dedup", drop_shared_lines),
    ("near_duplicates", drop_near_duplicates),
    ("packing", pack),
]

#: Importance resampling and the classifier have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to ``documents``, each over what the one before wrote. Other columns of ``documents`` stay up to
    the last stage, whatever their names."""
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = Materialised(docs, f"stage-{name}").df
    return docs
