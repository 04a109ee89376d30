"""A training corpus from raw documents, stage by stage.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; between stages the documents are written as Parquet and read
again. All but the last keep the columns of documents, further ones included, whatever their names.

Defined cases, in all stages: an empty table gives no rows; null columns other than text stay as they are; texts of any length are taken whole.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from poscube.llm import decontaminate, jaccard_join, language_id, mixing, token_files
from poscube.llm.common import checkpoint_dir, staged, table


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter or without a language that the string kernel can tell.

    Null and empty texts go; repeated rows stay or go together; without any labelled document everything goes, as no language is known.
    """
    return language_id.keep_known(docs)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the least doc_id of each group of near duplicates.

    Texts without a word link with nothing and stay, as do rows without doc_id; of rows of one doc_id the one of the least text stays.
    """
    return jaccard_join.one_of_each(docs)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold an item of the benchmark.

    Null and empty texts hold none and stay; repeated rows stay or go together; an empty benchmark drops nothing.
    """
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Serves documents by the weights of their sources, some of them twice, some not at all.

    A null source is one of its own; null texts have size 0 and cost nothing; repeated rows are served in turn.
    """
    return mixing.mix(docs)


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes the token ids and returns what the files hold of each document: doc_id, start, n_tokens, ids_crc32.

    Null texts are empty and hold the end id alone; rows of one doc_id follow each other; a null doc_id comes last.
    """
    path = f"{checkpoint_dir(spark)}/token-files-{uuid.uuid4().hex}"
    token_files.write_tokens(docs, path)
    return token_files.read_tokens(spark, path, with_ids=False)


STAGES = [
    ("language ID", known_language),
    ("n-gram Jaccard join", one_of_each),
    ("benchmark decontamination", without_benchmark),
    ("mixing sources to target weights", mixed),
    ("token-ID / binary output", token_output),
]

#: SQL has no string-kernel classifier, so the first stage cannot be expressed.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
