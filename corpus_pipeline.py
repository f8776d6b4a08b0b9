"""From raw documents to encoded training tokens, stage by stage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rulecast.llm import decontaminate, mixing, queries, tokens, toxicity
from rulecast.llm.common import scratch, table, written
from rulecast.llm.near_dedup import deduplicated
from rulecast.session import ship


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose passages make them toxic go. The model learns from the labelled documents of this stage's input."""
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    return toxicity.clean(docs, model)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: the one with the smallest id."""
    ship(spark)
    return deduplicated(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are repeated or left out so that sources come near their target shares."""
    return mixing.mixed(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids are written in the binary format; the result describes them, read back: doc_id, start, n_tokens, ids_crc32."""
    ship(spark)
    files = tokens.encode(docs.select("doc_id", "text"), queries.tokenizer_path(), queries.VOCABULARY)
    return tokens.decode(files).withColumnRenamed("id", "doc_id")


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash near-dedup", drop_copies),
    ("benchmark decontamination", drop_leaks),
    ("mixing", mix_sources),
    ("token ids", encode_tokens),
]

#: SQL can't express the SimHash trie join, the alignments and the rANS files; tests hold the stages against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and read again before the next. The result reads the encoded files alone, so the stages' tables go."""
    docs = table(spark, sf_dir, "documents")
    with scratch(spark):
        for i, (_, stage) in enumerate(STAGES):
            docs = stage(spark, docs, sf_dir)
            if i + 1 < len(STAGES):
                docs = written(docs, f"stage{i}")
    return docs
