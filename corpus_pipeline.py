"""A corpus from documents: toxicity, exact dedup, near dedup, mixing, tokens.

Each stage takes (spark, docs, sf_dir) and works on all rows of ``docs``, which
its predecessor has left as a Parquet table. All but the last return the
columns of documents.
"""

from __future__ import annotations

from slabwave import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from slabwave.llm import bpe, exact_dedup, pareto_mix, simhash, toxicity
from slabwave.llm.common import _MADE, Scratch


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored under 0.3 stay; the model is learnt from the labelled rows of ``docs``."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return toxicity.drop_toxic(docs, toxicity.train(docs, labels))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts that are equal but for white space the least doc_id stays."""
    return exact_dedup.exact_dedup(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of close fingerprints the least doc_id stays."""
    return simhash.simhash_dedup(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources in the order of their code points weigh 3, 1, 2, repeating; a row for each copy that the mix takes."""
    return pareto_mix.mix(docs)


def to_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each row: the token ids of the whole text, and digests of them and of the text decoded from them."""
    return bpe.bpe_digests(docs, _tokenizer_assets.path("byte_bpe_50k.json"), with_ids=True)


STAGES = [("toxicity", drop_toxic), ("exact_dedup", drop_copies), ("simhash", drop_near_copies), ("mix", mix_sources), ("bpe", to_tokens)]

#: A stage is a trained classifier, which SQL can't express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after another over the whole table; each one's rows are written and its own tables deleted before the next.

    Rows may be null in any column, repeat, or have empty or very long texts:
    each stage's operator says what it makes of them. An empty table gives no rows.
    """
    s = Scratch(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        mark = len(_MADE)
        new = s.table(stage(spark, docs, sf_dir), name)
        s.sweep(mark, new)
        s.drop(docs)
        docs = new
    return STAGES[-1][1](spark, docs, sf_dir)
