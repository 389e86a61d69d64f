"""A corpus pipeline: toxicity, near copies, personal data, mixing, packing.

Every stage takes what its predecessor kept; all but the last return the
columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinsample.llm.exchange import saved, small
from joinsample.llm.mixing import Mixing
from joinsample.llm.ngram_join import NgramJoin
from joinsample.llm.packing import Packing
from joinsample.llm.pii import Surrogates
from joinsample.llm.queries import fitted_toxicity, table, tokenizer_path

#: The packing, the toxicity model and the join's sets have no SQL form.
ORACLE_SQL = None


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    model = fitted_toxicity(docs, table(spark, sf_dir, "labels"))
    scored = model.score(docs, "text", docs.columns, "__toxicity")
    # every text comes back as a column that Python only passes through
    return scored.where("__toxicity < 0.5").select(*docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by five-word shingles at 0.8, the smallest doc_id stays."""
    groups = NgramJoin(k=5, percent=80).join(docs)
    gone = saved(groups.where("doc_id <> component_id").select("doc_id").distinct())
    return docs.join(small(gone), "doc_id", "left_anti").select(*docs.columns)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with surrogates; n_chars follows the new text."""
    out = Surrogates().apply(docs, counts=False)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    return Mixing().apply(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces in windows of 2048 ids."""
    return Packing(tokenizer_path()).pieces(docs)


STAGES = [("toxicity", toxicity), ("ngram_join", near_copies), ("pii", personal_data), ("mixing", mixture), ("packing", packing)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = saved(stage(spark, docs, sf_dir))
    return docs
