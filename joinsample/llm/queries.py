"""The operators as queries over whole tables, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import mixing, url_filter
from .embedding_dedup import EmbeddingDedup
from .mixing import Mixing
from .ngram_join import NgramJoin
from .packing import Packing
from .phrase_automata import PhraseAutomata
from .pii import Surrogates
from .spotsigs import SpotSigs
from .suffix_dedup import SuffixDedup
from .toxicity import Toxicity, held_out
from .url_filter import UrlFilter


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path() -> str:
    from joinsample import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return EmbeddingDedup(cosine=0.95).apply(table(spark, sf_dir, "embeddings"))


def op2_spotsigs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return SpotSigs().apply(table(spark, sf_dir, "documents"))


def op3_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return NgramJoin(k=4, percent=85).join(table(spark, sf_dir, "documents"))


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return UrlFilter().apply(table(spark, sf_dir, "pages"))


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return SuffixDedup(length=50).apply(table(spark, sf_dir, "documents"))


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Mixing().plan(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Packing(tokenizer_path()).pieces(table(spark, sf_dir, "documents"))


def op8_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = Surrogates().apply(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "text", "pii_counts.*")


def op9_phrase_automata(spark: SparkSession, sf_dir: str) -> DataFrame:
    return PhraseAutomata(length=35).apply(table(spark, sf_dir, "documents"))


def fitted_toxicity(documents: DataFrame, labels: DataFrame) -> Toxicity:
    """Learnt from labelled rows outside the held-out fold; at most Toxicity.train_rows of them."""
    labelled = labels.where(~held_out("doc_id")).select(F.col("doc_id").alias("id"), F.col("toxic").alias("label"))
    chosen = labelled.where("label is not null").orderBy(F.xxhash64("id"), "id").limit(Toxicity().train_rows)
    return Toxicity().fit(documents.select(F.col("doc_id").alias("id"), "text").join(F.broadcast(chosen), "id"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    scored = fitted_toxicity(documents, table(spark, sf_dir, "labels")).score(documents, "text", ["doc_id"])
    return scored.select("doc_id", held_out("doc_id").alias("held_out"), F.col("toxicity_score").alias("score"), (F.col("toxicity_score") >= 0.5).cast("int").alias("predicted"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (op1_embedding_dedup, op2_spotsigs, op3_ngram_join, op4_url_filter, op5_suffix_dedup, op6_mixing, op7_packing, op8_pii_surrogates, op9_phrase_automata, op10_toxicity)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {"op4_url_filter": url_filter.oracle_sql(), "op6_mixing": mixing.oracle_sql()}
