"""The thin queries of the training-data operators and, where SQL can say it, their DuckDB counterparts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, cotrain, decontaminate, jaccard, materialise, oracles, packing, secrets, substrings, tokens, topk


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What of each document lies in benchmark windows of 13 words; null texts have no words (see `decontaminate.contamination`)."""
    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("item_ids")


def op2_training_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The manifest of the shards written below the shared folder, a row a sequence (see `materialise.materialise`)."""
    return materialise.into_scratch(spark, table(spark, sf_dir, "documents"))[1]


def op3_reply_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of all conversations and a probe, read back from their formatted texts; null texts are empty (see `chat`)."""
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    probe = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return chat.digest(chat.conversations(chat.chains(rows.unionByName(probe))))


def op4_cotraining(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both probabilities and the decision for each row; null texts are empty (see `cotrain.classify`)."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    return cotrain.classify(docs, table(spark, sf_dir, "labels")).select("doc_id", "p_poor", "p_toxic", "keep")


def op5_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set size and class of each row at 90 in 100 of three-word shingles; null texts are linked with nothing (see `jaccard.similar_documents`)."""
    return jaccard.similar_documents(table(spark, sf_dir, "documents"), words=3, percent=90)


def op6_secret_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts, digest and spans of secrets of each row; null texts have none (see `secrets.scan`)."""
    return secrets.scan(table(spark, sf_dir, "documents"))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of each row and those in windows of 50 that an earlier document has; null texts have none (see `substrings.remove_repeats`)."""
    return substrings.remove_repeats(table(spark, sf_dir, "documents"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes and tokens of each row's whole text; null texts are empty (see `tokens.token_counts`)."""
    return tokens.token_counts(table(spark, sf_dir, "documents"))


def op9_lexical_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pieces of full sequences of 4096 tokens; null texts are empty documents (see `packing.pack`)."""
    return packing.pack(table(spark, sf_dir, "documents"))


def op10_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 best rows for every vec_id that 20 divides; null and non-finite vectors take no part (see `topk.top_k`)."""
    vectors = table(spark, sf_dir, "embeddings")
    return topk.top_k(vectors.where(F.col("vec_id") % 20 == 0), vectors)


QUERIES = {f.__name__: f for f in (op1_winnowing, op2_training_order, op3_reply_trees, op4_cotraining, op5_ngram_jaccard, op6_secret_field, op7_substring_dedup, op8_token_counts, op9_lexical_packing, op10_exact_topk)}
ORACLES: dict[str, str] = {
    "op1_winnowing": oracles.OP1, "op3_reply_trees": oracles.OP3, "op5_ngram_jaccard": oracles.OP5,
    "op7_substring_dedup": oracles.OP7, "op10_exact_topk": oracles.OP10,
}
