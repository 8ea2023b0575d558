"""The ten operators as queries over whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import functions as F

from tributary.llm import additive, chat, lines, minhash, mixing, multi_index, packing, quality, tokens, toxicity
from tributary.session import table


def op1_token_counts(spark, sf_dir):
    return tokens.count_tokens(table(spark, sf_dir, "documents"))


def op2_best_fit_packing(spark, sf_dir):
    return packing.pack(table(spark, sf_dir, "documents"))


def op3_minhash_near_dedup(spark, sf_dir):
    return minhash.near_duplicates(table(spark, sf_dir, "documents"), width=4)


def op4_embedding_near_dedup(spark, sf_dir):
    return multi_index.near_vectors(table(spark, sf_dir, "embeddings"))


def op5_line_dedup(spark, sf_dir):
    done = lines.dedup_lines(table(spark, sf_dir, "documents"))
    return done.select("doc_id", "n_lines", F.size("removed").cast("bigint").alias("n_removed"), F.length("text").cast("bigint").alias("kept_chars"), F.sha2("text", 256).alias("text_sha256"))


#: The planted conversation: control strings of other templates inside texts.
PLANTED = [(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")]


def op6_chat_formatting(spark, sf_dir):
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    rows = rows.unionByName(spark.createDataFrame(PLANTED, "conv_id bigint, turn bigint, role string, text string"))
    return chat.digest_formatted(chat.format_conversations(rows))


def op7_additive_search(spark, sf_dir):
    return additive.search(table(spark, sf_dir, "embeddings"))


def op8_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def op9_quality_discriminant(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def op10_entropy_mixing(spark, sf_dir):
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


QUERIES = {f.__name__: f for f in (op1_token_counts, op2_best_fit_packing, op3_minhash_near_dedup, op4_embedding_near_dedup, op5_line_dedup, op6_chat_formatting, op7_additive_search, op8_toxicity, op9_quality_discriminant, op10_entropy_mixing)}

SQL: dict[str, str] = {
    "op3_minhash_near_dedup": minhash.near_duplicate_sql(4),
    "op4_embedding_near_dedup": multi_index.near_vectors_sql(),
    "op6_chat_formatting": chat.DIGEST_SQL,
}
