"""Queries of the ten operators over their whole tables, and SQL where SQL can say the same; the pipeline is in corpus_pipeline."""

from __future__ import annotations

from . import bpe, decontaminate, fertility, line_dedup, near_dup, shard_balance, token_store, tool_chat, toxicity, url_templates


def _table(name):
    return lambda spark, sf_dir: spark.read.parquet(f"{sf_dir}/{name}.parquet")


documents, pages, labels, benchmark, conversations = map(_table, ("documents", "pages", "labels", "benchmark", "conversations"))


def op1_token_store(spark, sf_dir):
    return token_store.token_store(documents(spark, sf_dir))[0]


def op2_byte_bpe(spark, sf_dir):
    return bpe.encode(documents(spark, sf_dir))


def op3_simhash_near_dup(spark, sf_dir):
    return near_dup.near_duplicates(documents(spark, sf_dir))


def op4_url_templates(spark, sf_dir):
    return url_templates.url_filter(pages(spark, sf_dir), labels(spark, sf_dir))


def op5_tool_chat(spark, sf_dir):
    return tool_chat.format_conversations(conversations(spark, sf_dir))


def op6_shard_balance(spark, sf_dir):
    return shard_balance.shard_documents(documents(spark, sf_dir))


def op7_toxicity(spark, sf_dir):
    return toxicity.toxicity(documents(spark, sf_dir), labels(spark, sf_dir))


def op8_fertility(spark, sf_dir):
    return fertility.fertility(documents(spark, sf_dir))


def op9_fuzzy_lines(spark, sf_dir):
    return line_dedup.line_groups(documents(spark, sf_dir))


def op10_decontaminate(spark, sf_dir):
    return decontaminate.find_leaks(documents(spark, sf_dir), benchmark(spark, sf_dir))


QUERIES = {f.__name__: f for f in (
    op1_token_store, op2_byte_bpe, op3_simhash_near_dup, op4_url_templates, op5_tool_chat, op6_shard_balance, op7_toxicity,
    op8_fertility, op9_fuzzy_lines, op10_decontaminate)}

ORACLES = {
    "op4_url_templates": url_templates.ORACLE,
    "op5_tool_chat": tool_chat.ORACLE,
    "op10_decontaminate": decontaminate.ORACLE,
}
