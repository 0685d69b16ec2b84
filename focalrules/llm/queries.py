"""Queries of the text operators, each over its whole table with production parameters."""

from __future__ import annotations

from focalrules.llm import decontaminate, forest, html_density, mixing, order_minhash, quality, sharding, token_counts, toxicity, url_templates
from focalrules.llm.common import table


def _tokenizer(name: str = "piece_bpe_32k.model") -> str:
    from focalrules import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def queries() -> dict:
    return {
        "op1_token_counts": lambda spark, sf: token_counts.count_tokens(table(spark, sf, "documents"), _tokenizer()),
        "op2_main_text": lambda spark, sf: html_density.extract_text(table(spark, sf, "pages")),
        "op3_benchmark_leaks": lambda spark, sf: decontaminate.leaks_by_document(table(spark, sf, "documents"), table(spark, sf, "benchmark")),
        "op4_nearest": lambda spark, sf: forest.nearest(table(spark, sf, "embeddings")),
        "op5_source_mix": lambda spark, sf: mixing.mix_documents(table(spark, sf, "documents")),
        "op6_near_duplicates": lambda spark, sf: order_minhash.duplicate_classes(table(spark, sf, "documents")),
        "op7_shards": lambda spark, sf: sharding.shard_documents(table(spark, sf, "documents")),
        "op8_toxicity": lambda spark, sf: toxicity.classify_toxicity(table(spark, sf, "documents"), table(spark, sf, "labels")),
        "op9_url_templates": lambda spark, sf: url_templates.judge_urls(table(spark, sf, "pages")),
        "op10_quality": lambda spark, sf: quality.classify_quality(table(spark, sf, "documents"), table(spark, sf, "labels")),
    }


def oracle_sql() -> dict[str, str]:
    return {"op9_url_templates": url_templates.ORACLE_SQL}
