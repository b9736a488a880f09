"""The registered queries of the corpus operators, each over its whole table with production parameters."""

from __future__ import annotations

import corpus_pipeline
from graphdigest.llm import bayes_join, bayes_quality, license_scan, mcd_rules, mil_toxicity, quote_linking, sp_bpe, template_decontam, token_counts, url_filter
from graphdigest.llm.common import table


def op1_mcd_rules(spark, sf_dir):
    return mcd_rules.quality_rules(table(spark, sf_dir, "documents"))


def op2_template_decontam(spark, sf_dir):
    return template_decontam.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_mil_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return mil_toxicity.score_documents(docs, mil_toxicity.fit(docs, table(spark, sf_dir, "labels")))


def op4_quote_linking(spark, sf_dir):
    return quote_linking.reply_conversations(table(spark, sf_dir, "conversations"))


def quoted_replies(spark, sf_dir):
    """op4's operator over the conversations with a whole earlier message quoted in every reply."""
    return quote_linking.reply_conversations(quote_linking.quoting_replies(table(spark, sf_dir, "conversations")))


def op5_byte_bpe(spark, sf_dir):
    return sp_bpe.round_trip(table(spark, sf_dir, "documents"))


def op6_bayes_join(spark, sf_dir):
    return bayes_join.link_documents(table(spark, sf_dir, "documents"))


def op7_license_scan(spark, sf_dir):
    return license_scan.scan_licenses(table(spark, sf_dir, "documents"))


def op8_bayes_quality(spark, sf_dir):
    return bayes_quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_token_counts(spark, sf_dir):
    return token_counts.count_tokens(table(spark, sf_dir, "documents"))


def op10_url_filter(spark, sf_dir):
    return url_filter.judge_urls(table(spark, sf_dir, "pages"))


QUERIES = {f.__name__: f for f in (op1_mcd_rules, op2_template_decontam, op3_mil_toxicity, op4_quote_linking, op5_byte_bpe, op6_bayes_join, op7_license_scan, op8_bayes_quality, op9_token_counts, op10_url_filter)} | {"quoted_replies": quoted_replies, "pipeline": corpus_pipeline.run}
ORACLE_SQL = {"op2_template_decontam": template_decontam.ORACLE_SQL, "op4_quote_linking": quote_linking.ORACLE_SQL, "quoted_replies": quote_linking.QUOTING_ORACLE_SQL, "op6_bayes_join": bayes_join.ORACLE_SQL, "op10_url_filter": url_filter.ORACLE_SQL}
