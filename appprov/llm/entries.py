"""The queries of this subpackage, by name, and SQL for those that SQL can express."""

from __future__ import annotations

import corpus_pipeline
from appprov.llm import best_fit, decontamination, exact_dedup, line_dedup, quality, quotation, simhash, token_output, toxicity, url_filter
from appprov.llm.common import table


def op1_url_filter(spark, sf_dir):
    pages = table(spark, sf_dir, "pages")
    return url_filter.filter_urls(url_filter.page_captures(pages), url_filter.page_list(pages))


def op2_decontamination(spark, sf_dir):
    return decontamination.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_best_fit_packing(spark, sf_dir):
    return best_fit.best_fit_packing(table(spark, sf_dir, "documents"))


def op4_quotation_linking(spark, sf_dir):
    return quotation.quotation_links(quotation.as_mail(table(spark, sf_dir, "conversations")))


def op5_simhash(spark, sf_dir):
    return simhash.simhash_groups(table(spark, sf_dir, "documents"))


def op6_token_output(spark, sf_dir):
    return token_output.packed_tokens(table(spark, sf_dir, "documents"))


def op7_exact_dedup(spark, sf_dir):
    return exact_dedup.exact_dedup(table(spark, sf_dir, "documents"))


def op8_line_dedup(spark, sf_dir):
    return line_dedup.line_dedup(table(spark, sf_dir, "documents"))


def op9_toxicity(spark, sf_dir):
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_quality(spark, sf_dir):
    return quality.quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def queries():
    own = (op1_url_filter, op2_decontamination, op3_best_fit_packing, op4_quotation_linking, op5_simhash, op6_token_output, op7_exact_dedup, op8_line_dedup, op9_toxicity, op10_quality)
    return {f.__name__: f for f in own} | {"pipeline": corpus_pipeline.run}


def oracle_sql():
    return {"op1_url_filter": url_filter.op1_sql()}
