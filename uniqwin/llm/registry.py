"""The queries of the training-data operators and their SQL."""

from __future__ import annotations

from uniqwin.llm import bpe, exact_dedup, jaccard_join, line_dedup, oracles, pii, style_tree, substring_dedup, suffix_dedup, templates, toxicity


def queries():
    return {
        "op1_deobfuscated_pii": pii.op1_deobfuscated_pii,
        "op2_site_style_tree": style_tree.op2_site_style_tree,
        "op3_prefix_free": suffix_dedup.op3_prefix_free,
        "op4_seed_extend": substring_dedup.op4_seed_extend,
        "op5_ordinal_toxicity": toxicity.op5_ordinal_toxicity,
        "op6_template_decontamination": templates.op6_template_decontamination,
        "op7_token_groups": jaccard_join.op7_token_groups,
        "op8_content_sort": exact_dedup.op8_content_sort,
        "op9_bpe_queue": bpe.op9_bpe_queue,
        "op10_fuzzy_lines": line_dedup.op10_fuzzy_lines,
    }


def oracle_sql():
    return {"op3_prefix_free": oracles.OP3, "op4_seed_extend": oracles.OP4, "op7_token_groups": oracles.OP7, "op8_content_sort": exact_dedup.ORACLE_OP8}
