"""The registered queries of the corpus operators and the SQL that expresses them."""

from __future__ import annotations

from planar.llm import byte_bpe, exact_dedup, html_text, language_id, mixing, pii, quality_rules, simhash_dedup, substring_dedup, toxicity
from planar.llm.common import load


def queries() -> dict:
    return {
        "op1_html_text": lambda s, d: html_text.main_text(load(s, d, "pages")),
        "op2_byte_bpe": lambda s, d: byte_bpe.encode(load(s, d, "documents"), digests=True),
        "op3_pii": lambda s, d: pii.find(load(s, d, "documents")),
        "op4_substring_dedup": lambda s, d: substring_dedup.remove_repeats(load(s, d, "documents")),
        "op5_language_id": lambda s, d: language_id.identify(load(s, d, "documents")),
        "op6_quality_rules": lambda s, d: quality_rules.quality(load(s, d, "documents")),
        "op7_exact_dedup": lambda s, d: exact_dedup.exact_groups(load(s, d, "documents")),
        "op8_toxicity": lambda s, d: toxicity.score(load(s, d, "documents"), load(s, d, "labels")),
        "op9_mixing": lambda s, d: mixing.mix(load(s, d, "documents")),
        "op10_simhash_dedup": lambda s, d: simhash_dedup.near_groups(load(s, d, "documents")),
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_html_text": html_text.ORACLE, "op4_substring_dedup": substring_dedup.ORACLE, "op6_quality_rules": quality_rules.ORACLE, "op7_exact_dedup": exact_dedup.ORACLE, "op9_mixing": mixing.ORACLE}
