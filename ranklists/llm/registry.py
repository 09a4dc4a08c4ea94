"""Queries of this folder and their SQL, by name."""
from __future__ import annotations

from ranklists.llm import media, mixing, neardup, oracles, packing, pii, quality, repeats, rules, secrets, toxicity

QUERIES = {
    "op1_empirical_bayes_quality": quality.op1_empirical_bayes_quality,
    "pages_quality": quality.pages_quality,
    "op2_near_duplicates": neardup.op2_near_duplicates,
    "op3_repeated_passages": repeats.op3_repeated_passages,
    "op4_toxicity_chain": toxicity.op4_toxicity_chain,
    "op5_quality_rules": rules.op5_quality_rules,
    "op6_fair_mixing": mixing.op6_fair_mixing,
    "op7_personal_data": pii.op7_personal_data,
    "op8_progressive_media": media.op8_progressive_media,
    "op9_secret_ledger": secrets.op9_secret_ledger,
    "op10_linear_grouping_packing": packing.op10_linear_grouping_packing,
}
ORACLES: dict[str, str] = {
    "op7_personal_data": oracles.pii_sql(),
    "op9_secret_ledger": oracles.secrets_sql(),
}
