"""Queries and oracle SQL of the training-data operators."""

from __future__ import annotations

from . import license_rules, secret_owners
from .backoff_lm import op9_backoff_lm
from .byte_bpe import op8_byte_bpe
from .dom_boost import op6_dom_boost
from .flow_shards import op3_flow_shards
from .latent_leaks import op4_latent_leaks
from .license_rules import op5_license_rules
from .lsh_forest import op7_lsh_forest
from .quality_forest import op10_quality_forest
from .secret_owners import op2_secret_owners
from .suffix_dedup import op1_suffix_dedup

QUERIES = {
    f.__name__: f
    for f in (
        op1_suffix_dedup, op2_secret_owners, op3_flow_shards, op4_latent_leaks, op5_license_rules,
        op6_dom_boost, op7_lsh_forest, op8_byte_bpe, op9_backoff_lm, op10_quality_forest,
    )
}
ORACLES = {"op2_secret_owners": secret_owners.ORACLE, "op5_license_rules": license_rules.ORACLE}
