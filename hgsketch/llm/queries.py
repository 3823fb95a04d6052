"""The queries of this subpackage and the SQL of those that SQL can express."""

from __future__ import annotations

from . import exact_dedup, jaccard, line_dedup, packing, pii, quality, secrets, segmentation, sharding, toxicity

QUERIES = {
    "op1_ngram_jaccard": jaccard.query,
    "op2_pii": pii.query,
    "op3_toxicity": toxicity.query,
    "op4_exact_dedup": exact_dedup.query,
    "op5_packing": packing.query,
    "op6_quality_rules": quality.query,
    "op7_sharding": sharding.query,
    "op8_secrets": secrets.query,
    "op9_line_dedup": line_dedup.query,
    "op10_segmentation": segmentation.query,
}
ORACLES = {
    "op1_ngram_jaccard": jaccard.SQL,
    "op6_quality_rules": quality.sql(),
    "op4_exact_dedup": exact_dedup.SQL,
    "op9_line_dedup": line_dedup.SQL,
}
