"""Queries and SQL of the training-data operators."""

from .compaction import OP7_SQL, op7_sharding
from .decontamination import OP6_SQL, op6_decontamination
from .katz import op8_lm_scoring
from .language_id import op5_language
from .mixing import OP3_SQL, op3_mixing
from .near_dup import op9_near_dup
from .pii import op4_pii
from .quality_classifier import op1_quality
from .quality_rules import OP10_SQL, op10_quality_rules
from .token_shards import op2_token_shards

QUERIES = {
    "op1_quality": op1_quality,
    "op2_token_shards": op2_token_shards,
    "op3_mixing": op3_mixing,
    "op4_pii": op4_pii,
    "op7_sharding": op7_sharding,
    "op8_lm_scoring": op8_lm_scoring,
    "op9_near_dup": op9_near_dup,
    "op5_language": op5_language,
    "op6_decontamination": op6_decontamination,
    "op10_quality_rules": op10_quality_rules,
}
ORACLES = {
    "op6_decontamination": OP6_SQL,
    "op7_sharding": OP7_SQL,
    "op3_mixing": OP3_SQL,
    "op10_quality_rules": OP10_SQL,
}
