"""The queries of the training-data operators, with the SQL that states the same rows where SQL can."""

from __future__ import annotations

from .decontam import op10_decontamination
from .pii import op9_pii
from .quality import op3_quality
from .rules import ORACLE_OP8, op8_quality_rules
from .sentencepiece_unigram import op4_sentencepiece
from .sharding import op5_sharding
from .simhash import op2_simhash
from .suffix_dedup import ORACLE_OP7, op7_suffix_dedup
from .toxicity import op6_toxicity
from .window_dedup import ORACLE_OP1, op1_window_dedup

QUERIES = {f.__name__: f for f in (op1_window_dedup, op2_simhash, op3_quality, op4_sentencepiece, op5_sharding, op6_toxicity, op7_suffix_dedup, op8_quality_rules, op9_pii, op10_decontamination)}
ORACLES = {"op1_window_dedup": ORACLE_OP1, "op7_suffix_dedup": ORACLE_OP7, "op8_quality_rules": ORACLE_OP8}
