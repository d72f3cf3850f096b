"""The registered queries of this folder."""

from __future__ import annotations

from .audio_align import op3_audio_align
from .bpe import op1_bpe
from .license_scan import op2_license_scan
from .lm_scoring import op4_lm_scores
from .minhash_dedup import op10_minhash_dedup
from .mixing import op7_mix_sources
from .oracles import ORACLES
from .paragraph_dedup import op8_paragraph_dedup
from .quality_rules import op6_quality_rules
from .secret_scan import op9_secret_scan
from .sharding import op5_jump_shards

__all__ = ["ORACLES", "QUERIES"]

QUERIES = {f.__name__: f for f in (op1_bpe, op2_license_scan, op3_audio_align, op4_lm_scores, op5_jump_shards, op6_quality_rules, op7_mix_sources, op8_paragraph_dedup, op9_secret_scan, op10_minhash_dedup)}
