"""Queries of this subpackage and their SQL; the entry module adds them when the subpackage is there."""

from __future__ import annotations

from gapseq.llm.byte_bpe import op6_byte_bpe
from gapseq.llm.chat_format import OP10_SQL, op10_chat_format
from gapseq.llm.class_lm import op4_class_lm
from gapseq.llm.decontamination import OP2_SQL, op2_decontamination
from gapseq.llm.jaccard_join import OP9_SQL, op9_jaccard_join
from gapseq.llm.license_scan import OP3_SQL, op3_licenses
from gapseq.llm.quality_classifier import op8_quality
from gapseq.llm.secret_scan import op7_secrets
from gapseq.llm.sharding import op5_sharding
from gapseq.llm.spot_fingerprints import op1_fingerprints

QUERIES = {
    "op1_fingerprints": op1_fingerprints,
    "op2_decontamination": op2_decontamination,
    "op3_licenses": op3_licenses,
    "op4_class_lm": op4_class_lm,
    "op5_sharding": op5_sharding,
    "op6_byte_bpe": op6_byte_bpe,
    "op7_secrets": op7_secrets,
    "op8_quality": op8_quality,
    "op9_jaccard_join": op9_jaccard_join,
    "op10_chat_format": op10_chat_format,
}
ORACLES = {
    "op2_decontamination": OP2_SQL,
    "op3_licenses": OP3_SQL,
    "op9_jaccard_join": OP9_SQL,
    "op10_chat_format": OP10_SQL,
}
