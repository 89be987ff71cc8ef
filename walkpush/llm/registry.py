"""The queries of the text operators and their SQL."""

from __future__ import annotations

from walkpush.llm import sharding
from walkpush.llm.decontaminate import op10_decontaminate
from walkpush.llm.idstore import op7_id_store
from walkpush.llm.langid import op4_language_id
from walkpush.llm.lm import op6_lm_scoring
from walkpush.llm.piece_fst import op8_pieces
from walkpush.llm.quality import op2_quality
from walkpush.llm.quality_rules import op5_quality_rules
from walkpush.llm.simhash import op9_simhash
from walkpush.llm.suffix_dedup import op3_suffix_dedup

QUERIES = {
    "op1_sharding": sharding.op1_sharding,
    "op2_quality": op2_quality,
    "op3_suffix_dedup": op3_suffix_dedup,
    "op4_language_id": op4_language_id,
    "op5_quality_rules": op5_quality_rules,
    "op6_lm_scoring": op6_lm_scoring,
    "op7_id_store": op7_id_store,
    "op8_pieces": op8_pieces,
    "op9_simhash": op9_simhash,
    "op10_decontaminate": op10_decontaminate,
}
ORACLES: dict[str, str] = {"op1_sharding": sharding.oracle_sql()}
