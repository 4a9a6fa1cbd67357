"""The operators' queries over their whole tables; SQL where it can express one."""

from __future__ import annotations

from slicetext.llm.bitsliced import OP4_SQL, op4_bitsliced_top5
from slicetext.llm.html_text import op1_block_tree_text
from slicetext.llm.langid import op8_segmentation_language
from slicetext.llm.line_crf import op7_line_crf_quality
from slicetext.llm.packing import op2_genetic_packing
from slicetext.llm.pieces import op10_piece_round_trip
from slicetext.llm.preference import OP5_SQL, op5_preference_pairs
from slicetext.llm.rendezvous import op9_rendezvous_shards
from slicetext.llm.repetition import op3_suffix_repetition
from slicetext.llm.simhash import op6_simhash_components

QUERIES = {
    "op1_block_tree_text": op1_block_tree_text,
    "op2_genetic_packing": op2_genetic_packing,
    "op3_suffix_repetition": op3_suffix_repetition,
    "op4_bitsliced_top5": op4_bitsliced_top5,
    "op5_preference_pairs": op5_preference_pairs,
    "op6_simhash_components": op6_simhash_components,
    "op7_line_crf_quality": op7_line_crf_quality,
    "op8_segmentation_language": op8_segmentation_language,
    "op9_rendezvous_shards": op9_rendezvous_shards,
    "op10_piece_round_trip": op10_piece_round_trip,
}
ORACLES = {"op4_bitsliced_top5": OP4_SQL, "op5_preference_pairs": OP5_SQL}
