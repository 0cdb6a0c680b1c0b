"""Queries of the training-data operators and the DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from .chat import OP1_SQL, op1_prefix_targets
from .decision_list import op6_decision_list
from .decontaminate import OP7_SQL, op7_spaced_seeds
from .edit_counts import op3_edit_counts
from .line_dedup import OP9_SQL, op9_site_spread
from .piece_encoder import op5_shared_viterbi
from .rule_ensemble import op2_rule_ensemble
from .simhash import op4_golay_simhash
from .suffix_dedup import op8_deep_shallow
from .token_files import op10_simple8b_files

QUERIES = {
    "op1_prefix_targets": op1_prefix_targets,
    "op2_rule_ensemble": op2_rule_ensemble,
    "op3_edit_counts": op3_edit_counts,
    "op4_golay_simhash": op4_golay_simhash,
    "op5_shared_viterbi": op5_shared_viterbi,
    "op6_decision_list": op6_decision_list,
    "op7_spaced_seeds": op7_spaced_seeds,
    "op8_deep_shallow": op8_deep_shallow,
    "op9_site_spread": op9_site_spread,
    "op10_simple8b_files": op10_simple8b_files,
}
ORACLES = {
    "op1_prefix_targets": OP1_SQL,
    "op7_spaced_seeds": OP7_SQL,
    "op9_site_spread": OP9_SQL,
}
