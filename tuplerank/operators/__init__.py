"""Retrieval operators."""

from tuplerank.operators.blockwise import Budget, Report, block_topk, load_state, resume, save_state
from tuplerank.operators.enumeration import full_enumeration
from tuplerank.operators.lattice import lattice_topk
from tuplerank.operators.ranking import block_maxima, cut_blocks, rank_mode
from tuplerank.operators.threshold import survivor_count, threshold_topk

__all__ = [
    "Budget", "Report", "block_maxima", "block_topk", "cut_blocks", "full_enumeration", "lattice_topk", "load_state", "rank_mode",
    "resume", "save_state", "survivor_count", "threshold_topk",
]
