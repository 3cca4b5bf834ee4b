"""Systems the engine is compared with."""

from tuplerank.baselines.coupling import CoupledTooLarge, couple_modes
from tuplerank.baselines.mips import METHODS, mips_topk
from tuplerank.baselines.potential_only import potential_only_topk, rank_aggregate
from tuplerank.operators.enumeration import full_enumeration

__all__ = ["METHODS", "CoupledTooLarge", "couple_modes", "full_enumeration", "mips_topk", "potential_only_topk", "rank_aggregate"]
