"""Scorers: multilinear ones with proved bounds, networks with learned potentials."""

from tuplerank.scorers.base import RoundedScorer, Scorer
from tuplerank.scorers.fixed import fixed_deep_tucker, fixed_net
from tuplerank.scorers.multilinear import CPScorer, DeepTuckerScorer, TuckerScorer
from tuplerank.scorers.networks import AdditiveNetScorer, ConvScorer, MaxPoolScorer, MLPScorer, NetScorer

__all__ = [
    "AdditiveNetScorer", "CPScorer", "ConvScorer", "DeepTuckerScorer", "MLPScorer", "MaxPoolScorer", "NetScorer", "RoundedScorer", "Scorer", "TuckerScorer", "fixed_deep_tucker", "fixed_net",
]
