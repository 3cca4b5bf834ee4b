"""Column functions on vectors, and their SQL names."""

from tuplerank.functions.vectors import (
    cp_score, dot, hadamard, kr_row, kron_row, lp_norm, normalise, relu, sigmoid, softplus, unrolled_cp, unrolled_norm,
)
from tuplerank.functions.sqlnames import register_functions

__all__ = [
    "cp_score", "dot", "hadamard", "kr_row", "kron_row", "lp_norm", "normalise", "relu", "register_functions",
    "sigmoid", "softplus", "unrolled_cp", "unrolled_norm",
]
