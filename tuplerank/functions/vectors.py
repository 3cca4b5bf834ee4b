"""Vector arithmetic as Spark columns.

The ``unrolled_*`` forms spell the sum out for a known rank, so that whole-stage code
generation covers it; the others work for any length through higher-order functions.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def hadamard(*vectors) -> Column:
    """Component-wise product."""
    return reduce(lambda a, b: F.zip_with(a, b, lambda x, y: x * y), map(_col, vectors))


def total(vector) -> Column:
    return F.aggregate(_col(vector), F.lit(0.0), lambda acc, x: acc + x)


def dot(a, b) -> Column:
    return total(hadamard(a, b))


def cp_score(*vectors) -> Column:
    """Sum over components of the product of all vectors."""
    return total(hadamard(*vectors))


def unrolled_cp(vectors, rank: int) -> Column:
    """``cp_score`` in the vectors' own type, spelled out for ``rank`` components."""
    terms = [reduce(lambda a, b: a * b, (_col(v)[r] for v in vectors)) for r in range(rank)]
    return reduce(lambda a, b: a + b, terms)


def lp_norm(vector, p: float = 2.0) -> Column:
    x = F.transform(_col(vector), lambda v: F.pow(F.abs(v.cast("double")), F.lit(float(p))))
    return F.pow(total(x), F.lit(1.0 / p))


def unrolled_norm(vector, rank: int, p: float = 2.0) -> Column:
    v = _col(vector)
    if p == float("inf"):
        return F.greatest(*[F.abs(v[r]).cast("double") for r in range(rank)], F.lit(0.0))
    if p == 2:
        return F.sqrt(reduce(lambda a, b: a + b, (v[r].cast("double") * v[r].cast("double") for r in range(rank))))
    parts = [F.pow(F.abs(v[r].cast("double")), F.lit(float(p))) for r in range(rank)]
    return F.pow(reduce(lambda a, b: a + b, parts), F.lit(1.0 / p))


def normalise(vector) -> Column:
    """Unit vector; a zero vector stays zero."""
    v = _col(vector)
    size = lp_norm(v, 2)
    return F.transform(v, lambda x: F.when(size > 0, x / size).otherwise(F.lit(0.0)))


def kr_row(*vectors) -> Column:
    """Row of the Khatri-Rao product: the component-wise product."""
    return hadamard(*vectors)


def kron_row(a, b) -> Column:
    """Row of the Kronecker product, first vector slow."""
    a, b = _col(a), _col(b)
    return F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: x * y)))


def softplus(x) -> Column:
    x = _col(x)
    return F.greatest(x, F.lit(0.0)) + F.log1p(F.exp(-F.abs(x)))


def sigmoid(x) -> Column:
    return 1.0 / (1.0 + F.exp(-_col(x)))


def relu(x) -> Column:
    return F.greatest(_col(x), F.lit(0.0))
