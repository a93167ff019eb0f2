"""Cost model, error scaling, integer prediction and zigzag as Column expressions.

All stay inside whole-stage code generation. `log2` of powers of two is avoided
where an integer is wanted: bit lengths come from the binary string of the value.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The constant of the segment law, bits of a segment by layout, bits of a block's header.
C_DEFAULT = 0.10997
B_SEG = {"narrow": 136, "wide32": 160, "spline": 96, "wide64": 320}
BLOCK_HEADER_BITS = 40

#: Terms of the minimum cost that do not depend on C and b_seg.
_BASE = 1 / (2 * math.log(2)) + 1 + 0.5 * math.log2(2 * math.log(2))


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def base_bits(C: float = C_DEFAULT, b_seg: int = 136) -> float:
    """Bits a key at gap variance 1: 3.908 at the defaults."""
    return _BASE + 0.5 * math.log2(C * b_seg)


def eps_factor(C: float = C_DEFAULT, b_seg: int = 136) -> float:
    """Optimal error bound over gap deviation: 4.553 at the defaults."""
    return math.sqrt(2 * math.log(2) * C * b_seg)


def bit_length(x) -> Column:
    """Bits of a non-negative integer; 0 for 0."""
    x = _c(x).cast("long")
    return F.when(x <= 0, F.lit(0)).otherwise(F.length(F.bin(x))).cast("int")


def expected_segments(n, var, eps, C: float = C_DEFAULT) -> Column:
    return C * _c(n) * _c(var) / (_c(eps) * _c(eps))


def index_segments(n, var, mean, eps) -> Column:
    """The law of learned indexes, which do depend on the mean gap; for contrast."""
    return _c(n) * _c(var) / ((_c(mean) * _c(eps)) * (_c(mean) * _c(eps)))


def predicted_bits(n, var, eps, C: float = C_DEFAULT, b_seg: int = 136) -> Column:
    return expected_segments(n, var, eps, C) * b_seg + _c(n) * F.ceil(F.log2(2 * _c(eps) + 1)).cast("double")


def eps_star(var, n=None, exact: bool = False, C: float = C_DEFAULT, b_seg: int = 136) -> Column:
    """Error bound of least predicted space; exact keeps the factor n/(n+1)."""
    e = F.sqrt(_c(var)) * eps_factor(C, b_seg)
    return e * F.sqrt(_c(n) / (_c(n) + 1)) if exact else e


def min_bits(n, var, C: float = C_DEFAULT, b_seg: int = 136) -> Column:
    """Least predicted bits of n keys. A constant gap costs one segment, and nothing costs less than that."""
    each = F.lit(base_bits(C, b_seg)) + 0.5 * F.log2(F.when(_c(var) > 0, _c(var)))
    total = F.greatest(F.lit(float(b_seg)), _c(n).cast("double") * F.greatest(F.lit(0.0), each))
    return F.when(_c(var) > 0, total).otherwise(F.lit(float(b_seg)))


def scale_eps(eps) -> Column:
    """Largest bound of the same residual width: 2^(k+1) - 1 for eps in [2^k, 2^(k+1))."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), bit_length(F.floor(_c(eps)).cast("long"))) - 1


def chosen_eps(var, scale: bool = True, C: float = C_DEFAULT, b_seg: int = 136) -> Column:
    """Integer bound for a block: 0 at constant gaps, 1 at least otherwise."""
    e = F.greatest(F.lit(1).cast("long"), F.floor(eps_star(var, C=C, b_seg=b_seg)).cast("long"))
    e = scale_eps(e) if scale else e
    return F.when(_c(var) > 0, e).otherwise(F.lit(0).cast("long"))


def residual_bits(eps) -> Column:
    """Sign and magnitude of [-eps, eps]; none at 0."""
    e = _c(eps)
    return F.when(e == 0, F.lit(0)).otherwise(bit_length(e) + 1)


def uniform_gap_var(universe, n) -> Column:
    """Gap variance of n keys drawn uniformly: that of spacings, U^2 n / ((n+1)^2 (n+2))."""
    u, n = _c(universe).cast("double"), _c(n).cast("double")
    return u * u * n / ((n + 1) * (n + 1) * (n + 2))


def uniform_bits(universe, n, C: float = C_DEFAULT, b_seg: int = 136) -> Column:
    return min_bits(n, uniform_gap_var(universe, n), C, b_seg)


def itlb_bits(universe, n) -> Column:
    """Approximate least bits of any code for n keys below universe."""
    n = _c(n).cast("double")
    return n * (1 / math.log(2) + F.log2(_c(universe) / n))


def predict(i, dx, dy, x_lo, y_lo) -> Column:
    """Value of a segment at position i: integers only, rounding half away from the corner by truncating division."""
    i, dx, dy, x_lo, y_lo = map(_c, (i, dx, dy, x_lo, y_lo))
    d = i - x_lo
    half = F.shiftright(dx, 1)
    half = F.when(d < 0, -half).when(d > 0, half).otherwise(F.lit(0).cast("long"))
    return F.when(dx == 0, y_lo).otherwise(F.call_function("div", dy * d + half, F.when(dx != 0, dx)) + y_lo)


def zigzag(c) -> Column:
    c = _c(c).cast("long")
    return F.shiftleft(c, 1).bitwiseXOR(F.shiftright(c, 63))


def unzigzag(c) -> Column:
    c = _c(c).cast("long")
    return F.shiftrightunsigned(c, 1).bitwiseXOR(-(c.bitwiseAND(F.lit(1).cast("long"))))


def pair_word(low, high) -> Column:
    """Two 32-bit keys in one 64-bit word."""
    return F.shiftleft(_c(high).cast("long"), 32).bitwiseOR(_c(low).cast("long"))
