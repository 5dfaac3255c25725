"""Column helpers: dominance, gamma tests, Z-order cells, deterministic samples."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dominates(alpha: Column, beta: Column, a: Column | int, b: Column | int) -> Column:
    """Whether the pair (alpha, beta) is componentwise at least (a, b)."""
    return (alpha >= a) & (beta >= b)


def strictly_dominates(alpha: Column, beta: Column, a: Column, b: Column) -> Column:
    return dominates(alpha, beta, a, b) & ((alpha > a) | (beta > b))


def takes_member(mode: str, a: Column | int, b: Column | int, delta: int) -> Column:
    """Whether a search for (a, b) takes a member row (alpha, beta, gamma, bar) of a node it visits.

    alpha mode: no earlier frontier entry qualifies.  threshold mode tests the shorter
    dimension on each side of delta and may take a vertex twice.  bridged mode adds the
    last entry up to delta (``bar``), so each vertex is taken once.
    """
    gamma, alpha = F.col("gamma"), F.col("alpha")
    if mode == "alpha":
        return gamma < a
    low, high = (alpha <= delta) & (gamma < a), (alpha > delta) & (gamma < b)
    if mode == "threshold":
        return low | high
    if mode == "bridged":
        return low | (high & (F.col("bar") < a))
    raise ValueError(f"unknown gamma mode {mode}")


def zorder(x: Column, y: Column, bits: int = 16) -> Column:
    """Interleaved bits of two small non-negative integers."""
    places = F.sequence(F.lit(0), F.lit(bits - 1))

    def spread(value: Column, shift: int) -> Column:
        return F.aggregate(
            places,
            F.lit(0).cast("long"),
            lambda total, i: total + F.pmod(F.floor(value / F.pow(F.lit(2), i)), F.lit(2)).cast("long") * F.pow(F.lit(2), 2 * i + shift).cast("long"),
        )

    return spread(x, 0) + spread(y, 1)


def sample_key(vid: Column) -> Column:
    """Multiplicative hash that orders vertices for a deterministic sample."""
    return F.pmod(vid * 48271, F.lit(2147483647))


def node_name(alpha: Column, beta: Column, comp: Column) -> Column:
    return F.concat_ws("|", alpha.cast("string"), beta.cast("string"), comp.cast("string"))
