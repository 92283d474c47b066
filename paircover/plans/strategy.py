"""Choices that depend on sizes, made on the driver before a plan is built."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import CoverSpec

#: A round of the level join makes at most so many rows a point (boxes times half stencil).
ROWS_A_POINT = 2000
#: A side of a join is broadcast below so many rows.
BROADCAST_ROWS = 200_000


def depths_a_round(spec: CoverSpec) -> int:
    """All depths in one plan where the stencil is small, else so few that a round stays within ROWS_A_POINT."""
    return max(2, min(spec.last, ROWS_A_POINT // max(1, (3**spec.dims - 1) // 2)))


def splits(spec: CoverSpec) -> bool:
    """Whether the level join splits touching pairs depth by depth: with 13 and more neighbours a box, sending it to all of them costs more than the rounds."""
    return spec.dims > 2


def method_for(spec: CoverSpec) -> str:
    """The level join pays 3**dims neighbours a box; beyond four dimensions the frontier is cheaper."""
    return "level_join" if spec.dims <= 4 else "frontier"


def maybe_broadcast(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint only where the size was counted and is small."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def meet(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """Equi-join of two tables that grow with the points, by sorting both.

    Spark guesses the size of boxes as if no depth had been exploded, and would broadcast tables of many times that size.
    """
    return left.join(right.hint("merge"), on, how)


def estimate_pairs(points: DataFrame, spec: CoverSpec, share: float = 0.05, seed: int = 1) -> float:
    """Expected cover size from a sample: pairs a point, times the points.  A cover grows at most as its points, so this errs high on clustered sets."""
    from ..operators import cover

    sample = points.sample(share, seed)
    n, m = points.count(), sample.count()
    return n * cover.build(sample, spec).count() / m if m else 0.0


def refuse_above(points: DataFrame, spec: CoverSpec, budget: float) -> None:
    expected = estimate_pairs(points, spec)
    if expected > budget:
        raise ValueError(f"about {expected:.3g} pairs expected, more than the budget of {budget:.3g}; lower s or the dimensions")
