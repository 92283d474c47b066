"""What the covers are compared with."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import cells
from ..spec import CoverSpec
from . import cover, tree
from .updates import IDENTITY


def all_pairs(points: DataFrame, spec: CoverSpec, p: float = float("inf")) -> DataFrame:
    """Every pair of points with its distance: (grp, p, q, dist).  Quadratic by definition; for small sets."""
    points = tree.clean(points, spec)
    a, b = (points.select("grp", F.col("pid").alias(n), F.col("x").alias(f"{n}x")) for n in "pq")
    return a.join(b, "grp").where("p < q").select("grp", "p", "q", cells.distance("px", "qx", p).alias("dist"))


def rebuild_delta(old_points: DataFrame, new_points: DataFrame, spec: CoverSpec) -> tuple[DataFrame, DataFrame]:
    """(added, removed) by building both covers."""
    old, new = (cover.build(x, spec).select(*IDENTITY) for x in (old_points, new_points))
    return new.exceptAll(old), old.exceptAll(new)


def standard(points: DataFrame, spec: CoverSpec, counts: list | None = None) -> DataFrame:
    """The usual cover over tree nodes: split the node pair until the boxes themselves are s-separated.  (grp, u_id, v_id, u_depth, v_depth)."""
    side = lambda s: F.when(F.col(f"{s}_leaf"), 0.0).otherwise(F.pow(F.lit(2.0), F.lit(spec.bits) - F.col(f"{s}_depth")))
    low = lambda s: F.when(F.col(f"{s}_leaf"), F.col(f"{s}_x")).otherwise(F.transform(f"{s}_key", lambda v: F.shiftleft(v, 0) * F.pow(F.lit(2.0), F.lit(spec.bits) - F.col(f"{s}_depth")).cast("long")))

    def enrich(pairs: DataFrame) -> DataFrame:
        pairs = pairs.withColumns({"u_side": side("u"), "v_side": side("v"), "u_low": low("u"), "v_low": low("v")})
        return pairs.withColumn("far", cells.separated("u_low", "u_side", "v_low", "v_side", spec.s)).drop("u_side", "v_side", "u_low", "v_low")

    return tree.split_pairs(points, spec, enrich, F.col("far"), counts).select("grp", "u_id", "v_id", "u_depth", "v_depth")


def shifted(points: DataFrame, spec: CoverSpec, shift: list[int]) -> tuple[DataFrame, CoverSpec]:
    """The points under a translation of the domain, which needs one more coordinate bit."""
    moved = F.zip_with("x", F.array(*(F.lit(v).cast("long") for v in shift)), lambda u, v: u + v)
    return points.withColumn("x", moved), CoverSpec(spec.dims, spec.bits + 1, spec.s, spec.norm, spec.axis_rule, spec.duplicates)


def shift_of(spec: CoverSpec, seed: int) -> list[int]:
    """A random translation, the same for the same seed."""
    rng = random.Random(seed)
    return [rng.randrange(2**spec.bits) for _ in range(spec.dims)]


def shifted_sizes(points: DataFrame, spec: CoverSpec, seeds: list[int]) -> DataFrame:
    """(seed, n_pairs): cover size under one random translation a seed."""
    out = None
    for seed in seeds:
        moved, wide = shifted(points, spec, shift_of(spec, seed))
        row = cover.build(moved, wide).agg(F.lit(seed).alias("seed"), F.count("*").alias("n_pairs"))
        out = row if out is None else out.unionByName(row)
    return out


def worst_case_budget(s: float, dims: int) -> int:
    """Pairs that an update must expect when the data don't count: of the order of ``s**dims``."""
    return int(round(max(1.0, s) ** dims))
