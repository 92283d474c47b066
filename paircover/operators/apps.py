"""Distance questions answered from a cover.

Inside a side of a pair two points are less than ``rho`` times any distance across apart, ``rho = d**(1/p) / 2**sigma``;
each function names the sigma that its guarantee needs and builds the cover with it unless one is given.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import cells
from ..plans.strategy import maybe_broadcast, meet
from ..sources.store import cut
from ..spec import CoverSpec
from . import cover, tree


def spec_for(spec: CoverSpec, rho: float, p: float = math.inf) -> CoverSpec:
    """The least separation whose sides are smaller than ``rho`` times the distance across."""
    sigma = 0
    while spec.dims ** (0 if math.isinf(p) else 1 / p) / 2**sigma > rho + 1e-12:
        sigma += 1
    return CoverSpec(spec.dims, spec.bits, float(max(1, 2 ** (sigma + 1))) if sigma else 1.0, axis_rule=spec.axis_rule)


def at_reps(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """The cover of different points with the coordinates of both representatives, ``a_x`` and ``b_x``."""
    pairs = cover.build(points.select("grp", "pid", "x"), spec, located=True)
    return pairs.withColumns({f"{s}_{c}": F.col(f"{s}_rep.{f}") for s in "ab" for c, f in (("x", "x"), ("rep", "pid"))})


def bounds(pairs: DataFrame, spec: CoverSpec, p: float = math.inf) -> DataFrame:
    """``low`` and ``high``: no distance across a pair is smaller or larger."""
    side = F.pow(F.lit(2.0), F.lit(spec.bits) - F.col("depth"))
    diff = F.zip_with("a_key", "b_key", lambda u, v: F.abs(u - v))
    near, far = F.transform(diff, lambda g: F.greatest(g - 1, F.lit(0))), F.transform(diff, lambda g: g + 1)
    return pairs.withColumns({"low": cells.norm_of(near, p) * side, "high": cells.norm_of(far, p) * side})


def distinct_points(points: DataFrame, spec: CoverSpec) -> DataFrame:
    return tree.clean(points, spec).groupBy("grp", "x").agg(F.min("pid").alias("pid"), F.count("*").alias("n"))


def closest_pair(points: DataFrame, spec: CoverSpec, p: float = math.inf) -> DataFrame:
    """The exact closest pair of different points: it is a pair of two single boxes where sides are no wider than the gap.  One row: p, q, dist."""
    return k_closest(points, 1, spec, p)


def k_closest(points: DataFrame, k: int, spec: CoverSpec, p: float = math.inf) -> DataFrame:
    """The exact ``k`` closest pairs of different points, by (dist, p, q).

    The least bound ``t`` with at least ``k`` point pairs at or below it comes from a histogram of upper bounds by power
    of two; only pairs whose lower bound is within ``t`` are expanded.
    """
    one = cut(distinct_points(points, spec), "points")
    wide = spec_for(spec, 1.0, p)
    pairs = cut(bounds(cover.build(one.select("grp", "pid", "x"), wide), wide, p), "pairs")
    steps = pairs.groupBy(F.ceil(F.log2("high")).alias("e")).agg(F.sum(F.col("a_n") * F.col("b_n")).alias("n")).orderBy("e").collect()  # at most as many rows as depths
    total, top = 0, None
    for row in steps:
        total, top = total + row["n"], 2.0 ** row["e"]
        if total >= k:
            break
    if top is None:
        top = 0.0
    met = expand(pairs.where(F.col("low") <= top), one, wide)
    dist = cells.distance("ax", "bx", p)
    return met.select("grp", F.least("ap", "bp").alias("p"), F.greatest("ap", "bp").alias("q"), dist.alias("dist")).orderBy("dist", "p", "q").limit(k)


def expand(pairs: DataFrame, one: DataFrame, spec: CoverSpec) -> DataFrame:
    """All point pairs of the given pairs: (grp, ap, ax, bp, bx)."""
    slim = pairs.select("grp", "depth", "a_key", "b_key")
    a = cover.members(slim, one, "a", spec).withColumnsRenamed({"pid": "ap", "x": "ax"})
    return cover.members(a, one, "b", spec).withColumnsRenamed({"pid": "bp", "x": "bx"})


def all_nearest(points: DataFrame, spec: CoverSpec, p: float = math.inf) -> DataFrame:
    """The exact nearest other point of every point: pid, nearest, dist; the smallest id of equally near ones.

    A point's nearest neighbour is across a pair in which the point stands alone.  Pairs whose lower bound is above the
    point's least upper bound are dropped before the other side is expanded.
    """
    one = cut(distinct_points(points, spec), "points")
    wide = spec_for(spec, 1.0, p)
    pairs = cut(bounds(cover.build(one.select("grp", "pid", "x"), wide), wide, p), "pairs")
    flat = None
    for s, o in ("ab", "ba"):
        part = pairs.where(f"{s}_n = 1").select("grp", F.col(f"{s}_rep").alias("pid"), "depth", F.col(f"{o}_key").alias("b_key"), "low", "high")
        flat = part if flat is None else flat.unionByName(part)
    best = flat.groupBy("grp", "pid").agg(F.min("high").alias("bound"))
    hopeful = meet(flat, best, ["grp", "pid"]).where("low <= bound").select("grp", F.col("pid").alias("q"), "depth", "b_key")
    met = cover.members(hopeful, one.select("grp", "pid", "x"), "b", wide)
    met = meet(met, one.select("grp", F.col("pid").alias("q"), F.col("x").alias("qx")), ["grp", "q"])
    near = met.groupBy("grp", "q").agg(F.min(F.struct(cells.distance("qx", "x", p).alias("dist"), "pid")).alias("m"))
    return near.select("grp", F.col("q").alias("pid"), F.col("m.pid").alias("nearest"), F.col("m.dist").alias("dist"))


def diameter(points: DataFrame, spec: CoverSpec, eps: float = 0.1, p: float = math.inf) -> DataFrame:
    """(grp, diameter): the largest representative distance, at least (1 - eps) times the true one."""
    one = distinct_points(points, spec)
    wide = spec_for(spec, eps / 2, p)
    pairs = at_reps(one, wide)
    return pairs.groupBy("grp").agg(F.max(cells.distance("a_x", "b_x", p)).alias("diameter"))


def kth_distance(points: DataFrame, k: int, spec: CoverSpec, eps: float = 0.1, p: float = math.inf) -> DataFrame:
    """(grp, k, dist): the k-th smallest distance of different points with a relative error of at most eps.

    Weights are summed over bins of the distance first, then over the parts of the one bin that holds the k-th, then
    over the distances of the one part: no task orders all distances.
    """
    one = distinct_points(points, spec)
    wide = spec_for(spec, eps / 2, p)
    pairs = at_reps(one, wide)
    steps = pairs.groupBy("grp", cells.distance("a_x", "b_x", p).alias("dist")).agg(F.sum(F.col("a_n") * F.col("b_n")).alias("n"))
    steps = cut(steps.withColumn("at", F.log2("dist")), "distances")
    left = steps.select("grp").distinct().withColumn("k", F.lit(k).cast("long"))
    for parts in (2**6, 2**18):  # bins of an octave; a word's distances have some thousand of the first, each with 4,096 of the second
        steps = steps.withColumn("bin", F.floor(F.col("at") * parts))
        left = cut(_bin_of(steps.groupBy("grp", "bin").agg(F.sum("n").alias("n")), "bin", left), "bin")
        steps = steps.join(left.select("grp", "bin"), ["grp", "bin"], "left_semi").drop("bin")
        left = left.drop("bin")
    return _bin_of(steps, "dist", left).select("grp", F.lit(k).alias("k"), "dist")


def _bin_of(bins: DataFrame, by: str, left: DataFrame) -> DataFrame:
    """(grp, k, by): the first bin of each group up to which k lie, and which of its own the k-th is."""
    upto = F.sum("n").over(W.partitionBy("grp").orderBy(by))
    first = bins.withColumn("upto", upto).join(left, "grp").where("upto >= k").groupBy("grp", "k").agg(F.min(F.struct(by, "upto", "n")).alias("b"))
    return first.select("grp", (F.col("k") - F.col("b.upto") + F.col("b.n")).alias("k"), f"b.{by}")


def distance_stats(points: DataFrame, spec: CoverSpec, p: float = math.inf) -> DataFrame:
    """Weighted count, mean and second moment of representative distances, and the bounds of the mean."""
    one = distinct_points(points, spec)
    pairs = bounds(at_reps(one, spec), spec, p)
    w, d = F.col("a_n") * F.col("b_n"), cells.distance("a_x", "b_x", p)
    total = F.sum(w)
    return pairs.groupBy("grp").agg(total.alias("n"), (F.sum(w * d) / total).alias("mean"), (F.sum(w * d * d) / total).alias("square_mean"), (F.sum(w * F.col("low")) / total).alias("mean_low"), (F.sum(w * F.col("high")) / total).alias("mean_high"))


def histogram(points: DataFrame, spec: CoverSpec, low: float, high: float, bins: int, p: float = math.inf) -> DataFrame:
    """Point pairs by bin of the representative distance (bin 0: below, bins + 1: above)."""
    one = distinct_points(points, spec)
    pairs = at_reps(one, spec)
    return pairs.groupBy("grp", F.width_bucket(cells.distance("a_x", "b_x", p), F.lit(float(low)), F.lit(float(high)), F.lit(bins)).alias("bin")).agg(F.sum(F.col("a_n") * F.col("b_n")).alias("n"))


def count_within(points: DataFrame, radius: float, spec: CoverSpec, exact: bool = False, p: float = math.inf) -> DataFrame:
    """Pairs of different points within ``radius``: lower and upper count, and the exact one where asked (only pairs that the radius cuts are expanded)."""
    one = distinct_points(points, spec)
    one = cut(one, "points") if exact else one
    pairs = bounds(cover.build(one.select("grp", "pid", "x"), spec), spec, p)
    pairs = cut(pairs, "pairs") if exact else pairs
    w = F.col("a_n") * F.col("b_n")
    out = pairs.agg(F.coalesce(F.sum(F.when(F.col("high") <= radius, w)), F.lit(0)).alias("at_least"), F.coalesce(F.sum(F.when(F.col("low") <= radius, w)), F.lit(0)).alias("at_most"))
    if not exact:
        return out
    cut_by = expand(pairs.where((F.col("low") <= radius) & (F.col("high") > radius)), one, spec)
    more = cut_by.where(cells.distance("ax", "bx", p) <= radius).agg(F.count("*").alias("more"))
    return out.crossJoin(more).select("at_least", "at_most", (F.col("at_least") + F.col("more")).alias("exact"))  # one row each


def spanner(points: DataFrame, spec: CoverSpec, stretch: float = 2.0, p: float = 2) -> DataFrame:
    """Edges (grp, src, dst, w) between representatives: paths are at most ``stretch`` times the distance."""
    one = distinct_points(points, spec)
    wide = spec_for(spec, (stretch - 1) / (2 * (stretch + 1)), p)
    pairs = at_reps(one, wide)
    return pairs.select("grp", F.least("a_rep", "b_rep").alias("src"), F.greatest("a_rep", "b_rep").alias("dst"), cells.distance("a_x", "b_x", p).alias("w")).distinct()


def spanning_tree(edges: DataFrame) -> DataFrame:
    """Minimum spanning forest of an edge list by rounds: each component takes its least edge (ties by ids), components merge by pointer jumping."""
    edges = cut(edges.select("src", "dst", "w").distinct(), "edges")
    nodes = edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct().withColumn("label", F.col("node"))
    nodes, taken = cut(nodes, "labels"), None
    while True:
        a, b = (nodes.select(F.col("node").alias(c), F.col("label").alias(f"l_{c}")) for c in ("src", "dst"))
        across = edges.join(a, "src").join(b, "dst").where("l_src <> l_dst")
        both = across.select("l_src", "l_dst", "w", "src", "dst").union(across.select("l_dst", "l_src", "w", "src", "dst"))
        best = cut(both.groupBy("l_src").agg(F.min(F.struct("w", "src", "dst", "l_dst")).alias("e")).select("l_src", "e.*"), "least")
        if not best.limit(1).count():
            return taken if taken is not None else edges.limit(0)
        picked = best.select("src", "dst", "w").distinct()
        taken = cut(picked if taken is None else taken.union(picked).distinct(), "taken")
        # each component points to the one across its least edge; of two that point to each other the smaller is the head
        up = best.select(F.col("l_src").alias("l"), F.col("l_dst").alias("to"))
        back = up.select(F.col("l").alias("to"), F.col("to").alias("back"))
        up = cut(up.join(back, "to", "left").select("l", F.when((F.col("back") == F.col("l")) & (F.col("l") < F.col("to")), F.col("l")).otherwise(F.col("to")).alias("to")), "up")
        while True:
            jump = up.select(F.col("l").alias("to"), F.col("to").alias("next"))
            new = cut(up.join(jump, "to", "left").select("l", F.col("to").alias("was"), F.coalesce("next", "to").alias("to")), "up")
            moved = new.where("was <> to").limit(1).count()
            up = new.select("l", "to")
            if not moved:
                break
        nodes = cut(nodes.join(up.withColumnRenamed("l", "label"), "label", "left").select("node", F.coalesce("to", "label").alias("label")), "labels")


def oracle_build(points: DataFrame, spec: CoverSpec, p: float = 2) -> DataFrame:
    """One stored distance for each pair: (grp, depth, a_key, b_key, dist)."""
    one = distinct_points(points, spec)
    return at_reps(one, spec).select("grp", "depth", "a_key", "b_key", cells.distance("a_x", "b_x", p).alias("dist"))


def oracle_query(probes: DataFrame, stored: DataFrame, spec: CoverSpec) -> DataFrame:
    """Stored distance of each probe (grp, p, q, px, qx): one equi-join."""
    return cover.locate_pair(probes, stored, spec)


def graph_distances(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """Shortest paths from each source (column ``src``) over an undirected edge list, by relaxation until nothing changes: (source, node, dist)."""
    both = cut(edges.select("src", "dst", "w").union(edges.select("dst", "src", "w")), "edges")
    found = cut(sources.select(F.col("src").alias("source"), F.col("src").alias("node"), F.lit(0.0).alias("dist")), "paths")
    while True:
        step = found.join(both, found["node"] == both["src"]).select("source", F.col("dst").alias("node"), (F.col("dist") + F.col("w")).alias("dist"))
        new = cut(found.union(step).groupBy("source", "node").agg(F.min("dist").alias("dist")), "paths")
        changed = new.join(found.withColumnRenamed("dist", "was"), ["source", "node"], "left").where("was is null or dist < was").limit(1).count()
        found = new
        if not changed:
            return found


def similar_regions(edges: DataFrame, longest: float) -> DataFrame:
    """(node, region): components of a spanning tree after edges longer than ``longest`` are cut; region is the least node."""
    forest = cut(spanning_tree(edges), "tree")
    both = forest.where(F.col("w") <= longest).select("src", "dst")
    both = cut(both.union(both.select("dst", "src")), "links")
    nodes = forest.select(F.col("src").alias("node")).union(forest.select("dst")).distinct()
    labels = cut(nodes.withColumn("region", F.col("node")), "labels")
    while True:
        near = both.join(labels.withColumnRenamed("node", "src"), "src").groupBy(F.col("dst").alias("node")).agg(F.min("region").alias("near"))
        new = cut(labels.join(near, "node", "left").select("node", F.col("region").alias("was"), F.least("region", F.coalesce("near", "region")).alias("region")), "labels")
        moved = new.where("was <> region").limit(1).count()
        labels = new.select("node", "region")
        if not moved:
            return labels


def potential(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """Far field of the kernel 1 / distance: per group, the sum over pairs of both weights over the distance of the box centroids."""
    one = distinct_points(points, spec)
    pairs = cover.build(one.select("grp", "pid", "x"), spec)
    depths = maybe_broadcast(pairs.select("depth").distinct(), 64)
    moments = one.join(depths).groupBy("grp", "depth", cells.box_key("x", "depth", spec).alias("key")).agg(*(F.avg(F.col("x")[j].cast("double")).alias(f"c{j}") for j in range(spec.dims)))
    for s in "ab":
        pairs = meet(pairs, moments.select("grp", "depth", F.col("key").alias(f"{s}_key"), F.array(*(f"c{j}" for j in range(spec.dims))).alias(f"{s}_c")), ["grp", "depth", f"{s}_key"])
    return pairs.groupBy("grp").agg(F.sum(F.col("a_n") * F.col("b_n") / cells.distance("a_c", "b_c", 2)).alias("potential"))
