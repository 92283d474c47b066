"""What is counted: sizes, changed pairs, checks of a cover's promises, work."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import cells
from ..plans.strategy import maybe_broadcast, meet
from ..sources.store import cut
from ..spec import CoverSpec, extra_depths
from . import baselines, cover, tree


def cover_size(points: DataFrame, spec: CoverSpec) -> DataFrame:
    return cover.build(points, spec).groupBy("grp").agg(F.count("*").alias("n_pairs"))


def new_pairs(points: DataFrame, probes: DataFrame, spec: CoverSpec, s_list: list[float]) -> DataFrame:
    """(s, pid, new_pairs): pairs that touch the leaf of each probe when it is inserted into all other points.

    One pass serves every s: a probe's box at pair depth t is new where no other point shares it, and its pairs are the
    other boxes met at those depths.  ``probes`` is a stated short list of ids (column pid) and is broadcast.
    """
    points = tree.clean(points, spec)
    probe = points.join(F.broadcast(probes.select("pid")), "pid").select("grp", "pid", F.col("x").alias("px"))
    other = points.select("grp", F.col("pid").alias("q"), "x")
    met = other.join(F.broadcast(probe), "grp").where("pid <> q")
    met = met.select("grp", "pid", "x", cells.apart_depth("px", "x", spec).alias("kappa"), cells.shared_depth("px", "x", spec).alias("shared"))
    alone = met.groupBy("grp", "pid").agg(F.max("shared").alias("deepest"))
    sweep = F.explode(F.array(*(F.struct(F.lit(float(s)).alias("s"), F.lit(extra_depths(s)).alias("sigma")) for s in s_list))).alias("v")
    rows = met.where("kappa is not null").join(F.broadcast(alone), ["grp", "pid"]).select("grp", "pid", "x", "kappa", "deepest", sweep)  # one row a probe
    rows = rows.withColumn("t", F.col("kappa") + F.col("v.sigma")).where(F.col("t") > F.col("deepest"))
    boxes = rows.select("grp", F.col("v.s").alias("s"), "pid", "t", cells.box_key("x", "t", spec).alias("key")).distinct()
    return boxes.groupBy("s", "pid").agg(F.count("*").alias("new_pairs"))


def ratio_curve(real: DataFrame, uniform: DataFrame) -> DataFrame:
    """(s, real_pairs, uniform_pairs, ratio): sums over the probes of two new_pairs frames."""
    a = real.groupBy("s").agg(F.sum("new_pairs").alias("real_pairs"))
    b = uniform.groupBy("s").agg(F.sum("new_pairs").alias("uniform_pairs"))
    return a.join(b, "s").select("s", "real_pairs", "uniform_pairs", F.round(F.col("uniform_pairs") / F.col("real_pairs"), 6).alias("ratio"))


def removed_pairs(points: DataFrame, probes: DataFrame, spec: CoverSpec, s_list: list[float]) -> DataFrame:
    """Pairs that go when a probe is deleted: the same as those that its insertion brings."""
    return new_pairs(points, probes, spec, s_list).withColumnRenamed("new_pairs", "removed_pairs")


def inflation(points: DataFrame, dims: int, bits: int, s_list: list[float]) -> DataFrame:
    """(s, strong, standard, inflation)."""
    out = None
    for s in s_list:
        spec = CoverSpec(dims, bits, s)
        a = cover.build(points, spec).agg(F.count("*").alias("strong"))
        b = baselines.standard(points, spec).agg(F.count("*").alias("standard"))
        row = a.crossJoin(b).select(F.lit(float(s)).alias("s"), "strong", "standard", F.round(F.col("strong") / F.col("standard"), 6).alias("inflation"))  # one row each
        out = row if out is None else out.unionByName(row)
    return out


def bounds(dims: int) -> dict[str, int]:
    """Boxes that cover one side, the bound on strong over any other cover, and boxes around a box."""
    gamma = math.ceil(1 + 6 * dims) ** dims
    return {"gamma": gamma, "inflation": gamma**2, "neighbours": 3**dims}


def work_ratio(points: DataFrame, spec: CoverSpec) -> dict[str, float]:
    """Rounds and calls of the frontier, per finished call; and join candidates of the level join per pair."""
    counts: list = []
    pairs = cover.frontier(points, spec, counts)
    n = pairs.count()
    rounds, calls, effective = counts[0]
    clean = tree.clean(points, spec)
    boxes = tree.occupied(clean, range(2, spec.last + 1), spec)
    candidates = cover.touching(boxes, boxes, spec, lambda a, b: F.lit(True)).count()
    return {"pairs": n, "rounds": rounds, "calls": calls, "calls_per_effective": calls / max(effective, 1), "candidates_per_pair": candidates / max(n, 1)}


def tree_size(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(n_points, nodes, boxes): compressed nodes and uncompressed boxes."""
    one = tree.clean(points, spec).select("grp", "x").distinct().agg(F.count("*").alias("n_points"))
    nodes = tree.compress(points, spec).agg(F.count("*").alias("nodes"))
    boxes = tree.occupied(tree.clean(points, spec), range(spec.bits + 1), spec).agg(F.count("*").alias("boxes"))
    return one.crossJoin(nodes).crossJoin(boxes)  # one row each


def coverage(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(times, n): how many pairs of different points are covered how often; right is one row, once."""
    clean = tree.clean(points, spec)
    return times_covered(cover.build(clean, spec), clean, spec)


def times_covered(pairs: DataFrame, clean: DataFrame, spec: CoverSpec) -> DataFrame:
    """The same of listed box pairs, right or not, without a row for each pair of points.

    What two listed pairs cover is disjoint or nested.  So the points of a pair are covered once more than those above it
    say, and are taken from what these count.  Only where an id stands for several points, or a box is paired with itself,
    are all pairs of points expanded.
    """
    listed = cut(pairs.groupBy("grp", "depth", "a_key", "b_key").agg(F.count("*").alias("own")), "listed")
    if clean.groupBy("grp", "pid").count().where("count > 1").limit(1).count() or listed.where("a_key = b_key").limit(1).count():
        return _times_expanded(pairs, clean, spec)
    on = ["grp", "depth", "a_key", "b_key"]
    boxes = listed.select("grp", "depth", "a_key").union(listed.select("grp", "depth", "b_key")).distinct()
    sizes = cover.members(boxes, clean, "a", spec).groupBy("grp", "depth", "a_key").agg(F.count("*").alias("a_n"))
    weighed = meet(listed, sizes, ["grp", "depth", "a_key"])
    weighed = meet(weighed, sizes.select("grp", "depth", F.col("a_key").alias("b_key"), F.col("a_n").alias("b_n")), ["grp", "depth", "b_key"])
    code = F.xxhash64(*on).alias("code")
    a, b = cells.ancestor("a_key", "up"), cells.ancestor("b_key", "up")
    parts = int(clean.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # a small file is many rows here
    lifted = listed.repartition(parts, *on).select(*on, F.explode(F.sequence(F.lit(1), F.col("depth").cast("int"))).alias("up"))
    lifted = lifted.select("grp", *(F.col(c).alias(f"{c}_of") for c in on[1:]), (F.col("depth") - F.col("up")).cast(listed.schema["depth"].dataType).alias("depth"), F.least(a, b).alias("a_key"), F.greatest(a, b).alias("b_key")).where("a_key <> b_key")
    # boxes above all pairs are many and hardly any is listed: codes tell which could be, keys which are
    codes = cut(meet(lifted.select(code), listed.select(code), "code", "left_semi").distinct(), "codes")
    lifted = lifted.withColumn("code", code).join(maybe_broadcast(codes), "code", "left_semi")
    above = meet(lifted, listed, on).groupBy("grp", *(F.col(f"{c}_of").alias(c) for c in on[1:])).agg(F.sum("own").alias("above"))
    found = meet(weighed, above, on, "left").select("own", F.coalesce("above", F.lit(0)).alias("above"), (F.col("a_n") * F.col("b_n")).alias("n"))
    steps = F.array(F.struct((F.col("above") + F.col("own")).alias("times"), F.col("n").alias("n")), F.struct(F.col("above").alias("times"), (-F.col("n")).alias("n")))
    return found.select(F.inline(steps)).where("times > 0").groupBy("times").agg(F.sum("n").alias("n")).where("n > 0")


def _times_expanded(pairs: DataFrame, clean: DataFrame, spec: CoverSpec) -> DataFrame:
    """By definition, a row for each pair of points that a listed pair covers."""
    pairs = pairs.select("grp", "depth", "a_key", "b_key")
    a = cover.members(pairs, clean, "a", spec).select("grp", "depth", "a_key", "b_key", F.col("pid").alias("p"))
    met = cover.members(a, clean, "b", spec).select("grp", F.least("p", "pid").alias("p"), F.greatest("p", "pid").alias("q"))
    return met.groupBy("grp", "p", "q").agg(F.count("*").alias("times")).groupBy("times").agg(F.count("*").alias("n"))


def weight_identity(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(covered, expected): point pairs by the weights of the cover, and by counting; equal at any scale."""
    clean = tree.clean(points, spec)
    covered = cover.build(clean, spec).agg(F.coalesce(F.sum(F.col("a_n") * F.col("b_n")), F.lit(0)).alias("covered"))
    sizes = clean.groupBy("grp", "x").agg(F.count("*").alias("n")).groupBy("grp").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("sq"))
    return covered.crossJoin(sizes.agg(F.coalesce(F.sum(F.expr("(n * n - sq) div 2")), F.lit(0)).alias("expected")))  # one row each


def separation_slack(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(slack, n_pairs): the least gap of a pair in halves of its sides; at least s."""
    pairs = cover.build(points, spec)
    return pairs.agg(F.min((cells.widest_gap("a_key", "b_key") - 1) * 2).cast("long").alias("slack"), F.count("*").alias("n_pairs"))


def level_bounds(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(violations, n_pairs, above, below): sides whose owners don't satisfy parent's depth < pair depth <= own depth, and how far all sides are from both ends, summed."""
    nodes = tree.compress(points, spec)
    view = cover.node_view(cover.build(points, spec), nodes, spec)
    slim = nodes.select("grp", "node_id", "parent_depth", F.col("depth").alias("own"))
    sides = meet(view.select("grp", "depth", F.col("a_node").alias("node_id")).union(view.select("grp", "depth", "b_node")), slim, ["grp", "node_id"], "left")
    ok = F.coalesce(F.expr("parent_depth < depth and depth <= own"), F.lit(False))
    return sides.agg(F.count(F.when(~ok, 1)).alias("violations"), F.expr("count(*) div 2").alias("n_pairs"), F.sum(F.col("depth") - F.col("parent_depth")).alias("above"), F.sum(F.col("own") - F.col("depth")).alias("below"))


def maximality(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(parent_gap, n_pairs): pairs by the gap of their boxes' parents at the apart depth; above 1 the parents were apart already."""
    up = lambda s: cells.ancestor(f"{s}_key", spec.sigma + 1)
    return cover.build(points, spec).groupBy(cells.widest_gap(up("a"), up("b")).alias("parent_gap")).agg(F.count("*").alias("n_pairs"))


def index_space(posts: DataFrame, n_pairs: int) -> DataFrame:
    """(rows_per_pair, dirty_share) of stored postings."""
    return posts.agg((F.count("*") / F.lit(n_pairs)).alias("rows_per_pair"), F.avg(F.when(F.col("live"), 0.0).otherwise(1.0)).alias("dirty_share"))


def saving(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(n_pairs, point_pairs, saving): pairs stored for each point pair."""
    k = cover.build(points, spec).agg(F.count("*").alias("n_pairs"))
    n = tree.clean(points, spec).select("grp", "x").distinct().groupBy("grp").agg(F.count("*").alias("n")).agg(F.sum(F.expr("n * (n - 1) div 2")).alias("point_pairs"))
    return k.crossJoin(n).select("n_pairs", "point_pairs", F.round(F.col("n_pairs") / F.col("point_pairs"), 6).alias("saving"))  # one row each
