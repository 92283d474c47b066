"""Batch construction of covers.

The level join needs no recursion.  Two points are covered by the pair of their boxes at depth ``kappa + sigma``, where
``kappa`` is the least depth at which their boxes are apart; so the boxes of a pair have apart ancestors at ``kappa``
whose parents touch.  Occupied boxes are therefore joined to the occupied boxes around their parents, an equi-join on
(group, depth, parent's neighbour), and boxes that are apart remain.  Copies of a point count, but add no pair.

Points are ``(grp, pid, x)``; pairs are ``(grp, depth, kappa, a_key, b_key, a_n, b_n, a_rep, b_rep)``, ``a_key < b_key``.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import cells
from ..plans import strategy
from ..sources import store
from ..spec import CoverSpec
from . import tree

SIDE = ["n", "rep"]


def _named(side: DataFrame, name: str) -> DataFrame:
    return side.select("grp", "depth", F.col("key").alias(f"{name}_key"), F.col("n").alias(f"{name}_n"), F.col("rep").alias(f"{name}_rep"))


def canonical(pairs: DataFrame) -> DataFrame:
    """Order the two sides of each pair by key."""
    turn = F.col("a_key") > F.col("b_key")
    swapped = {f"{x}_{c}": F.when(turn, F.col(f"{y}_{c}")).otherwise(F.col(f"{x}_{c}")) for x, y in ("ab", "ba") for c in ("key", "n", "rep")}
    rest = [c for c in pairs.columns if c not in swapped]
    return pairs.select(*rest, *(v.alias(k) for k, v in swapped.items()))


def touching(left: DataFrame, right: DataFrame, spec: CoverSpec, test, radius: int = 1, both_ways: bool = False) -> DataFrame:
    """Boxes of ``left`` and ``right`` (from ``tree.occupied``) at equal depth that pass ``test`` while their parents are within ``radius``."""
    around = cells.half_stencil(spec.dims, radius)
    if both_ways:
        around = F.concat(around, F.transform(around, lambda o: F.transform(o, lambda v: -v)))
    a = _named(left, "a").withColumn("up", cells.ancestor("a_key", 1)).withColumn("off", F.explode(around))
    a = a.withColumn("near", F.zip_with("up", "off", lambda u, v: u + v)).drop("up", "off")
    b = _named(right, "b").withColumn("near", cells.ancestor("b_key", 1))
    return strategy.meet(a, b, ["grp", "depth", "near"]).drop("near").where(test("a_key", "b_key"))


def descend(pairs: DataFrame, boxes: DataFrame, other: DataFrame, sigma: int) -> DataFrame:
    """Replace both boxes of each pair by the occupied boxes ``sigma`` depths below."""
    pairs = pairs.withColumn("kappa", F.col("depth"))
    if not sigma:
        return pairs
    pairs = pairs.select("grp", "kappa", (F.col("depth") + sigma).alias("depth"), F.col("a_key").alias("a_up"), F.col("b_key").alias("b_up"))
    for side, source in (("a", boxes), ("b", other)):
        pairs = strategy.meet(pairs, _named(source, side).withColumn(f"{side}_up", cells.ancestor(f"{side}_key", sigma)), ["grp", "depth", f"{side}_up"])
    return pairs.drop("a_up", "b_up")


def build(points: DataFrame, spec: CoverSpec, method: str = "level_join", separation: str = "strong", chunk: int | None = None, located: bool = False) -> DataFrame:
    """The cover of each group of points.

    ``method``: level_join, frontier (node pairs, round by round) or brute (point pairs).  ``separation``: strong,
    homogeneous, or standard (frontier only; see ``baselines.standard``).  ``chunk``: depths a round of the level join;
    None takes all at once, or what ``strategy`` thinks right.  ``located`` (level join): representatives are (pid, x).
    """
    if separation == "homogeneous" and spec.s > 2:
        return homogeneous(points, spec)
    if method == "brute":
        return brute(points, spec)
    if method == "frontier":
        return frontier(points, spec)
    points = tree.clean(points, spec)
    if chunk is None and strategy.splits(spec):
        return canonical(split_down(points, spec, located))
    chunk = chunk or strategy.depths_a_round(spec)
    found, live = None, points
    for first in range(2, spec.last + 1, chunk):
        depths = range(first, min(first + chunk, spec.last + 1))
        boxes = tree.occupied(live, [*depths, *range(depths[-1] + 1, depths[-1] + 1 + spec.sigma)], spec, located)
        upper = boxes.where(F.col("depth") <= depths[-1])
        pairs = canonical(descend(touching(upper, upper, spec, cells.apart), boxes, boxes, spec.sigma))
        found = pairs if found is None else found.unionByName(pairs)
        if depths[-1] < spec.last:
            live = tree.active(live, depths[-1], spec)
    return found


def split_down(points: DataFrame, spec: CoverSpec, located: bool = False) -> DataFrame:
    """The level join for large stencils: pairs of boxes that touch are split depth by depth, so no box is sent to all places around it.

    Rounds are written, and the pairs that are apart are read from all of them at once.
    """
    here = _named(tree.occupied(points, [1], spec), "a").select("grp", "a_key")
    around = F.concat(F.array(F.array(*[F.lit(0).cast("long")] * spec.dims)), cells.half_stencil(spec.dims))
    near = here.withColumn("off", F.explode(around)).select("grp", "a_key", F.zip_with("a_key", "off", lambda u, v: u + v).alias("b_key"))
    front = strategy.meet(near, here.select("grp", F.col("a_key").alias("b_key")), ["grp", "b_key"])
    spark, paths = points.sparkSession, []
    for depth in range(2, spec.last + 1):
        boxes = tree.occupied(points, [depth], spec, located)
        split = front.select("grp", F.col("a_key").alias("a_up"), F.col("b_key").alias("b_up"))
        for side in "ab":
            split = strategy.meet(split, _named(boxes, side).withColumn(f"{side}_up", cells.ancestor(f"{side}_key", 1)).drop("depth"), ["grp", f"{side}_up"])
        split = split.where("a_up <> b_up or a_key < b_key or a_key = b_key and a_n > 1").drop("a_up", "b_up")
        paths.append(store.place(spark, "split"))
        split = store.cut(split.select(F.lit(depth).alias("depth"), "*", cells.apart("a_key", "b_key").alias("apart")), path=paths[-1])
        front = split.where("not apart")
        spark._jvm.System.gc()  # else the shuffle files of all rounds stay
        if not front.limit(1).count():
            break
    pairs = spark.read.schema(split.schema).parquet(*paths).where("apart").drop("apart")
    if not spec.sigma:
        return pairs.withColumn("kappa", F.col("depth"))
    boxes = tree.occupied(points, range(2 + spec.sigma, spec.last + 1 + spec.sigma), spec, located)
    return descend(pairs, boxes, boxes, spec.sigma)


def homogeneous(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """Box pairs at the first depth where the gap reaches ``s / 2`` sides."""
    points = tree.clean(points, spec)
    deepest = spec.last + math.ceil(math.log2(spec.s / 2 + 1))
    boxes = tree.occupied(points, range(2, deepest + 1), spec)
    radius = math.ceil(spec.s / 2)
    pairs = touching(boxes, boxes, spec, lambda a, b: cells.homogeneous(a, b, spec.s) & ~cells.homogeneous(cells.ancestor(a, 1), cells.ancestor(b, 1), spec.s), radius)
    return canonical(pairs.withColumn("kappa", F.col("depth")))


def between(left: DataFrame, right: DataFrame, spec: CoverSpec) -> DataFrame:
    """Cover of the pairs with one point in each set: side a from ``left``, side b from ``right``."""
    left, right = tree.clean(left, spec), tree.clean(right, spec)
    depths = [*range(2, spec.last + 1 + spec.sigma)]
    a, b = tree.occupied(left, depths, spec), tree.occupied(right, depths, spec)
    top = F.col("depth") <= spec.last
    return descend(touching(a.where(top), b.where(top), spec, cells.apart, both_ways=True), a, b, spec.sigma)


def brute(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """The definition: every pair of different points names its box pair.  For small sets only."""
    points = tree.clean(points, spec)
    one = points.groupBy("grp", "x").agg(F.count("*").alias("n"), F.min("pid").alias("rep"))
    a, b = (one.select("grp", *(F.col(c).alias(f"{side}_{c}") for c in ("x", "n", "rep"))) for side in "ab")
    met = a.join(b, "grp").where("a_x < b_x").withColumn("kappa", cells.apart_depth("a_x", "b_x", spec)).withColumn("depth", F.col("kappa") + spec.sigma)
    keyed = met.select("grp", "depth", "kappa", cells.box_key("a_x", "depth", spec).alias("a_key"), cells.box_key("b_x", "depth", spec).alias("b_key"))
    turn = F.col("a_key") > F.col("b_key")
    keyed = keyed.select("grp", "depth", "kappa", F.when(turn, F.col("b_key")).otherwise(F.col("a_key")).alias("a_key"), F.when(turn, F.col("a_key")).otherwise(F.col("b_key")).alias("b_key")).distinct()
    return with_counts(keyed, tree.occupied(points, range(2, spec.last + 1 + spec.sigma), spec))


def with_counts(pairs: DataFrame, boxes: DataFrame) -> DataFrame:
    """Counts and representatives from occupancy, for pairs that store keys only."""
    for side in "ab":
        pairs = strategy.meet(pairs, _named(boxes, side), ["grp", "depth", f"{side}_key"])
    return pairs


def frontier(points: DataFrame, spec: CoverSpec, counts: list | None = None) -> DataFrame:
    """Node pairs of the compressed tree, split round by round until apart; ``counts`` receives (rounds, calls, effective)."""
    points = tree.clean(points, spec)
    apart_now = F.col("kappa") <= F.least("u_depth", "v_depth")
    done = tree.split_pairs(points, spec, lambda p: p.withColumn("kappa", cells.apart_depth("u_x", "v_x", spec)), apart_now, counts)
    boxes = tree.occupied(points, range(2, spec.last + 1 + spec.sigma), spec)
    met = done.select("grp", F.col("kappa").alias("depth"), cells.box_key("u_x", "kappa", spec).alias("a_key"), cells.box_key("v_x", "kappa", spec).alias("b_key"))
    return canonical(descend(with_counts(met, boxes), boxes, boxes, spec.sigma))


def members(pairs: DataFrame, points: DataFrame, side: str, spec: CoverSpec) -> DataFrame:
    """The points of one side of each pair."""
    depths = pairs.select("depth").distinct()
    keyed = points.join(F.broadcast(depths)).withColumn(f"{side}_key", cells.box_key("x", "depth", spec))  # at most as many depths as a word has bits
    return strategy.meet(pairs, keyed.select("grp", "depth", f"{side}_key", "pid", "x"), ["grp", "depth", f"{side}_key"])


def locate_pair(probes: DataFrame, pairs: DataFrame, spec: CoverSpec) -> DataFrame:
    """The one pair that covers each probe (grp, p, q, px, qx)."""
    keyed = probes.withColumn("depth", cells.pair_depth("px", "qx", spec))
    keyed = keyed.withColumns({"k1": cells.box_key("px", "depth", spec), "k2": cells.box_key("qx", "depth", spec)})
    keyed = keyed.select("grp", "p", "q", "depth", F.when(F.col("k1") > F.col("k2"), F.col("k2")).otherwise(F.col("k1")).alias("a_key"), F.when(F.col("k1") > F.col("k2"), F.col("k1")).otherwise(F.col("k2")).alias("b_key"))
    return strategy.meet(keyed, pairs, ["grp", "depth", "a_key", "b_key"], "left")


def node_view(pairs: DataFrame, nodes: DataFrame, spec: CoverSpec) -> DataFrame:
    """Pairs with the tree nodes that own their boxes: ``a_node`` and ``b_node``."""
    for side in "ab":
        boxes = pairs.select("grp", "depth", F.col(f"{side}_key").alias("key")).distinct()
        owners = tree.node_of(boxes, nodes, spec).select("grp", "depth", F.col("key").alias(f"{side}_key"), F.col("node_id").alias(f"{side}_node"))
        pairs = strategy.meet(pairs, owners, ["grp", "depth", f"{side}_key"])
    return pairs
