"""Occupied boxes and the compressed quadtree as tables.

Nodes are ``(grp, node_id, depth, key, parent_id, parent_depth, n_points, rep_pid, x, is_leaf)``; a leaf's depth is the
deepest that a pair can have, and ``x`` is a point of the node.
"""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import cells
from ..plans.strategy import meet
from ..sources.store import cut, place
from ..spec import CoverSpec


def valid(spec: CoverSpec):
    return F.coalesce((F.size("x") == spec.dims) & F.forall("x", lambda v: v.between(0, spec.top)), F.lit(False)) & F.col("pid").isNotNull()


def clean(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """(grp, pid, x) of the points inside the domain; a missing group is one group.  ``duplicates`` "reject" keeps the least pid of equal points."""
    grp = F.coalesce(F.col("grp").cast("string"), F.lit("")) if "grp" in points.columns else F.lit("")
    points = points.where(valid(spec)).select(grp.alias("grp"), "pid", "x")
    if spec.duplicates == "reject":
        points = points.groupBy("grp", "x").agg(F.min("pid").alias("pid")).select("grp", "pid", "x")
    if spec.duplicates == "jitter":
        nth = F.row_number().over(W.partitionBy("grp", "x").orderBy("pid")) - 1
        points = points.withColumn("nth", nth).select("grp", "pid", F.transform("x", lambda v, i: F.when(i == 0, F.least(v + F.col("nth"), F.lit(2**spec.bits - 1))).otherwise(v)).alias("x"))
    return points


def rejects(points: DataFrame, spec: CoverSpec) -> DataFrame:
    return points.where(~valid(spec))


def occupied(points: DataFrame, depths, spec: CoverSpec, located: bool = False) -> DataFrame:
    """(grp, depth, key, n, rep): occupied boxes of the depths with their points counted.  Equal points are combined first.

    ``located``: rep is (pid, x).  Its axes are carried through the same sums, one number each, so no join looks them up.
    """
    one = points.groupBy("grp", "x").agg(F.count("*").alias("n"), F.min("pid").alias("rep"))
    each = one.withColumn("depth", F.explode(F.array(*(F.lit(int(k)) for k in depths))))
    axes = [F.min_by(F.col("x")[j], "rep").alias(f"x{j}") for j in range(spec.dims)] if located else []
    boxes = each.groupBy("grp", "depth", cells.box_key("x", "depth", spec).alias("key")).agg(F.sum("n").alias("n"), F.min("rep").alias("rep"), *axes)
    if not located:
        return boxes
    return boxes.select("grp", "depth", "key", "n", F.struct(F.col("rep").alias("pid"), F.array(*(f"x{j}" for j in range(spec.dims))).alias("x")).alias("rep"))


def active(points: DataFrame, depth: int, spec: CoverSpec) -> DataFrame:
    """Points that may still be in a pair below ``depth``: another point is in their box or in one that touches it."""
    keyed = points.withColumn("key", cells.box_key("x", F.lit(depth), spec))
    boxes = keyed.groupBy("grp", "key").agg((F.min("x") != F.max("x")).alias("shared"))
    around = F.array(*(F.array(*(F.lit(v).cast("long") for v in o)) for o in itertools.product((-1, 0, 1), repeat=spec.dims) if any(o)))
    touched = boxes.select("grp", F.explode(F.transform(around, lambda o: F.zip_with("key", o, lambda u, v: u + v))).alias("key"))
    live = boxes.where("shared").select("grp", "key").union(touched).distinct()
    return meet(keyed, live, ["grp", "key"], "left_semi").select("grp", "pid", "x")


def compress(points: DataFrame, spec: CoverSpec, method: str = "count") -> DataFrame:
    """Nodes of the compressed tree.  count: a box is a node where two or more of its children are occupied; sorted: nodes are the shared boxes of neighbours in Morton order."""
    points = clean(points, spec)
    leaf = spec.last + spec.sigma
    ident = lambda depth, key: F.concat_ws(":", depth.cast("string"), cells.shown(key))
    one = points.groupBy("grp", "x").agg(F.count("*").alias("n_points"), F.min("pid").alias("rep_pid"))
    if method == "sorted":
        near = in_order(one.select("grp", "x", cells.morton("x", spec.bits, spec.dims).alias("code"))).withColumn("depth", cells.shared_depth("x", "after", spec))
        inner = near.select("grp", "depth", cells.box_key("x", "depth", spec).alias("key")).distinct()
    else:
        boxes = occupied(points, range(1, spec.bits + 1), spec)
        inner = boxes.groupBy("grp", (F.col("depth") - 1).alias("depth"), cells.ancestor("key", 1).alias("key")).agg(F.count("*").alias("c")).where("c > 1").drop("c")
    spread = one.withColumn("depth", F.explode(F.array(*(F.lit(k) for k in range(spec.bits)))))
    spread = spread.withColumn("key", cells.box_key("x", "depth", spec))
    inner = meet(spread, inner, ["grp", "depth", "key"]).groupBy("grp", "depth", "key").agg(F.sum("n_points").alias("n_points"), F.min("rep_pid").alias("rep_pid"), F.min("x").alias("x"))
    inner = inner.withColumn("is_leaf", F.lit(False))
    leaves = one.select("grp", F.lit(leaf).alias("depth"), F.col("x").alias("key"), "n_points", "rep_pid", "x", F.lit(True).alias("is_leaf"))
    nodes = inner.unionByName(leaves).withColumn("node_id", F.when(F.col("is_leaf"), F.concat(F.lit("p:"), cells.shown("x"))).otherwise(ident(F.col("depth"), F.col("key"))))
    return with_parent(nodes, spec)


def in_order(rows: DataFrame) -> DataFrame:
    """(grp, x, after): neighbours in the order of ``code`` in each group.  Ranges of rows are ordered one by one; only their ends meet in one task."""
    ranges = cut(rows.repartitionByRange("grp", "code").withColumn("part", F.spark_partition_id()), "ranges")  # written, so a row's range is fixed
    inside = ranges.withColumn("after", F.lead("x").over(W.partitionBy("grp", "part").orderBy("code"))).where("after is not null").select("grp", "x", "after")
    ends = ranges.groupBy("grp", "part").agg(F.min(F.struct("code", "x")).alias("first"), F.max(F.struct("code", "x")).alias("last"))
    across = ends.withColumn("after", F.lead("first.x").over(W.partitionBy("grp").orderBy("part"))).where("after is not null").select("grp", F.col("last.x").alias("x"), "after")
    return inside.union(across)


def with_parent(nodes: DataFrame, spec: CoverSpec) -> DataFrame:
    """The deepest node above each node; the root has none (depth -1)."""
    upper = nodes.where("not is_leaf").select("grp", F.col("depth").alias("d"), F.col("key").alias("k"), F.col("node_id").alias("parent_id"))
    top = F.least(F.col("depth"), F.lit(spec.bits))
    spread = nodes.where(top > 0).select("grp", "node_id", "x", F.explode(F.sequence(F.lit(0), top - 1)).alias("d")).withColumn("k", cells.box_key("x", "d", spec))
    parents = meet(spread, upper, ["grp", "d", "k"]).groupBy("grp", "node_id").agg(F.max(F.struct("d", "parent_id")).alias("p"))
    joined = meet(nodes, parents, ["grp", "node_id"], "left")
    return joined.select("grp", "node_id", "depth", "key", F.col("p.parent_id").alias("parent_id"), F.coalesce("p.d", F.lit(-1)).alias("parent_depth"), "n_points", "rep_pid", "x", "is_leaf")


def spans(nodes: DataFrame, spec: CoverSpec) -> DataFrame:
    """(grp, depth, key, node): every box that a node answers for, from below its parent down to its own depth."""
    each = nodes.select("grp", F.struct(*(c for c in nodes.columns if c != "grp")).alias("node"), "x", F.explode(F.sequence(F.col("parent_depth") + 1, "depth")).alias("at"))
    return each.select("grp", F.col("at").alias("depth"), cells.box_key("x", "at", spec).alias("key"), "node")


def node_of(boxes: DataFrame, nodes: DataFrame, spec: CoverSpec) -> DataFrame:
    """The shallowest node inside each box (grp, depth, key); null where the box is empty."""
    found = meet(boxes, spans(nodes, spec), ["grp", "depth", "key"], "left")
    return found.select(*boxes.columns, F.col("node.node_id").alias("node_id"), F.col("node.depth").alias("node_depth"), F.col("node.n_points").alias("n_points"))


def owners_below(nodes: DataFrame, depth: int) -> DataFrame:
    """The shallowest nodes at ``depth`` or below."""
    return nodes.where((F.col("parent_depth") < depth) & (F.col("depth") >= depth))


def locate(probes: DataFrame, nodes: DataFrame, spec: CoverSpec) -> DataFrame:
    """For each probe (grp, pid, x): the deepest node whose box holds it, and the deepest occupied box."""
    each = probes.withColumn("depth", F.explode(F.sequence(F.lit(0), F.lit(spec.bits)))).withColumn("key", cells.box_key("x", "depth", spec))
    met = meet(each, spans(nodes, spec), ["grp", "depth", "key"])
    inside = F.col("node.depth") <= F.col("depth")
    deepest = F.max("depth").alias("shared_depth")
    return met.groupBy("grp", "pid").agg(deepest, F.max(F.when(inside, F.struct("node.depth", "node.node_id"))).alias("n")).select("grp", "pid", "shared_depth", F.col("n.node_id").alias("node_id"), F.col("n.depth").alias("node_depth"))


def split_pairs(points: DataFrame, spec: CoverSpec, enrich, finished, counts: list | None = None) -> DataFrame:
    """Split pairs of different nodes until ``finished`` holds; returns the finished pairs with the columns of ``enrich``.

    The first round holds the pairs of siblings of the whole tree, which is all that a descent from (root, root) makes of
    pairs of a node with itself.  Each round is two joins to the children.  Rounds are written, and the finished pairs are
    read from all of them at once, so that no plan grows with the rounds.
    """
    nodes = cut(compress(points, spec).select("grp", "node_id", "parent_id", "depth", "x", "is_leaf", "key"), "nodes")
    side = lambda df, s: df.select("grp", *(F.col(c).alias(f"{s}_{n}") for c, n in (("node_id", "id"), ("depth", "depth"), ("x", "x"), ("is_leaf", "leaf"), ("key", "key"))), F.col("parent_id").alias(f"{s}_up"))
    us, vs = side(nodes, "u"), side(nodes, "v")
    columns = [c for c in us.columns + vs.columns[1:] if not c.endswith("_up")]
    front = meet(us.withColumn("v_up", F.col("u_up")), vs, ["grp", "v_up"]).where("u_id < v_id").select(columns)
    paths, calls = [], 0
    while True:
        paths.append(place(points.sparkSession, "front"))
        front = cut(enrich(front), path=paths[-1])
        size = front.count()
        if not size:
            break
        calls += size
        rest = front.where(~finished)
        first_u = F.col("u_depth") <= F.col("v_depth")
        left = meet(rest.where(first_u).select("grp", F.col("u_id").alias("u_up"), *(c for c in columns if c.startswith("v_"))), us, ["grp", "u_up"]).select(columns)
        right = meet(rest.where(~first_u).select("grp", F.col("v_id").alias("v_up"), *(c for c in columns if c.startswith("u_"))), vs, ["grp", "v_up"]).select(columns)
        front = left.unionByName(right)
    done = points.sparkSession.read.schema(front.schema).parquet(*paths).where(finished)
    if counts is not None:
        counts.append((len(paths) - 1, calls + nodes.count(), done.count()))
    return done
