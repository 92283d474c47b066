"""Maintenance: which pairs a batch of insertions and deletions adds, removes and hands over.

In the box view a cover depends on occupied boxes only.  A box that becomes occupied adds its pairs, one that becomes
empty takes its pairs away, and no other pair changes, so a batch in any order has one net effect.  The state is the
table of occupied boxes with their counts.  A batch is turned into changes of counts; only boxes whose count leaves or
reaches zero are joined, through their ancestor at the apart depth, to the boxes around that ancestor's parent and then
to the boxes below the other side.  Neither step builds boxes of points that did not change.

Stored boxes lie in folders by the hash of what the joins look them up by, so a small batch opens only the folders of
the boxes it asks for (:class:`Boxes`).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import cells
from ..sources.store import cut
from ..spec import CoverSpec
from . import cover, tree

IDENTITY = ["grp", "depth", "a_key", "b_key"]


#: Folders of stored boxes, if nothing else is said: some thousand boxes each at least, and many more folders than a batch asks for.
FOLDERS = 128


@dataclass
class Delta:
    points: DataFrame
    added: DataFrame
    removed: DataFrame
    counts: DataFrame  # (grp, depth, key, n, dn): touched boxes, their count before and its change

    def rows(self) -> DataFrame:
        """Both kinds with a ``change`` column."""
        return self.added.withColumn("change", F.lit("added")).unionByName(self.removed.withColumn("change", F.lit("removed")))


def net_changes(base: DataFrame, changes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(inserted, deleted) points: the last operation on a point (grp, pid) counts; deleting an absent point does nothing, inserting a present one moves it.

    Points of different groups are different, whatever their ids; a move to another group is a deletion and an insertion.
    """
    grp = F.coalesce(F.col("grp").cast("string"), F.lit("")) if "grp" in changes.columns else F.lit("")
    last = changes.select(grp.alias("grp"), "seq", "op", "pid", "x").groupBy("grp", "pid").agg(F.max_by(F.struct("op", "x"), "seq").alias("l")).select("grp", "pid", "l.*")
    met = last.join(base.select("grp", "pid", F.col("x").alias("old_x")), ["grp", "pid"], "left")
    here = F.col("old_x").isNotNull()
    same = here & F.coalesce(F.col("x") == F.col("old_x"), F.lit(False))
    inserted = met.where((F.col("op") == "I") & ~same).select("grp", "pid", "x")
    deleted = met.where(here & ((F.col("op") == "D") | ~same)).select("grp", "pid", F.col("old_x").alias("x"))
    return inserted, deleted


class Boxes:
    """Occupied boxes (grp, depth, key, n) of all depths, in folders by the hash of (grp, depth, parent)."""

    def __init__(self, table: DataFrame, folders: int = FOLDERS):
        self.table, self.folders = table.select("grp", "depth", "key", "n", self._folder("depth", cells.ancestor("key", 1), folders).alias("folder")) if "folder" not in table.columns else table, folders

    @staticmethod
    def of(points: DataFrame, spec: CoverSpec, folders: int = FOLDERS) -> Boxes:
        """Built from points, not stored."""
        found = tree.occupied(tree.clean(points, spec), range(2, spec.last + 1 + spec.sigma), spec)
        return Boxes(found.select("grp", "depth", "key", "n"), folders)

    @staticmethod
    def _folder(depth, parent, folders: int):
        return F.pmod(F.xxhash64("grp", depth, parent), F.lit(folders)).cast("int")

    def write(self, path: str) -> Boxes:
        self.table.repartition("folder").write.mode("overwrite").partitionBy("folder").parquet(path)
        return Boxes.read(self.table.sparkSession, path, self.folders)

    @staticmethod
    def read(spark, path: str, folders: int = FOLDERS) -> Boxes:
        schema = "grp string, depth int, key array<bigint>, n bigint, folder int"
        return Boxes(spark.read.schema(schema).parquet(path), folders)

    def around(self, wanted: DataFrame) -> DataFrame:
        """Stored boxes with every one whose parent is wanted: (grp, depth, parent) rows, depth that of the boxes.  Where these lie in at most half of the folders, only those are read."""
        named = [r[0] for r in wanted.select(self._folder("depth", F.col("parent"), self.folders).alias("f")).distinct().collect()]  # as many as there are folders, at most
        table = self.table if 2 * len(named) > self.folders else self.table.where(F.col("folder").isin(named))
        return table.select("grp", "depth", "key", "n")

    def changed(self, counts: DataFrame) -> Boxes:
        """After a batch: boxes with their new counts, without the emptied ones."""
        rest = self.table.drop("folder").join(counts.select("grp", "depth", "key"), ["grp", "depth", "key"], "left_anti")
        return Boxes(rest.unionByName(counts.select("grp", "depth", "key", (F.col("n") + F.col("dn")).alias("n")).where("n > 0")), self.folders)


def count_changes(boxes: Boxes, inserted: DataFrame, deleted: DataFrame, spec: CoverSpec) -> DataFrame:
    """(grp, depth, key, n, dn) of the touched boxes."""
    depths = range(2, spec.last + 1 + spec.sigma)
    more = tree.occupied(inserted, depths, spec).select("grp", "depth", "key", F.col("n").alias("dn"))
    less = tree.occupied(deleted, depths, spec).select("grp", "depth", "key", (-F.col("n")).alias("dn"))
    touched = cut(more.unionByName(less).groupBy("grp", "depth", "key").agg(F.sum("dn").alias("dn")), "touched")
    stored = boxes.around(touched.withColumn("parent", cells.ancestor("key", 1)))
    return touched.join(stored, ["grp", "depth", "key"], "left").select("grp", "depth", "key", F.coalesce("n", F.lit(0)).alias("n"), "dn")


def pairs_of(flipped: DataFrame, boxes: Boxes, counts: DataFrame, after: bool, spec: CoverSpec) -> DataFrame:
    """Pairs that have a box of ``flipped`` (grp, depth, key, n, dn), among the boxes before or after the batch.

    ``counts`` corrects the stored boxes where the batch touched them.
    """
    sigma = spec.sigma
    now = F.col("n") + F.col("dn") if after else F.col("n")
    tops = flipped.where(F.col("depth") >= 2 + sigma).select("grp", (F.col("depth") - sigma).alias("kappa"), cells.ancestor("key", sigma).alias("a_up"), F.col("key").alias("a_key"), now.alias("a_n"))

    def current(wanted):
        """Boxes as they are on this side of the batch, at least those under the wanted parents."""
        stored = boxes.around(wanted)
        if after:
            touched = counts.where("n > 0").select("grp", "depth", "key", now.alias("now"))
            fresh = counts.where("n = 0").select("grp", "depth", "key", now.alias("n"))
            stored = stored.join(touched, ["grp", "depth", "key"], "left").select("grp", "depth", "key", F.coalesce("now", "n").alias("n")).unionByName(fresh).where("n > 0")
        return stored.withColumn("parent", cells.ancestor("key", 1))

    around = cells.half_stencil(spec.dims)
    around = F.array_distinct(F.concat(around, F.transform(around, lambda o: F.transform(o, lambda v: -v))))
    seeds = tops.select("grp", "kappa", "a_up").distinct()
    near = seeds.withColumn("off", F.explode(around)).select("grp", F.col("kappa").alias("depth"), "a_up", F.zip_with(cells.ancestor("a_up", 1), "off", lambda u, v: u + v).alias("parent"))
    met = near.join(current(near), ["grp", "depth", "parent"]).where(cells.apart("a_up", "key"))
    met = met.select("grp", F.col("depth").alias("kappa"), "a_up", F.col("key").alias("b_key"), F.col("n").alias("b_n"))
    for k in range(sigma):
        met = cut(met.drop("b_n"), "met")
        lower = current(met.select("grp", (F.col("kappa") + k + 1).alias("depth"), F.col("b_key").alias("parent"))).withColumn("kappa", F.col("depth") - k - 1)
        met = met.withColumnRenamed("b_key", "parent").join(lower, ["grp", "kappa", "parent"]).select("grp", "kappa", "a_up", F.col("key").alias("b_key"), F.col("n").alias("b_n"))
    pairs = tops.join(met, ["grp", "kappa", "a_up"]) if sigma else met.withColumnRenamed("a_up", "a_key").join(tops.drop("a_up"), ["grp", "kappa", "a_key"])
    none = F.lit(None).cast("long")
    pairs = pairs.select("grp", (F.col("kappa") + sigma).alias("depth"), "kappa", "a_key", "b_key", "a_n", "b_n", none.alias("a_rep"), none.alias("b_rep"))
    return cover.canonical(pairs).distinct()


def apply(base: DataFrame, changes: DataFrame, spec: CoverSpec, boxes: Boxes | None = None) -> Delta:
    """The points after a batch, the pairs that it adds and those that it removes, with counts but without representatives.

    ``boxes``: the stored boxes of ``base``; without them they are built, which costs as much as the points are many.
    """
    base = tree.clean(base, spec)
    boxes = boxes or Boxes(cut(Boxes.of(base, spec).table, "boxes"))
    inserted, deleted = net_changes(base, changes)
    inserted, deleted = cut(tree.clean(inserted, spec), "inserted"), cut(deleted, "deleted")
    after = base.join(deleted.select("grp", "pid"), ["grp", "pid"], "left_anti").select("grp", "pid", "x").unionByName(inserted)
    counts = cut(count_changes(boxes, inserted, deleted, spec), "counts")
    came, went = counts.where("n = 0 and n + dn > 0"), counts.where("n > 0 and n + dn <= 0")
    return Delta(after, pairs_of(came, boxes, counts, True, spec), pairs_of(went, boxes, counts, False, spec), counts)


def insert(base: DataFrame, points: DataFrame, spec: CoverSpec) -> Delta:
    return apply(base, _as_changes(points, spec, "I"), spec)


def delete(base: DataFrame, points: DataFrame, spec: CoverSpec) -> Delta:
    return apply(base, _as_changes(points, spec, "D"), spec)


def _as_changes(points: DataFrame, spec: CoverSpec, op: str) -> DataFrame:
    return tree.clean(points, spec).select("grp", F.lit(1).alias("seq"), F.lit(op).alias("op"), "pid", "x")


def tree_delta(old: DataFrame, new: DataFrame) -> DataFrame:
    """Nodes that appear and disappear: a new point's leaf, and a new node above it where it parts an edge."""
    key = ["grp", "node_id"]
    came = new.join(old.select(key), key, "left_anti").select(*key, "depth", "is_leaf", F.lit("added").alias("change"))
    went = old.join(new.select(key), key, "left_anti").select(*key, "depth", "is_leaf", F.lit("removed").alias("change"))
    return came.unionByName(went)


def ownership_moves(pairs: DataFrame, old: DataFrame, new: DataFrame, spec: CoverSpec) -> DataFrame:
    """(grp, depth, a_key, b_key, side, old_node, new_node) of kept pairs whose box has another owner: only boxes of nodes that came or went are looked at."""
    delta = tree_delta(old, new).where("not is_leaf").select("grp", "node_id").distinct()
    inner = lambda nodes: tree.spans(nodes.join(delta, ["grp", "node_id"], "left_semi"), spec).select("grp", "depth", "key")
    boxes = inner(old).union(inner(new)).distinct()
    owners = lambda nodes, name: tree.node_of(boxes, nodes, spec).select("grp", "depth", "key", F.col("node_id").alias(name))
    both = owners(old, "old_node").join(owners(new, "new_node"), ["grp", "depth", "key"]).where("old_node <> new_node")
    sides = [pairs.select(*IDENTITY, F.lit(s).alias("side"), F.col(f"{s}_key").alias("key")) for s in "ab"]
    return sides[0].union(sides[1]).join(both, ["grp", "depth", "key"]).drop("key")
