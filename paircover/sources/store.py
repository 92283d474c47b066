"""Stored state: written intermediates, postings with lazy deletion, versioned snapshots."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.strategy import meet

_OWN: list[str] = []


def work_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, which driver and executors share; where it is unset (tests), a folder of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not _OWN:
        _OWN.append("file://" + tempfile.mkdtemp(prefix="cover-"))
    return _OWN[0]


def place(spark: SparkSession, name: str) -> str:
    """A new path for a written table."""
    return f"{work_dir(spark)}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame, name: str = "step", path: str | None = None) -> DataFrame:
    """Write and read again, so the lineage ends in files that outlive any executor."""
    path = path or place(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


# -- postings: one row for each side of a pair ------------------------------

def postings(pairs: DataFrame, version: int = 0) -> DataFrame:
    """Both orientations of each pair, keyed by box: (grp, depth, key, partner_key, live, version of writing)."""
    one = pairs.select("grp", "depth", F.col("a_key").alias("key"), F.col("b_key").alias("partner_key"))
    two = pairs.select("grp", "depth", F.col("b_key").alias("key"), F.col("a_key").alias("partner_key"))
    return one.unionByName(two).withColumn("live", F.lit(True)).withColumn("version", F.lit(version))


def mirror(rows: DataFrame) -> DataFrame:
    return rows.select("grp", "depth", F.col("partner_key").alias("key"), F.col("key").alias("partner_key"), "live", "version")


def mark_dirty(emptied: DataFrame, version: int) -> DataFrame:
    """Tombstones of boxes that no point is in any more; the postings stay as they are."""
    return emptied.select("grp", "depth", "key").distinct().withColumn("version", F.lit(version))


def read(posts: DataFrame, tombstones: DataFrame | None = None, repair: bool = True) -> DataFrame:
    """Live postings: those that were written before a tombstone of their box or of their partner are left out; a box that filled again has newer ones."""
    if tombstones is None or not repair:
        return posts
    dead = tombstones.groupBy("grp", "depth", "key").agg(F.max("version").alias("died"))
    rest = meet(posts, dead, ["grp", "depth", "key"], "left").where("died is null or version >= died").drop("died")
    rest = meet(rest, dead.withColumnRenamed("key", "partner_key"), ["grp", "depth", "partner_key"], "left").where("died is null or version >= died")
    return rest.select("grp", "depth", "key", "partner_key", "live", "version")


def compact(posts: DataFrame, tombstones: DataFrame) -> DataFrame:
    """The repaired postings as a new table; the tombstones can go then."""
    return cut(read(posts, tombstones), "compacted")


# -- versions ----------------------------------------------------------------

def write_pairs(pairs: DataFrame, path: str) -> None:
    """Keys only, by depth and in key order; counts and representatives belong to the occupancy."""
    pairs.select("grp", "depth", "kappa", "a_key", "b_key").repartitionByRange("grp", "depth", "a_key").sortWithinPartitions("grp", "depth", "a_key").write.mode("overwrite").partitionBy("depth").parquet(path)


class Versions:
    """Snapshots of named tables under one folder.  A version counts once its pointer file stands, and a crash leaves the pointers of earlier ones."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")
        path = spark._jvm.org.apache.hadoop.fs.Path
        self._path = path
        self._fs = path(self.folder).getFileSystem(spark._jsc.hadoopConfiguration())

    def versions(self) -> list[int]:
        at = self._path(f"{self.folder}/done")
        if not self._fs.exists(at):
            return []
        return sorted(int(f.getPath().getName()) for f in self._fs.listStatus(at) if f.getPath().getName().isdigit())

    def current(self) -> int | None:
        found = self.versions()
        return found[-1] if found else None

    def write(self, version: int, **tables: DataFrame) -> None:
        """Write all tables of a version, then its pointer.  Writing a version again replaces it, so a replayed batch does no harm."""
        pointer = self._path(f"{self.folder}/done/{version}")
        self._fs.delete(pointer, False)
        for name, df in tables.items():
            df.write.mode("overwrite").parquet(f"{self.folder}/v{version}/{name}")
        self._fs.create(pointer, True).close()

    def drop_before(self, version: int) -> None:
        """Delete the versions before ``version``, pointers first."""
        for old in self.versions():
            if old < version:
                self._fs.delete(self._path(f"{self.folder}/done/{old}"), False)
                self._fs.delete(self._path(f"{self.folder}/v{old}"), True)

    def table(self, name: str, version: int | None = None) -> DataFrame:
        version = self.current() if version is None else version
        return self.spark.read.parquet(f"{self.folder}/v{version}/{name}")
