"""Points from tables: quantising, raster blocks, uniform twins, and the point sets of the workloads.

The expressions give the same integers in Spark and in the SQL engine that checks them; names in braces stand for what differs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..spec import CoverSpec


def quantize(df: DataFrame, columns: list[str], spec: CoverSpec, low: list[float], high: list[float], scaling: str = "per_axis", pid: str = "pid") -> DataFrame:
    """Raw numbers into the half-open cube; the top edge is clamped to the last cell.  "shared" keeps the shape, "none" takes integers as they are."""
    top = 2**spec.bits
    if scaling == "none":
        axes = [F.col(c).cast("long") for c in columns]
    else:
        widths = [h - x for x, h in zip(low, high, strict=True)]
        widths = [max(widths)] * len(widths) if scaling == "shared" else widths
        axes = [F.floor((F.col(c).cast("double") - F.lit(float(x))) / F.lit(float(w)) * top) for c, x, w in zip(columns, low, widths, strict=True)]
        axes = [F.least(a, F.lit(top - 1)).cast("long") for a in axes]
    return df.select(F.col(pid).alias("pid"), F.array(*axes).alias("x"), *(["grp"] if "grp" in df.columns else []))


def blocks(raster: DataFrame, size: int, across: int) -> DataFrame:
    """(r, c, z) cells to points: one for each ``size`` x ``size`` block, coordinates in row order; incomplete blocks are left out."""
    at = (F.pmod("r", F.lit(size)) * size + F.pmod("c", F.lit(size))).cast("int")
    pid = F.floor(F.col("r") / size) * (across // size) + F.floor(F.col("c") / size)
    grouped = raster.groupBy(pid.cast("long").alias("pid")).agg(*(F.max(F.when(at == k, F.col("z"))).alias(f"z{k}") for k in range(size * size)))
    return grouped.select("pid", F.array(*(f"z{k}" for k in range(size * size))).alias("x")).where(~F.exists("x", lambda v: v.isNull()))


def read_raster(spark: SparkSession, path: str) -> DataFrame:
    """Grid text, one row of numbers a line in files whose first number is the row: (r, c, z)."""
    parts = F.split(F.trim("value"), r"\s+")
    return spark.read.text(path).select(parts[0].cast("long").alias("r"), F.posexplode(F.slice(parts, 2, F.size(parts))).alias("c", "z")).select("r", F.col("c").cast("long"), F.col("z").cast("double"))


def running_sum(df: DataFrame, key: str, value, block: int = 4096) -> DataFrame:
    """(key, w): sum of ``value`` up to each integer key.  Blocks of keys, blocks of blocks and so on: the one task at the top sees one row in ``block**3``."""
    return _summed(df.select(F.col(key).cast("long").alias("key"), value.alias("v")), block, 3)


def _summed(rows: DataFrame, block: int, levels: int) -> DataFrame:
    if not levels:
        return rows.select("key", F.sum("v").over(W.orderBy("key")).alias("w"))
    rows = rows.withColumn("b", F.floor(F.col("key") / block))
    heads = rows.groupBy(F.col("b").alias("key")).agg(F.sum("v").alias("v"))
    before = _summed(heads, block, levels - 1).join(heads, "key").select(F.col("key").alias("b"), (F.col("w") - F.col("v")).alias("before"))
    inside = F.sum("v").over(W.partitionBy("b").orderBy("key"))
    return rows.withColumn("inside", inside).join(before, "b").select("key", (F.col("before") + F.col("inside")).alias("w"))


def uniform_twin(points: DataFrame, spec: CoverSpec) -> DataFrame:
    """As many points, uniform over the cube: bits of a digest of id and axis."""
    axis = lambda j: F.shiftright(F.conv(F.substring(F.md5(F.concat_ws(":", F.col("pid").cast("string"), F.lit(str(j)))), 1, 8), 16, 10).cast("long"), 32 - spec.bits)
    return points.select("pid", F.array(*(axis(j) for j in range(spec.dims))).alias("x"))


@dataclass(frozen=True)
class PointSet:
    """A table read as points: ``axes`` in a dialect both engines know; ``where`` only where a pairwise check needs it."""

    table: str
    pid: str
    axes: tuple[str, ...]
    bits: int
    where: str = "true"
    grp: str | None = None

    @property
    def dims(self) -> int:
        return len(self.axes)

    def spec(self, s: float = 1.0, **more) -> CoverSpec:
        return CoverSpec(self.dims, self.bits, s, **more)

    def load(self, spark: SparkSession, sf_dir: str, where: str | None = None) -> DataFrame:
        df = spark.read.parquet(f"{sf_dir}/{self.table}.parquet").where(where or self.where)
        grp = [F.expr(self.grp).alias("grp")] if self.grp else []
        top, name = 2**self.bits, f"{self.table} has a coordinate outside 0 to 2**{self.bits}"
        axes = [F.expr(_dialect(a, "spark")).cast("long") for a in self.axes]
        axes = [F.when(a.between(0, top - 1) | a.isNull(), a).otherwise(F.raise_error(F.lit(name)).cast("long")) for a in axes]  # no row leaves without a word
        return df.select(*grp, F.expr(self.pid).alias("pid"), F.array(*axes).alias("x"))

    def sql(self, where: str | None = None) -> str:
        """(grp, pid, x0, x1, ...) in the checking engine."""
        axes = ", ".join(f"cast({_dialect(a, 'sql')} as bigint) x{j}" for j, a in enumerate(self.axes))
        return f"select {f'cast({self.grp} as varchar)' if self.grp else chr(39) * 2} grp, {self.pid} pid, {axes} from {self.table} where {where or self.where}"


#: What the two dialects say differently: array places and days between dates.
WORDS = {
    "spark": {"{p}": "0+", "{days}": "datediff(o_orderdate, timestamp '1995-01-01')", "{micros}": "unix_micros(cast(ts as timestamp)) - 1704067200000000"},
    "sql": {"{p}": "1+", "{days}": "date_diff('day', timestamp '1995-01-01', o_orderdate)", "{micros}": "epoch_us(ts) - 1704067200000000"},
}


def _dialect(expression: str, which: str) -> str:
    for k, v in WORDS[which].items():
        expression = expression.replace(k, v)
    return expression


def _cents(c: str) -> str:
    return f"cast(round({c} * 100) as bigint)"


CUSTOMER = PointSet("customer", "c_custkey", (f"{_cents('c_acctbal')} + 100000", "c_custkey * 128"), 42)  # keys up to 2**35
CUSTOMER_BY_NATION = PointSet("customer", "c_custkey", CUSTOMER.axes, CUSTOMER.bits, grp="c_nationkey")
PART = PointSet("part", "p_partkey", ("(p_size - 1) * 327", f"{_cents('p_retailprice')} - 90000"), 14)
SUPPLIER = PointSet("supplier", "s_suppkey", (f"{_cents('s_acctbal')} + 100000",), 21)
ORDERS = PointSet("orders", "o_orderkey", ("{days} * 16384", _cents("o_totalprice")), 26)
EMBEDDING = PointSet("embeddings", "vec_id", tuple(f"floor((cast(embedding[{{p}}{k}] as double) + 1) * 16384)" for k in range(4)), 15)
