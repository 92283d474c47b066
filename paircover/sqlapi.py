"""SQL names for users: scalar functions that inline into plans, table functions, views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import cover, tree
from .sources import store
from .spec import CoverSpec


def register(spark: SparkSession) -> None:
    """Temporary functions: box_key(x, depth, bits), touching(a, b), apart(a, b), apart_depth(a, b, bits), extra_depths(s); table functions box_chain and level_members."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION box_key(x ARRAY<BIGINT>, depth INT, bits INT) RETURNS ARRAY<BIGINT> RETURN transform(x, v -> if(depth >= bits, shiftleft(v, depth - bits), shiftright(v, bits - depth)))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION apart(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN RETURN exists(zip_with(a, b, (u, v) -> abs(u - v)), g -> g > 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION touching(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN RETURN NOT exists(zip_with(a, b, (u, v) -> abs(u - v)), g -> g > 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION extra_depths(s DOUBLE) RETURNS INT RETURN greatest(cast(ceil(log2(s / 2)) AS INT), 0)")
    axis = "if(u = v, NULL, {rest})"
    high, low = "greatest(u, v)", "least(u, v)"
    below = f"((shiftleft(1L, length(bin({high} ^ {low})) - 1)) - 1)"
    spread = f"(({high} | ~{low}) & {below})"
    rest = f"if({spread} = 0, bits + 1, bits - length(bin({spread})) + 1)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION apart_depth(a ARRAY<BIGINT>, b ARRAY<BIGINT>, bits INT) RETURNS INT RETURN array_min(zip_with(a, b, (u, v) -> {axis.format(rest=rest)}))")
    spark.udtf.register("box_chain", F.udtf(BoxChain, returnType="depth int, key array<bigint>"))
    spark.udtf.register("level_members", F.udtf(LevelMembers, returnType="depth int"))


class BoxChain:
    """The boxes of a point from one depth to another."""

    def eval(self, x, bits: int, first: int, last: int):
        for k in range(first, last + 1):
            yield k, [v << (k - bits) if k >= bits else v >> (bits - k) for v in x]


class LevelMembers:
    """The depths of a level set."""

    def eval(self, mask: int):
        for k in range(62):
            if mask >> k & 1:
                yield (k,)


def create_views(points: DataFrame, spec: CoverSpec) -> None:
    """Temporary views points, boxes, nodes, pairs and postings of one set."""
    clean = tree.clean(points, spec)
    pairs = cover.build(clean, spec)
    clean.createOrReplaceTempView("points")
    tree.occupied(clean, range(spec.bits + 1), spec).createOrReplaceTempView("boxes")
    tree.compress(clean, spec).createOrReplaceTempView("nodes")
    pairs.createOrReplaceTempView("pairs")
    store.postings(pairs).createOrReplaceTempView("postings")


def size_report(pairs: DataFrame) -> DataFrame:
    """Pairs by group and depth with totals (depth null: of the group; both null: of all)."""
    return pairs.rollup("grp", "depth").agg(F.count("*").alias("n_pairs"), F.sum(F.col("a_n") * F.col("b_n")).alias("point_pairs"))
