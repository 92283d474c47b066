import itertools
import random

import pytest
from pyspark.sql import functions as F

from paircover.functions import cells, levelset
from paircover.operators import apps, baselines, cover, measures, tree, updates
from paircover.sources import points as ps
from paircover.sources import store
from paircover.spec import CoverSpec, extra_depths


def frame(spark, points):
    return spark.createDataFrame([(k, list(p)) for k, p in enumerate(points)], "pid long, x array<long>")


def kappa(p, q, bits):
    return next(k for k in range(2, bits + 2) if max(abs((2 * a >> (bits + 1 - k)) - (2 * b >> (bits + 1 - k))) for a, b in zip(p, q, strict=True)) > 1)


def plain(points, spec):
    """Box pairs by definition: {(depth, key, key)}."""
    out = set()
    for p, q in itertools.combinations(set(map(tuple, points)), 2):
        t = kappa(p, q, spec.bits) + spec.sigma
        keys = sorted(tuple(v << 8 >> (spec.bits + 8 - t) for v in z) for z in (p, q))
        out.add((t, *keys))
    return out


def pairs_of(df):
    return {(r.depth, tuple(r.a_key), tuple(r.b_key)) for r in df.select("depth", "a_key", "b_key").collect()}


def random_points(seed, n, dims, bits, narrow=False):
    rng = random.Random(seed)
    side = 2 ** (bits - (4 if narrow else 0))
    return [tuple(rng.randrange(side) for _ in range(dims)) for _ in range(n)]


def test_hand_example(spark):
    spec = CoverSpec(1, 3)
    got = cover.build(frame(spark, [(0,), (1,), (4,), (7,)]), spec)
    assert pairs_of(got) == {(2, (0,), (2,)), (2, (0,), (3,)), (3, (4,), (7,)), (4, (0,), (2,))}
    assert got.agg(F.sum(F.col("a_n") * F.col("b_n"))).first()[0] == 6


def test_rounds_of_a_deep_tree_are_few(spark):
    """twenty nodes below each other took a round each, and every round stayed in the plan."""
    spec, counts = CoverSpec(1, 21), []
    pts = [(0,), *((2**k,) for k in range(21))]
    done = cover.frontier(frame(spark, pts), spec, counts)
    assert pairs_of(done) == plain(pts, spec) and counts[0][0] <= 4
    standard = baselines.standard(frame(spark, pts), spec)
    assert standard._jdf.queryExecution().executedPlan().toString().count("FileScan") == 1


def test_representatives_come_with_the_boxes(spark):
    """F8, F15: pairs were sorted twice more to look up where their representatives are."""
    spec, pts = CoverSpec(2, 10, 8), random_points(5, 40, 2, 10)
    one = apps.distinct_points(frame(spark, pts), spec)
    pairs, at = apps.at_reps(one, spec), {r.pid: r.x for r in one.collect()}
    want = {(r.depth, *map(tuple, (r.a_key, r.b_key)), r.a_n, r.b_n, r.a_rep, r.b_rep) for r in cover.build(one, spec).collect()}
    got = pairs.collect()
    assert all(r.a_x == at[r.a_rep] and r.b_x == at[r.b_rep] for r in got)
    assert {(r.depth, *map(tuple, (r.a_key, r.b_key)), r.a_n, r.b_n, r.a_rep, r.b_rep) for r in got} == want
    assert apps.diameter(one, spec, 0.25)._jdf.queryExecution().sparkPlan().toString().count("SortMergeJoin") == 3


@pytest.mark.parametrize("dims,bits,s,chunk", [(1, 12, 1, None), (2, 10, 4, 3), (3, 6, 1, 2), (2, 8, 16, None)])
def test_level_join_is_the_definition(spark, dims, bits, s, chunk):
    spec, pts = CoverSpec(dims, bits, s), random_points(dims * 7 + bits, 45, dims, bits)
    df = frame(spark, pts)
    want = plain(pts, spec)
    assert pairs_of(cover.build(df, spec, chunk=chunk)) == want
    assert pairs_of(cover.build(df, spec, "brute")) == want


def test_frontier_and_standard(spark):
    spec, pts = CoverSpec(2, 6, 4), random_points(3, 14, 2, 6)
    df = frame(spark, pts)
    counts = []
    assert pairs_of(cover.frontier(df, spec, counts)) == plain(pts, spec)
    rounds, calls, done = counts[0]
    assert rounds <= 2 * 8 and calls <= 10 * done
    standard = baselines.standard(df, spec).count()
    assert standard <= cover.build(df, spec).count() <= measures.bounds(2)["inflation"] * standard


def test_edges_of_the_input(spark):
    spec = CoverSpec(2, 8)
    assert cover.build(frame(spark, [(1, 1)]).limit(0), spec).count() == 0
    assert cover.build(frame(spark, [(1, 1)]), spec).count() == 0
    assert cover.build(frame(spark, [(1, 1), (1, 1)]), spec).count() == 0
    one = cover.build(frame(spark, [(1, 1), (2, 1), (2, 1)]), spec).first()
    assert (one.depth, one.a_n, one.b_n) == (9, 1, 2)
    assert pairs_of(cover.build(frame(spark, [(0, 0), (255, 255)]), spec)) == {(2, (0, 0), (3, 3))}
    odd = spark.createDataFrame([(1, [3, 300]), (2, None), (None, [1, 1]), (4, [5, 5])], "pid long, x array<long>")
    assert tree.clean(odd, spec).count() == 1 and tree.rejects(odd, spec).count() == 3
    assert tree.clean(frame(spark, [(1, 1), (1, 1)]), CoverSpec(2, 8, duplicates="reject")).count() == 1
    assert tree.clean(frame(spark, [(1, 1), (1, 1)]), CoverSpec(2, 8, duplicates="jitter")).select("x").distinct().count() == 2


def test_apart_depth(spark):
    spec = CoverSpec(2, 4)
    q = frame(spark, [(a, b) for a in range(0, 16, 3) for b in range(16)])
    met = q.select(F.col("x").alias("u")).crossJoin(q.select(F.col("x").alias("v"))).where("u <> v")
    assert met.where(cells.apart_depth("u", "v", spec) != cells.apart_depth_scan("u", "v", spec)).count() == 0
    wide = CoverSpec(2, 10)
    row = spark.createDataFrame([([255, 0], [512, 502])], "u array<long>, v array<long>")
    assert row.select(cells.apart_depth("u", "v", wide)).first()[0] == 2
    assert row.select(cells.apart_depth("u", "v", CoverSpec(2, 10, axis_rule="widest"))).first()[0] == 3
    deep = spark.createDataFrame([([a], [b]) for a, b in [(2**42 - 1, 0), (2**41, 2**41 - 1), (5, 6), (2**42 - 1, 2**42 - 2)]], "u array<long>, v array<long>")
    assert [r[0] for r in deep.select(cells.apart_depth("u", "v", CoverSpec(1, 42))).collect()] == [kappa(*p, 42) for p in [((2**42 - 1,), (0,)), ((2**41,), (2**41 - 1,)), ((5,), (6,)), ((2**42 - 1,), (2**42 - 2,))]]


def test_box_expressions(spark):
    row = spark.createDataFrame([([5, 9], 4)], "x array<long>, k int")
    code = row.select(cells.morton("x", 4, 2).alias("m")).first().m
    assert code == 0b01100011 and row.select(cells.unmorton(F.lit(code), 4, 2)).first()[0] == [5, 9]
    assert row.select(cells.children("x", 2)).first()[0] == [[10, 18], [10, 19], [11, 18], [11, 19]]
    key, depth = cells.lift("x", "k", F.lit(9))
    assert tuple(row.select(key, depth).first()) == ([0, 0], 0)
    assert row.select(cells.is_child(F.array(F.lit(10).cast("long"), F.lit(19).cast("long")), "x")).first()[0]
    assert [extra_depths(s) for s in (1, 2, 3, 4, 5, 8, 16)] == [0, 0, 1, 1, 2, 2, 3] and extra_depths(2, 4, 2) == 1
    # the usual test holds, the homogeneous one does not
    assert row.select(cells.separated(F.array(F.lit(1)), F.lit(1), F.array(F.lit(4)), F.lit(4), 1.0)).first()[0] is True
    with pytest.raises(ValueError):
        CoverSpec(2, 60)


@pytest.mark.parametrize("method", ["count", "sorted"])
def test_compressed_tree(spark, method):
    spec, pts = CoverSpec(2, 7), random_points(5, 40, 2, 7)
    nodes = tree.compress(frame(spark, pts), spec, method).collect()
    inner = {(r.depth, tuple(r.key)): r for r in nodes if not r.is_leaf}
    want = {(k, tuple(v >> (7 - k) for v in p)) for k in range(7) for p in pts if len({tuple(v >> (6 - k) for v in q) for q in pts if [v >> (7 - k) for v in q] == [v >> (7 - k) for v in p]}) > 1}
    assert set(inner) == want and sum(r.is_leaf for r in nodes) == len(set(pts))
    assert len(nodes) < 2 * len(set(pts)) and sum(r.parent_id is None for r in nodes) == 1
    for r in nodes:
        above = [d for d, key in inner if d < min(r.depth, 7) and tuple(v >> (7 - d) for v in r.x) == key]
        assert r.parent_depth == max(above, default=-1)


def test_box_queries_and_location(spark):
    spec, pts = CoverSpec(2, 6), random_points(6, 25, 2, 6)
    nodes = tree.compress(frame(spark, pts), spec)
    boxes = spark.createDataFrame([("", k, [i, j]) for k in (1, 2, 3) for i in range(2**k) for j in range(2**k)], "grp string, depth int, key array<long>")
    for r in tree.node_of(boxes, nodes, spec).collect():
        inside = {p for p in pts if [v >> (6 - r.depth) for v in p] == r.key}
        assert (r.n_points or 0) == sum(p in inside for p in pts)
    probe = spark.createDataFrame([("", 99, list(pts[0]))], "grp string, pid long, x array<long>")
    assert tree.locate(probe, nodes, spec).first().shared_depth == 6
    assert tree.owners_below(nodes, 3).agg(F.sum("n_points")).first()[0] == len(pts)


@pytest.mark.parametrize("s", [1, 4])
def test_promises(spark, s):
    spec, pts = CoverSpec(2, 7, s), random_points(8, 25, 2, 7) + [(1, 1), (1, 1)]
    df = frame(spark, pts)
    assert [tuple(r) for r in measures.coverage(df, spec).collect()] == [(1, 27 * 26 // 2 - 1)]
    assert measures.level_bounds(df, spec).first()[0] == 0 and measures.maximality(df, spec).where('parent_gap > 1').count() == 0
    assert measures.separation_slack(df, spec).first()[0] >= s
    row = measures.weight_identity(df, spec).first()
    assert row.covered == row.expected == 27 * 26 // 2 - 1


@pytest.mark.parametrize("s", [1, 4])
def test_coverage_of_wrong_covers_by_definition(spark, s):
    """Pairs that are missing, listed twice or listed above others count as in an expansion of all pairs."""
    spec, pts = CoverSpec(2, 6, s), random_points(12, 30, 2, 6) + [(1, 1), (1, 1)]
    clean = tree.clean(frame(spark, pts), spec)
    right = cover.build(clean, spec).select("grp", "depth", "a_key", "b_key").localCheckpoint()
    up = right.where("depth > 4").select("grp", (F.col("depth") - 1).alias("depth"), *(cells.ancestor(c, 1).alias(c) for c in ("a_key", "b_key"))).where("a_key <> b_key")
    up = up.select("grp", "depth", F.least("a_key", "b_key").alias("a_key"), F.greatest("a_key", "b_key").alias("b_key")).distinct()
    some = right.where(F.xxhash64("a_key") % 3 == 0)
    of = lambda df: sorted(map(tuple, df.collect()))
    for listed in (right, right.exceptAll(some), right.union(some), right.union(some).union(up), right.union(right.where("depth = 4").withColumn("b_key", F.col("a_key")))):
        assert of(measures.times_covered(listed, clean, spec)) == of(measures._times_expanded(listed, clean, spec))
    twice = tree.clean(frame(spark, pts).union(spark.createDataFrame([(0, [63, 0])], "pid long, x array<long>")), spec)
    assert of(measures.coverage(twice, spec)) == of(measures._times_expanded(cover.build(twice, spec), twice, spec))


def test_coverage_expands_no_pairs_of_points(spark, monkeypatch):
    """600 points make 179,700 pairs; the members that are looked up stay in proportion to the points."""
    spec, rows, members = CoverSpec(1, 21, 4), [], cover.members
    pts = sorted(set(random_points(13, 600, 1, 21)))

    def counted(*args):
        out = members(*args)
        rows.append(out.count())
        return out

    monkeypatch.setattr(cover, "members", counted)
    assert [tuple(r) for r in measures.coverage(frame(spark, pts), spec).collect()] == [(1, len(pts) * (len(pts) - 1) // 2)]
    assert sum(rows) < 30 * len(pts)


def test_large_stencils_send_no_box_to_all_places_around_it(spark, monkeypatch):
    """In three dimensions touching pairs are split depth by depth, with the rows of the join over neighbours of parents."""
    spec, pts = CoverSpec(3, 6, 4), random_points(15, 30, 3, 6) + [(1, 1, 1), (1, 1, 1)]
    by_neighbours = cover.build(frame(spark, pts), spec, chunk=3)
    want = sorted(map(tuple, by_neighbours.select(sorted(by_neighbours.columns)).collect()))
    monkeypatch.setattr(cover, "touching", None)
    got = cover.build(frame(spark, pts), spec)
    assert sorted(map(tuple, got.select(sorted(got.columns)).collect())) == want and pairs_of(got) == plain(pts, spec)


def test_groups_and_cross_covers(spark):
    spec, a, b = CoverSpec(2, 7), random_points(1, 15, 2, 7), random_points(2, 12, 2, 7)
    both = frame(spark, a).withColumn("grp", F.lit("a")).union(frame(spark, b).withColumn("grp", F.lit("b")))
    got = cover.build(both, spec)
    assert pairs_of(got.where("grp = 'a'")) == plain(a, spec) and pairs_of(got.where("grp = 'b'")) == plain(b, spec)
    cross = cover.between(frame(spark, a), frame(spark, b), spec)
    want = {(t := kappa(p, q, 7), tuple(v * 2 >> (8 - t) for v in p), tuple(v * 2 >> (8 - t) for v in q)) for p in a for q in b if p != q}
    assert pairs_of(cross) == want


def test_locating_and_expanding(spark):
    spec, pts = CoverSpec(2, 7, 4), random_points(4, 20, 2, 7)
    df = tree.clean(frame(spark, pts), spec)
    pairs = cover.build(df, spec)
    probes = df.select("grp", F.col("pid").alias("p"), F.col("x").alias("px")).join(df.select(F.col("pid").alias("q"), F.col("x").alias("qx"))).where("p < q")
    assert cover.locate_pair(probes, pairs, spec).where("a_n is null").count() == 0
    assert cover.members(pairs, df, "a", spec).count() == pairs.agg(F.sum("a_n")).first()[0]


# -- maintenance -----------------------------------------------------------------

@pytest.mark.parametrize("s", [1, 4])
def test_updates_equal_rebuild(spark, s):
    spec, pts = CoverSpec(2, 7, s), random_points(11, 36, 2, 7)
    every = frame(spark, pts)
    base = every.where("pid % 3 <> 0")
    ops = [(1, "I", k, list(pts[k])) for k in range(0, 36, 3)] + [(2, "D", k, None) for k in range(1, 36, 4)] + [(3, "I", 500, [1, 1]), (4, "D", 500, None), (5, "D", 999, None)]
    delta = updates.apply(base, spark.createDataFrame(ops, "seq int, op string, pid long, x array<long>"), spec)
    before, after = cover.build(base, spec), cover.build(delta.points, spec)
    live = {k for k in range(36) if k % 3} | {k for k in range(0, 36, 3)}
    live -= set(range(1, 36, 4))
    assert {r.pid for r in delta.points.collect()} == live
    assert pairs_of(delta.added) == pairs_of(after) - pairs_of(before) and pairs_of(delta.removed) == pairs_of(before) - pairs_of(after)
    added, removed = baselines.rebuild_delta(base, delta.points, spec)
    assert pairs_of(added) == pairs_of(delta.added) and pairs_of(removed) == pairs_of(delta.removed)


def test_updates_from_and_to_nothing(spark):
    spec = CoverSpec(1, 6)
    none, two = frame(spark, [(1,)]).limit(0), frame(spark, [(3,), (40,)])
    assert updates.insert(none, two, spec).added.count() == 1
    assert updates.delete(two, two, spec).removed.count() == 1
    again = spark.createDataFrame([(7, [3])], "pid long, x array<long>")
    assert updates.insert(two, again, spec).rows().count() == 0
    assert updates.delete(two.union(again), again, spec).rows().count() == 0


def test_groups_are_updated_apart(spark):
    spec = CoverSpec(1, 6)
    base = spark.createDataFrame([(g, p, [v]) for g, p, v in (("a", 1, 3), ("a", 2, 40), ("b", 1, 5), ("b", 2, 60))], "grp string, pid long, x array<long>")
    ops = spark.createDataFrame([("a", 1, "D", 1, None), ("b", 1, "I", 3, [20]), ("c", 1, "I", 1, [3])], "grp string, seq int, op string, pid long, x array<long>")
    delta = updates.apply(base, ops, spec)
    assert {(r.grp, r.pid) for r in delta.points.collect()} == {("a", 2), ("b", 1), ("b", 2), ("b", 3), ("c", 1)}
    grouped = lambda df: {(r.grp, r.depth, str(r.a_key), str(r.b_key)) for r in df.collect()}
    before, after = grouped(cover.build(base, spec)), grouped(cover.build(delta.points, spec))
    assert grouped(delta.added) == after - before and grouped(delta.removed) == before - after and before & after


@pytest.mark.parametrize("s", [1, 4])
def test_stored_boxes_follow_batches(spark, tmp_path, s):
    spec, pts = CoverSpec(2, 6, s), random_points(5, 60, 2, 6)
    points, boxes = frame(spark, pts[:30]), None
    for n in range(3):
        boxes = (updates.Boxes.of(points, spec, 8) if boxes is None else boxes).write(f"{tmp_path}/boxes{n}")
        ops = [(1, "I", 100 * n + k, list(pts[30 + 10 * n + k])) for k in range(10)] + [(2, "D", k, None) for k in range(5 * n, 5 * n + 8)]
        delta = updates.apply(points, spark.createDataFrame(ops, "seq int, op string, pid long, x array<long>"), spec, boxes)
        before, after = cover.build(points, spec), cover.build(delta.points, spec)
        assert pairs_of(delta.added) == pairs_of(after) - pairs_of(before) and pairs_of(delta.removed) == pairs_of(before) - pairs_of(after)
        counted = {(r.depth, str(r.a_key), str(r.b_key)): (r.a_n, r.b_n) for r in after.collect()}
        assert all(counted[r.depth, str(r.a_key), str(r.b_key)] == (r.a_n, r.b_n) for r in delta.added.collect())
        points, boxes = store.cut(delta.points), boxes.changed(delta.counts)
        stored = lambda b: sorted((r.depth, r.key, r.n) for r in b.table.collect())
        assert stored(boxes) == stored(updates.Boxes.of(points, spec))


def test_a_small_batch_opens_few_folders(spark, tmp_path):
    spec = CoverSpec(1, 16)
    read = []
    for n in (300, 3000):
        points = spark.range(n).select(F.col("id").alias("pid"), F.array(F.pmod(F.xxhash64("id"), F.lit(1 << 16))).alias("x"))
        boxes = updates.Boxes.of(points, spec, 16 * n // 100).write(f"{tmp_path}/boxes{n}")
        asked = spark.createDataFrame([(9999, [12345])], "pid long, x array<long>")
        counts = updates.count_changes(boxes, tree.clean(asked, spec), tree.clean(asked, spec).limit(0), spec)
        wanted = counts.select("grp", "depth", F.transform("key", lambda v: F.shiftright(v, 1)).alias("parent"))
        read.append((boxes.around(wanted).count(), boxes.table.count()))
    assert read[1][1] > 6 * read[0][1] and read[1][0] < 2 * read[0][0] and read[0][0] < read[0][1]


def test_box_cover_in_sql_equals_point_pairs(spark):
    import duckdb

    from paircover import oracle

    rng = random.Random(9)
    for dims, bits, sigma in ((1, 9, 0), (2, 6, 1), (3, 4, 0)):
        xs = lambda: ", ".join(f"{rng.randrange(1 << bits)} x{j}" for j in range(dims))
        points = " union all ".join(f"select '' grp, {p} pid, {xs()}" for p in range(40))
        a, b = (duckdb.sql(f(points, dims, bits, sigma)).fetchall() for f in (oracle.cover, oracle.level_cover))
        assert sorted(a) == sorted(b) and a


def test_handed_over_pairs(spark):
    spec = CoverSpec(1, 6)
    base, more = frame(spark, [(0,), (32,), (60,)]), spark.createDataFrame([(9, [1])], "pid long, x array<long>")
    old, new = tree.compress(base, spec), tree.compress(base.union(more), spec)
    assert {(r.change, r.is_leaf) for r in updates.tree_delta(old, new).collect()} == {("added", True), ("added", False)}
    moves = updates.ownership_moves(cover.build(base, spec), old, new, spec).collect()
    assert moves and all(m.old_node == "p:0" and m.new_node.startswith("5:") for m in moves)


def test_level_sets(spark):
    rng = random.Random(1)
    for _ in range(8):
        have, at = {rng.randrange(60) for _ in range(6)}, rng.randrange(60)
        mask = sum(1 << k for k in have)
        up, down = levelset.split("m", F.lit(at))
        row = spark.createDataFrame([(mask,)], "m long").select(levelset.members(levelset.add("m", F.lit(at))), levelset.members(levelset.remove("m", F.lit(at))), levelset.contains("m", F.lit(at)), levelset.members(up), levelset.members(down), levelset.merge(up, down)).first()
        assert [*row] == [sorted(have | {at}), sorted(have - {at}), at in have, sorted(k for k in have if k <= at), sorted(k for k in have if k > at), mask]


def test_lazy_deletion_and_versions(spark, tmp_path):
    spec, pts = CoverSpec(2, 6), random_points(2, 20, 2, 6)
    df = frame(spark, pts)
    left = df.where("pid > 4")
    boxes = lambda x: tree.occupied(tree.clean(x, spec), range(2, 8), spec)
    dead = store.mark_dirty(boxes(df).join(boxes(left), ["grp", "depth", "key"], "left_anti"), 1)
    posts = store.postings(cover.build(df, spec))
    want = store.postings(cover.build(left, spec))
    rows = lambda x: sorted((r.depth, r.key, r.partner_key) for r in x.collect())
    assert rows(store.read(posts, dead)) == rows(store.compact(posts, dead)) == rows(want)
    assert rows(store.mirror(want)) == rows(want) and rows(store.read(posts)) == rows(posts)
    again = store.postings(updates.insert(left, df.where("pid <= 4"), spec).added, 2)  # a box that fills again has newer postings
    assert rows(store.read(posts.unionByName(again), dead)) == rows(posts)
    gone = store.mark_dirty(boxes(df).join(boxes(left), ["grp", "depth", "key"], "left_anti"), 3)
    assert rows(store.read(posts.unionByName(again), dead.unionByName(gone))) == rows(want)
    v = store.Versions(spark, f"file://{tmp_path}/state")
    assert v.current() is None
    for n in (0, 1, 1):
        v.write(n, points=df.limit(n + 1))
    assert v.current() == 1 and v.table("points").count() == 2
    with pytest.raises(Exception):  # noqa: B017
        v.write(2, points=df.select(F.raise_error(F.lit("crash"))))
    assert v.current() == 1 and v.table("points").count() == 2
    v.drop_before(1)
    assert v.versions() == [1]
    store.write_pairs(cover.build(df, spec), f"file://{tmp_path}/pairs")
    assert spark.read.parquet(f"file://{tmp_path}/pairs").count() == cover.build(df, spec).count()


# -- measures and applications -------------------------------------------------------

def test_new_pairs_are_rebuild_differences(spark):
    pts = random_points(13, 24, 2, 7)
    df = frame(spark, pts)
    got = {(r.s, r.pid): r.new_pairs for r in measures.new_pairs(df, spark.createDataFrame([(3,), (8,)], "pid long"), CoverSpec(2, 7), [1.0, 8.0]).collect()}
    for s in (1.0, 8.0):
        for pid in (3, 8):
            spec = CoverSpec(2, 7, s)
            rest = [p for k, p in enumerate(pts) if k != pid]
            assert got[s, pid] == len(plain(pts, spec) - plain(rest, spec))


@pytest.mark.parametrize("p", [1, 2, float("inf")])
def test_distance_questions(spark, p):
    spec, pts = CoverSpec(2, 9), random_points(17, 28, 2, 9)
    df = frame(spark, pts)
    every = sorted((r.dist, r.p, r.q) for r in baselines.all_pairs(df, spec, p).collect() if r.dist > 0)
    closest = apps.k_closest(df, 9, spec, p).collect()
    assert [(r.p, r.q) for r in closest] == [x[1:] for x in every[:9]] and [r.dist for r in closest] == pytest.approx([x[0] for x in every[:9]])
    near = {r.pid: (r.dist, r.nearest) for r in apps.all_nearest(df, spec, p).collect()}
    for k in range(len(pts)):
        assert near[k] == pytest.approx(min((d, b if a == k else a) for d, a, b in every if k in (a, b)))
    top = every[-1][0]
    assert 0.8 * top - 1e-9 <= apps.diameter(df, spec, 0.2, p).first().diameter <= top + 1e-9
    assert abs(apps.kth_distance(df, 100, spec, 0.2, p).first().dist - every[99][0]) <= 0.2 * every[99][0] + 1e-9
    row = apps.count_within(df, 120, spec, True, p).first()
    assert row.at_least <= row.exact == sum(d <= 120 for d, _, _ in every) <= row.at_most
    stats = apps.distance_stats(df, spec, p).first()
    mean = sum(d for d, _, _ in every) / len(every)
    assert stats.n == len(every) and stats.mean_low <= mean <= stats.mean_high


def test_graphs(spark):
    spec, pts = CoverSpec(2, 8), random_points(19, 16, 2, 8)
    df = frame(spark, pts)
    edges = store.cut(apps.spanner(df, spec, 2.0), "edges")
    true = {(r.p, r.q): r.dist for r in baselines.all_pairs(df, spec, 2).collect()}
    paths = {(r.source, r.node): r.dist for r in apps.graph_distances(edges, df.select(F.col("pid").alias("src"))).collect()}
    assert all(d - 1e-9 <= paths[k] <= 2.0 * d + 1e-9 for k, d in true.items())
    full = spark.createDataFrame([(a, b, d) for (a, b), d in true.items()], "src long, dst long, w double")
    weight = apps.spanning_tree(full).agg(F.sum("w"), F.count("*")).first()
    seen, least = {0}, 0.0
    while len(seen) < len(pts):
        d, b = min((d, b if a in seen else a) for (a, b), d in true.items() if (a in seen) != (b in seen))
        seen.add(b)
        least += d
    assert weight[1] == 15 and weight[0] == pytest.approx(least)
    got = apps.spanning_tree(edges).agg(F.sum("w")).first()[0]
    assert least - 1e-6 <= got <= 2.0 * least + 1e-6
    assert apps.similar_regions(edges, 1e9).select("region").distinct().count() == 1
    assert apps.similar_regions(edges, -1.0).select("region").distinct().count() == 16


def test_point_sources(spark, tmp_path):
    spec = CoverSpec(2, 4)
    raw = spark.createDataFrame([(1, 0.0, 10.0), (2, 1.0, 20.0)], "pid long, a double, b double")
    assert {r.pid: r.x for r in ps.quantize(raw, ["a", "b"], spec, [0, 10], [1, 20]).collect()} == {1: [0, 0], 2: [15, 15]}
    assert {r.pid: r.x for r in ps.quantize(raw, ["a", "b"], spec, [0, 10], [1, 20], "shared").collect()} == {1: [0, 0], 2: [1, 15]}
    grid = spark.createDataFrame([(r, c, 10 * r + c) for r in range(4) for c in range(4)], "r long, c long, z long")
    assert {r.pid: r.x for r in ps.blocks(grid, 2, 4).collect()}[1] == [2, 3, 12, 13]
    walk = ps.running_sum(spark.range(100), "id", F.col("id"), block=7)
    assert {r.key: r.w for r in walk.collect()} == {k: k * (k + 1) // 2 for k in range(100)}
    assert ps.uniform_twin(spark.createDataFrame([(7,)], "pid long"), CoverSpec(2, 32)).first().x[1] == 1842792950
    (tmp_path / "grid.txt").write_text("0 5 6\n1 7 8\n")
    assert sorted(tuple(r) for r in ps.read_raster(spark, f"file://{tmp_path}/grid.txt").collect()) == [(0, 0, 5.0), (0, 1, 6.0), (1, 0, 7.0), (1, 1, 8.0)]


@pytest.mark.parametrize("bits", [1, 6, 21, 46])
def test_apart_depths_of_columns(spark, bits):
    pts = [list(p) for p in random_points(31, 30, 2, bits)] + [[0, 0], [2**bits - 1, 0], [2**bits - 1, 2**bits - 1], [2 ** (bits - 1), 0]]
    met = spark.createDataFrame([(*u, *v) for u in pts for v in pts], "u0 long, u1 long, v0 long, v1 long")
    for rule in ("all", "widest"):
        spec = CoverSpec(2, bits, axis_rule=rule)
        flat = cells.with_axis_depths(met, ["u0", "u1"], ["v0", "v1"], spec)
        u, v = F.array("u0", "u1"), F.array("v0", "v1")
        rows = flat.select(cells.apart_depth_flat(["u0", "u1"], ["v0", "v1"], spec).alias("a"), cells.apart_depth(u, v, spec).alias("b"), cells.apart_depth_scan_flat(["u0", "u1"], ["v0", "v1"], spec).alias("c"), cells.apart_depth_scan(u, v, spec).alias("d")).collect()
        assert all(r.a == r.b and r.c == r.d for r in rows)
