import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from boxdraw.functions import alias
from boxdraw.operators import baselines, draw, stats
from boxdraw.operators.cover import cover, in_box, lca, merge_adjacent, tightness
from boxdraw.operators.levels import LevelStore
from boxdraw.plans import layouts, planner
from boxdraw.sources.boxes import boxes, generated
from boxdraw.sources.points import quarantine

SCHEMA = "pid bigint, c0 bigint, c1 bigint, w bigint"


@pytest.fixture(scope="module")
def points(spark):
    rng = random.Random(5)
    rows = [(i, rng.randrange(1000), rng.randrange(50), rng.randrange(6)) for i in range(1500)] + [(2000 + i, 500, 25, 1) for i in range(100)]
    return spark.createDataFrame(rows, SCHEMA).cache()


@pytest.fixture(scope="module")
def some_boxes(spark):
    return boxes(spark, {1: ((100, 400), (5, 30)), 2: ((0, 999), (0, 49)), 3: ((2000, 3000), (0, 5)), 4: ((500, 500), (25, 25))}, 12)


@pytest.fixture(scope="module", params=["median", "morton", "packed", "median_sharded"])
def index(request, points):
    return getattr(layouts, request.param)(points, 2, 16)


def exact(own, ali, total):
    mass = np.zeros(len(own), np.int64)
    for i, (o, a) in enumerate(zip(own, ali)):
        mass[i] += o
        mass[a] += total - o
    return mass


@pytest.mark.parametrize("weights", [[2, 1, 1], [1], [0, 5], [1, 1, 1, 1], [50, 1, 1, 0, 3], [7, 7, 0, 0, 1, 13, 2]])
def test_alias_keeps_all_mass(spark, weights):
    own, ali = alias.build_seq(np.array(weights))
    assert exact(own, ali, sum(weights)).tolist() == [w * len(weights) for w in weights]
    rows = spark.createDataFrame([(1, i, w) for i, w in enumerate(weights)], "g bigint, i bigint, w bigint")
    got = {r["item"]: r["mass"] for r in alias.masses(alias.build_sql(rows, "g", "i", "w"), "g").collect()}
    assert got == {i: w * len(weights) for i, w in enumerate(weights)}


def test_alias_random_groups(spark):
    rng = random.Random(1)
    rows = [(g, i, rng.choice([0, 1, 1, 2, 9])) for g in range(300) for i in range(rng.randrange(1, 12))]
    df = spark.createDataFrame(rows, "g bigint, i bigint, w bigint")
    table = alias.build_sql(df, "g", "i", "w")
    size = df.groupBy("g").agg(F.count("*").alias("m"))
    bad = alias.masses(table, "g").join(df.withColumnRenamed("i", "item"), ["g", "item"]).join(size, "g").where("mass <> w * m")
    assert bad.count() == 0


def test_tree_is_a_layout(index, points):
    assert index.layout.select("pos").distinct().count() == points.count() == index.n
    leaves = index.nodes.where("is_leaf")
    assert leaves.agg(F.sum("cnt")).first()[0] == index.n
    kids = index.nodes.alias("c").join(index.nodes.alias("p"), F.col("c.parent") == F.col("p.node"))
    assert kids.where("c.lo < p.lo or c.hi > p.hi").count() == 0
    assert kids.groupBy("p.node").agg(F.sum("c.cnt").alias("s"), F.first("p.cnt").alias("t")).where("s <> t").count() == 0


def test_cover_holds_each_point_once(index, points, some_boxes):
    c = cover(index, some_boxes)
    held = index.layout.join(c, (F.col("pos") >= F.col("lo")) & (F.col("pos") < F.col("hi")))
    want = in_box(points, some_boxes, 2).select("qid", "pid")
    assert want.exceptAll(held.select("qid", "pid")).count() == 0
    assert held.select("qid", "pid").distinct().count() == held.count()
    assert held.where("interior").select("qid", "pid").exceptAll(want).count() == 0
    t = {r["qid"]: r for r in tightness(index, some_boxes).collect()}
    assert t[3]["cover_points"] == 0 and t[2]["m_boundary"] == 0 and t[4]["box_points"] >= 100


def test_draws_lie_in_their_boxes(index, points, some_boxes):
    for rows in (draw.uniform(index, some_boxes), draw.uniform(index, some_boxes, boundary_scan=True)):
        rows = rows.cache()
        assert {(r["qid"], r["count"]) for r in rows.groupBy("qid").count().collect()} == {(1, 12), (2, 12), (4, 12)}
        own = in_box(points, some_boxes, 2).select("qid", "pid")
        assert rows.join(own, ["qid", "pid"], "left_anti").count() == 0
        assert sorted(r["draw"] for r in rows.where("qid = 1").collect()) == list(range(12))


def test_worked_grid(spark):
    """Box (2,2)-(4,5) on an 8 x 8 grid: six quadrants, four runs once neighbours join."""
    full = spark.createDataFrame([(8 * x + y, x, y, 1) for x in range(8) for y in range(8)], SCHEMA)
    idx = layouts.morton(full, 2, 1, bits=3)
    z = {(r["c0"], r["c1"]): r["pos"] for r in idx.layout.collect()}
    assert z[3, 2] == 14 and z[2, 4] == 24 and z[4, 2] == 36 and z[4, 4] == 48
    box = boxes(spark, {1: ((2, 4), (2, 5))}, 5)
    c = cover(idx, box)
    assert c.count() == 6
    runs = [(r["lo"], r["hi"] - 1) for r in merge_adjacent(c).orderBy("lo").collect()]
    assert runs == [(12, 15), (24, 27), (36, 37), (48, 49)]


def test_weighted_draws_follow_weights(spark, points):
    idx = layouts.median(points, 2, 16)
    box = boxes(spark, {1: ((100, 400), (5, 30))}, 1500)
    for rows in (draw.weighted(idx, box, mode="fast"), draw.weighted(idx, box, mode="fast", boundary_scan=True)):
        got = stats.chi_p(stats.chi_square(rows, stats.law(points, box, 2, "w"))).first()
        assert got["n"] == 1500 and abs(got["z"]) < 4


def test_fixed_buffers_repeat_and_refills_do_not(spark, points):
    idx = layouts.median(points, 2, 16)
    b = boxes(spark, {1: ((0, 999), (0, 49)), 2: ((0, 999), (0, 49))}, 60)

    def same(refill):
        rows = baselines.tree_buffer(idx, b, refill=refill, size=8, mode="fast")
        one = {r["pid"] for r in rows.where("qid = 1").collect()}
        return sum(r["pid"] in one for r in rows.where("qid = 2").collect())

    assert same(False) == 60 and same(True) < 20


@pytest.mark.parametrize("how", [{}, {"refill": False, "size": 2}, {"frontier_level": 1}])
def test_buffers_fill_narrow_boxes(spark, how):
    points = spark.createDataFrame([(i, i % 64, i // 64, 1) for i in range(4096)], SCHEMA)
    idx = layouts.median(points, 2, 64)
    b = boxes(spark, {q: ((q % 60, q % 60), (q // 4 % 60, q // 4 % 60)) for q in range(1, 161)}, 1)
    rows = baselines.tree_buffer(idx, b, mode="fast", **how).collect()
    assert sorted((r["qid"], r["draw"]) for r in rows) == [(q, 0) for q in range(1, 161)]
    assert all((r["c0"], r["c1"]) == (r["qid"] % 60, r["qid"] // 4 % 60) and r["tries"] > 0 for r in rows)


def test_lca_and_planner(spark, points, some_boxes):
    idx = layouts.median(points, 2, 16)
    assert {r["qid"]: r["level"] for r in lca(idx, some_boxes).collect()}[2] == 0
    assert {r["qid"]: r["method"] for r in planner.choose(idx, some_boxes).collect()}[3] == "empty"


def test_quarantine(spark):
    rows = spark.createDataFrame([(1, 1, 1, 1), (2, None, 1, 1), (3, 1, 1, -1), (None, 1, 1, 1), (4, 1, 1, 0)], SCHEMA)
    good, bad = quarantine(rows)
    assert sorted(r["pid"] for r in good.collect()) == [1, 4] and bad.count() == 3


def test_levels_equal_their_union(spark, points):
    store = LevelStore(spark, SCHEMA, 2, base=300, growth=2, leaf_size=16)
    for i in range(4):
        store.insert(points.where(F.col("pid") % 4 == i), i)
    store.insert(points.where("pid % 4 = 0"), 0)
    assert store.union().count() == points.count()
    store.delete(points.where("pid % 10 = 0").select("pid"))
    want = points.where("pid % 10 <> 0")
    assert store.union().exceptAll(want.select(*store.union().columns)).count() == 0
    box = boxes(spark, {1: ((100, 400), (5, 30))}, 20)
    got = store.draw(box, mode="fast")
    assert got.count() == 20 and got.join(in_box(want, box, 2).select("pid"), "pid", "left_anti").count() == 0


def test_blocks_are_pruned(spark, points, some_boxes, monkeypatch, tmp_path):
    whole = layouts.median(points, 2, 16)
    monkeypatch.setattr(layouts, "PRUNE_FROM", 100)
    monkeypatch.setattr(layouts, "BLOCK_ROWS", 200)
    idx = layouts.median(points, 2, 16)
    assert idx.block == 200 and whole.block is None
    for scan in (False, True):
        assert sorted(draw.uniform(idx, some_boxes, boundary_scan=scan).collect()) == sorted(draw.uniform(whole, some_boxes, boundary_scan=scan).collect())
    places = spark.createDataFrame([(5,), (210,)], "pos bigint")
    plan = draw.points_of(idx, places)._jdf.queryExecution().toString()
    assert "PartitionFilters: [block" in plan and draw.points_of(idx, places).count() == 2
    idx.save(str(tmp_path / "i"))
    assert layouts.Index.open(spark, str(tmp_path / "i")).layout.where("block = 1").count() == 200


def test_streamed_inserts_survive_a_restart(spark, points, tmp_path):
    from boxdraw.streaming import inserts

    points.repartition(4).write.parquet(str(tmp_path / "in"))
    store = LevelStore(spark, SCHEMA, 2, base=300, growth=4, leaf_size=16)
    for check in ("one", "one", "two"):  # the last one sends all batches again, to a store that was opened anew
        inserts.run(inserts.stream_of(spark, str(tmp_path / "in"), SCHEMA), store, str(tmp_path / check)).awaitTermination()
        assert store.union().count() == points.count()
        store = LevelStore(spark, SCHEMA, 2, base=300, growth=4, leaf_size=16, path=store.path)
    assert store.upto == 4 and not store.batches


def test_store_survives_failures(spark, points, monkeypatch):
    def opened(path=None):
        return LevelStore(spark, SCHEMA, 2, base=300, growth=2, leaf_size=16, dead_share=0.9, path=path)

    def fails(*args, **kwargs):
        raise OSError("lost")

    store, n = opened(), points.count()
    half, rest = points.where("pid % 2 = 0"), points.where("pid % 2 = 1")
    with monkeypatch.context() as m:
        m.setattr(LevelStore, "_commit", fails)
        with pytest.raises(OSError):
            store.insert(half, 0)
    assert not store.runs
    store.insert(half, 0)  # the failed batch is taken in when it comes again
    with monkeypatch.context() as m:
        m.setattr(LevelStore, "_merge", fails)
        with pytest.raises(OSError):
            store.insert(rest, 1)  # fails after the batch, before the merge
    store = opened(store.path)
    store.insert(rest, 1)
    assert store.union().count() == n
    fs, path = store._folder(f"manifests/{store.version + 1:012d}/_temporary")
    fs.mkdirs(path)  # a manifest that was never completed
    store = opened(store.path)
    assert store.union().count() == n
    store.compact(force=True)
    assert store.union().count() == n and opened(store.path).runs == store.runs


def test_deleted_points_may_return(spark, points):
    store = LevelStore(spark, SCHEMA, 2, base=300, growth=2, leaf_size=16, dead_share=0.9)
    store.insert(points, 0)
    one = points.where("pid = 7")
    c = one.first()
    box = boxes(spark, {1: ((c["c0"], c["c0"]), (c["c1"], c["c1"]))}, 5)
    here = in_box(points, box, 2).count()
    assert store.draw(box, mode="fast").count() == 5  # the level is indexed before the delete
    store.delete(one)
    assert store.union().count() == points.count() - 1
    assert store.draw(box, mode="fast").where("pid = 7").count() == 0
    store.insert(one, 1)
    assert store.union().count() == points.count()
    if here == 1:
        assert [r["pid"] for r in store.draw(box, mode="fast").collect()] == [7] * 5
    for _ in range(3):
        store.compact(force=True)
    big = max(r["level"] for r in store.runs)
    store._merge(list(store.runs), big + 1)
    assert not store.tombs and store.union().count() == points.count()
    assert store.vacuum() > 0 and store.union().count() == points.count()


def test_generated_boxes_hold_their_share_of_the_points(spark, points):
    n = points.count()
    for ratio in (1.0, 9.0):
        b = generated(points, 5, 0.05, ratio, sd=0.0, k=3)
        held = {r["qid"]: r["count"] for r in in_box(points, b, 2).groupBy("qid").count().collect()}
        edge = {r["qid"]: r["count"] for r in in_box(points, b.selectExpr("qid", "lo0 + 1 AS lo0", "hi0 - 1 AS hi0", "lo1 + 1 AS lo1", "hi1 - 1 AS hi1", "k"), 2).groupBy("qid").count().collect()}
        assert len(held) == 5 and all(x >= 0.05 * n > edge.get(q, 0) for q, x in held.items())
    assert generated(points.limit(0), 5, 0.05).count() == 0


def test_rare_boxes_fill_by_descent(spark, points):
    idx = layouts.median(points, 2, 16)
    one = points.where("pid = 7").first()
    rare = boxes(spark, {1: ((one["c0"], one["c0"]), (one["c1"], one["c1"]))}, 3)
    assert baselines.random_descent(idx, rare).count() == 3


def test_median_tree_in_subtrees_is_the_tree_of_ranks(spark, points, monkeypatch):
    monkeypatch.setattr(layouts, "SUBTREE", 150)
    idx = layouts.median(points, 2, 16)
    data = sorted((tuple(r) for r in points.select("pid", "c0", "c1", "w").collect()))
    want = []

    def split(node, part, level, lo):
        if len(part) <= 16:
            want.extend((lo + i, node, r[0]) for i, r in enumerate(sorted(part)))
            return
        part = sorted(part, key=lambda r: (r[1 + level % 2], r[0]))
        half = (len(part) + 1) // 2
        split(2 * node, part[:half], level + 1, lo)
        split(2 * node + 1, part[half:], level + 1, lo + half)

    split(1, data, 0, 0)
    assert sorted(tuple(r) for r in idx.layout.select("pos", "leaf", "pid").collect()) == want
    root = idx.nodes.where("node = 1").first()
    assert (root["lo"], root["hi"], root["wsum"], root["b_lo0"], root["b_hi1"]) == (0, len(data), sum(r[3] for r in data), min(r[1] for r in data), max(r[2] for r in data))
    assert idx.nodes.where("is_leaf").count() == len({x[1] for x in want})
    assert layouts._leaves(idx.layout, 2).count() == len({x[1] for x in want})


def test_reservoir_without_replacement_keeps_few_rows_a_task(spark, index, some_boxes):
    from boxdraw.operators import blocks

    rows = blocks.block_reservoir(index, some_boxes, replacement=False)
    assert "WindowGroupLimit" in rows._jdf.queryExecution().optimizedPlan().toString()
    got = rows.groupBy("qid").agg(F.count("*").alias("n"), F.countDistinct("pid").alias("m")).collect()
    assert {r["qid"]: (r["n"], r["m"]) for r in got} == {q: (12, 12) for q in (1, 2, 4)}


def test_descent_broadcasts_few_levels_alone(spark, index, some_boxes, monkeypatch):
    from boxdraw.operators import cover as covers

    wide = some_boxes.where("qid in (1, 2)")
    ways = [{"mass": m, "start": s} for m in ("n", "w") for s in ("root", "lca")]
    want = [sorted(baselines.random_descent(index, wide, **way).collect()) for way in ways]
    levels = {r["level"]: r["count"] for r in index.nodes.groupBy("level").count().collect()}
    monkeypatch.setattr(covers, "BROADCAST_NODES", levels[0] + levels[1])
    js = wide.select("qid", "k").withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(5))))
    plan = baselines.descent_rows(index, js, wide, None, 1, "portable")._jdf.queryExecution().optimizedPlan().toString()
    outer = [line for line in plan.splitlines() if "Join LeftOuter" in line]
    assert len([line for line in outer if "strategy=broadcast" in line]) == 2  # one row for each start, and one level
    assert len(outer) == 1 + index.depth
    assert [sorted(baselines.random_descent(index, wide, **way).collect()) for way in ways] == want
