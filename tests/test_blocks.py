"""Block tasks, programs on blocks, stored cubes, skew-safe lookups, meters and modes of the tuner."""

import pytest
from pyspark.sql import functions as F

from latticegraph import cube as C
from latticegraph import metrics
from latticegraph.algo import on_blocks, rank, traverse
from latticegraph.operators.joins import looked_up
from latticegraph.partition import cuts, slices
from latticegraph.runtime import program as R
from latticegraph.session import fresh_path, shared_dir
from latticegraph.storage.layout import StoredCube, write_cube
from latticegraph.tuning import choose


@pytest.fixture(scope="module")
def cube(hand):
    return C.build_cube(hand)


def as_dict(df):
    return {r[0]: r[1] for r in df.collect()}


def near(a, b):
    return a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-12 for k in a)


@pytest.mark.parametrize("unit", ["slice", "dice"])
def test_units_push_and_stores_agree(cube, unit):
    want = as_dict(rank.pagerank(cuts.partition_graph(cube, 1, 2, 1), 3))
    b = cuts.partition_graph(cube, 2, 2, 2, unit=unit)
    assert near(want, as_dict(R.run(b, rank.rank_program(), 3, by_index=True, checked=True)))
    out = cuts.partition_graph(cube, 2, 2, 2, axis="src", unit=unit)
    assert near(want, as_dict(R.run(out, rank.rank_program(), 3, direction="push", state_store="memory")))


def test_missing_messages_are_noticed(cube):
    b = cuts.partition_graph(cube, 1, 2, 1)
    short = cuts.Blocks(b.vertices, b.edges.where("src <> 2"), b.p, b.q, b.r, b.axis)
    with pytest.raises(RuntimeError, match="messages"):
        R.run(short, rank.rank_program(), 1, checked=True)


def test_a_step_on_strips_moves_neither_edges_nor_states(spark, cube):
    b = cuts.partition_graph(cube, 2, 8, 2, how="hash", unit="strip")
    plan = rank.pagerank(b, 1)._jdf.queryExecution().executedPlan().toString()
    assert "Bucketed: true" in plan and "Exchange hashpartitioning" not in plan
    assert {u: cuts.access_plan(100, 4, 3, 2, n).unit for u, n in (("strip", 3), ("slice", 12), ("dice", 24))} == {u: u for u in ("strip", "slice", "dice")}


def test_components_and_paths_on_the_hand_graph(spark, cube):
    both = cuts.partition_cubes(cube, "both", p=1, q=2, r=2, unit="dice")
    want = {k: 0 for k in range(7)}
    assert {k: v for k, v in as_dict(on_blocks.components(both)).items() if k in want} == want
    dist = as_dict(on_blocks.sssp(cuts.partition_graph(cube, 1, 2, 1), spark.createDataFrame([(0,)], "id long")))
    assert {k: round(v, 6) for k, v in dist.items()} == {0: 0.0, 1: 0.5, 2: 0.5, 4: 0.8, 5: 1.0, 6: 1.4}
    ones = cube.vertices.select("id", F.lit(1.0).alias("x"))
    rows = as_dict(on_blocks.spmv(cuts.partition_graph(cube, 1, 2, 1, axis="src"), ones))
    assert {k: round(v, 6) for k, v in rows.items()} == {0: 1.0, 1: 1.0, 2: 1.5, 3: 1.0, 4: 1.0, 5: 1.0}


def test_components_with_a_hub_and_a_long_path(spark):
    star = [(k, 1000) for k in range(1, 300)]
    path = [(2000 + k, 2001 + k) for k in range(8)]
    edges = spark.createDataFrame([*star, *path, (5, 2004)], "src long, dst long")
    assert set(as_dict(traverse.components(edges)).values()) == {1}


def test_lookup_of_a_hot_key(spark):
    rows = spark.createDataFrame([(k, "hot" if k % 3 else f"k{k}") for k in range(300)] + [(999, None)], "id long, k string")
    facts = spark.createDataFrame([("hot", 1), ("k3", 2)], "k string, v int")
    assert sorted(map(tuple, looked_up(rows, facts, "k", "id").select("id", "k", "v").collect())) == sorted(map(tuple, rows.join(facts, "k").select("id", "k", "v").collect()))
    left = looked_up(rows, facts, "k", "id", "left").select("id", "v").collect()
    assert len(left) == 301 and sum(r.v is None for r in left) == 100


def test_many_cuts_are_searched_by_halving(spark):
    bounds = list(range(0, 3000, 3))
    rows = spark.range(-5, 3010).select("id", slices.above(F.col("id"), bounds).alias("part")).collect()
    assert all(r.part == sum(b < r.id for b in bounds) for r in rows)


def test_stored_cube_reads_only_what_is_asked_for(spark, cube, hand):
    path = write_cube(cuts.partition_graph(cube, 3, 2, 2, how="hash", unit="strip"), fresh_path(spark, "cube"))
    for cached in (False, True):
        stored = StoredCube(spark, path, cached)
        asked = spark.createDataFrame([(3,)], "id long")
        found = stored.edges_of(asked)
        assert sorted((r.src, r.dst) for r in found.collect()) == [(3, 0)]
        assert stored.blocks_of(asked).count() == 1
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert "PartitionFilters: [isnotnull(slice_id" in plan or "PartitionFilters: [slice_id" in plan or "slice_id" in plan.split("PartitionFilters")[1][:120]
    files, blocks = stored.loads()
    assert files <= blocks


def test_runs_over_their_limit_stop_and_meters_count(spark):
    seconds, status = metrics.timed(lambda: spark.range(1 << 40).select(F.sum(F.sqrt(F.col("id") * 1.5))), 1.5)
    assert status == "dnf" and seconds < 40
    row = metrics.metered(lambda: spark.range(2_000_000).groupBy((F.col("id") % 10).alias("k")).count())
    assert row[-1] == "ok" and row[1] > 0 and row[3] > 0 and row[6] > 0
    line = metrics.timeline(lambda: spark.range(1000).groupBy("id").count(), 0.2)
    assert line and line[-1][0] >= line[0][0]


def test_modes_of_the_tuner(spark, cube):
    path = fresh_path(spark, "runs")
    rows = [(p, q, r, 40 + p * q * r * ((p - 2) ** 2 + (q - 3) ** 2 + (r - 1) ** 2)) for p in (1, 2, 3, 4) for q in (1, 2, 3, 4) for r in (1, 2, 3, 4)]
    choose.record_runs(spark, path, "rank", "hand", rows[:10])
    with pytest.raises(ValueError, match="at least"):
        cuts.partition_graph(cube, mode="learned", runs=path, graph="hand")
    choose.record_runs(spark, path, "rank", "hand", rows[10:])
    b = cuts.partition_graph(cube, mode="learned", runs=path, graph="hand", how="hash")
    assert (b.p, b.q) == (2, 3)
    assert choose.recorded(spark, path, "components", "hand") == [] and choose.recorded(spark, path, "rank", "hand", "other") == []
    e = cuts.partition_graph(cube, mode="estimate", how="hash")
    assert e.edges.count() == 12
    n, mape, r2, tuner = choose.prediction_quality(rows)
    assert n == len(rows) and mape < 5 and r2 > 0.9 and tuner < 30


def test_no_local_folder_on_a_cluster():
    class Nothing:
        def __getattr__(self, name):
            return lambda *a: self

        def isDefined(self):
            return False

    class Fake:
        conf = type("conf", (), {"get": staticmethod(lambda *a: None)})
        sparkContext = type("sc", (), {"_jsc": Nothing(), "master": "spark://host:7077"})

    with pytest.raises(ValueError, match="checkpoint"):
        shared_dir(Fake())
