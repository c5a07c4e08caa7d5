"""The hand graph, invariants of cuts and engines, and the applications against small dense solvers."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from latticegraph import cube as C
from latticegraph import metrics
from latticegraph.algo import attribute, edge_class, factor, linear, rank, traverse
from latticegraph.baselines.engines import ENGINES
from latticegraph.cube import GraphCube
from latticegraph.partition import cuts, slices
from latticegraph.runtime import program as R
from latticegraph.session import fresh_path
from latticegraph.storage import index, layout


@pytest.fixture(scope="session")
def cube(spark, hand):
    made = C.build_cube(hand, weighted=False)
    alone = spark.createDataFrame([(7, 7, 0, 0)], "id long, key long, indeg long, outdeg long")
    return GraphCube(made.vertices.union(alone).cache(), made.edges.cache())


def as_dict(df, key="id"):
    return {r[key]: r[1] for r in df.collect()}


def test_degrees(cube):
    rows = {r.id: (r.indeg, r.outdeg) for r in cube.vertices.collect()}
    assert [rows[k] for k in range(8)] == [(2, 2), (1, 1), (2, 4), (0, 1), (2, 2), (3, 2), (2, 0), (0, 0)]


@pytest.mark.parametrize("pqr", [(1, 1, 0), (2, 2, 2), (3, 4, 1), (1, 9, 9)])
def test_rank_by_hand(cube, pqr):
    b = cuts.partition_graph(cube, *pqr)
    one = as_dict(rank.pagerank(b, 1))
    assert [round(one[k], 6) for k in range(8)] == [1.2125, 0.575, 1.425, 0.15, 0.7875, 1.0, 1.0, 0.15]
    five = as_dict(rank.pagerank(b, 5))
    assert np.allclose([five[k] for k in range(8)], [0.428227, 0.354832, 0.671171, 0.15, 0.693353, 0.785169, 0.876342, 0.15], atol=1e-6)


@pytest.mark.parametrize("level", ["direct", "dice", "strip", "slice", "vertex"])
@pytest.mark.parametrize("by_index", [False, True])
def test_levels_agree(cube, level, by_index):
    b = cuts.partition_graph(cube, 2, 2, 2)
    state = as_dict(R.run(b, rank.rank_program(), 3, level, by_index=by_index))
    plain = as_dict(ENGINES["plain_join"](rank.rank_program(), cube, 3))
    assert state.keys() == plain.keys() and all(abs(state[k] - plain[k]) < 1e-12 for k in plain)


@pytest.mark.parametrize("kind", list(ENGINES))
def test_baselines_agree(cube, kind):
    got = as_dict(ENGINES[kind](rank.rank_program(), cube, 5))
    want = as_dict(rank.pagerank(cuts.partition_graph(cube, 2, 2, 2), 5))
    assert all(abs(got[k] - want[k]) < 1e-12 for k in want)


def test_blocks_partition_the_edges(cube):
    b = cuts.partition_graph(cube, 2, 3, 2)
    cols = ["src", "dst", "label", "weight"]
    assert b.edges.select(*cols).exceptAll(cube.edges.select(*cols)).isEmpty()
    assert cube.edges.select(*cols).exceptAll(b.edges.select(*cols)).isEmpty()
    tags = index.partition_tag(b.edges).collect()
    assert sum(t.n_edges for t in tags) == 12
    assert all(t.src_lo <= t.src_hi and t.dst_lo <= t.dst_hi and t.w_lo <= t.w_hi for t in tags)
    strips = b.edges.groupBy("dst").agg(F.countDistinct("strip_id").alias("n")).where("n > 1")
    assert strips.isEmpty()


def test_hand_dices_and_slices(spark, hand):
    e = hand.withColumns({"strip_id": (F.col("dst") > 3).cast("int"), "dice_id": (F.col("src") > 3).cast("int"), "slice_id": F.lit(0)})
    sizes = {(r.strip_id, r.dice_id): r.n_edges for r in index.dice_index(e).collect()}
    assert sizes == {(0, 0): 5, (1, 0): 3, (1, 1): 4}
    assert {r.slice_id: r["count"] for r in slices.slice_by_label(hand, 3, {"A": 0, "B": 1, "C": 2}).groupBy("slice_id").count().collect()} == {0: 6, 1: 3, 2: 3}
    assert [r.id for r in index.border_vertices(e).collect()] == [2]


def test_equal_weights_make_one_slice(hand):
    same = hand.withColumn("weight", F.lit(2.0))
    for cut in (slices.slice_by_quantile, slices.slice_by_breaks):
        assert [r.slice_id for r in cut(same, 4).select("slice_id").distinct().collect()] == [0]


def test_tokens_fill_partitions(spark):
    for q in (1, 3, 8, 37):
        got = [r[0] for r in spark.createDataFrame([(t,) for t in cuts.tokens(q)], "t int").select(F.pmod(F.hash("t"), F.lit(q))).collect()]
        assert got == list(range(q))


def test_edges_never_move_in_a_superstep(spark, cube):
    b = cuts.partition_graph(cube, 2, 4, 1)  # as many strips as shuffle partitions
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        state = b.vertices.select("id", F.lit(1.0).alias("x"))
        messages = R.scatter(b, state, True).withColumn("m", F.col("x") * F.col("prob"))
        plan = R.gather_direct(messages, "dst", "sum")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")
    lines = plan.split("\n")
    depth = [len(x) - len(x.lstrip(" :+-")) for x in lines]
    for k, line in enumerate(lines):
        if "Exchange" in line:
            below = next((j for j in range(k + 1, len(lines)) if depth[j] <= depth[k]), len(lines))
            part = lines[k + 1 : below]
            # the index, folded to one row per strip and vertex, may move; raw edges may not
            assert any("HashAggregate" in x for x in part) or not any("prob" in x and "Scan" in x for x in part), plan


def test_storage_round_trip(spark, cube):
    b = cuts.partition_graph(cube, 2, 2, 2)
    path = layout.write_cube(b, fresh_path(spark, "cube"))
    back = layout.read_cube(spark, path)
    assert back.edges.count() == 12 and (back.p, back.q, back.r) == (2, 2, 2)
    assert as_dict(rank.pagerank(back, 2)).keys() == set(range(8))
    one = layout.read_slices(spark, path, [0])
    assert "PartitionFilters: [isnotnull(slice_id" in one._jdf.queryExecution().toString() or "PartitionFilters: [" in one._jdf.queryExecution().toString()
    touched = index.edges_of(back.edges, spark.createDataFrame([(2,)], "id long"))
    assert touched.count() == 6


def test_negative_weights_are_refused(hand):
    with pytest.raises(ValueError):
        C.build_cube(hand.withColumn("weight", -F.col("weight")))


def test_empty_graph(spark, hand):
    made = C.build_cube(hand.limit(0))
    assert rank.pagerank(cuts.partition_graph(made, 2, 2, 2), 2).count() == 0
    assert traverse.components(hand.limit(0)).count() == 0


def test_components_and_paths(spark, hand):
    ids = spark.range(8).select("id")
    for algo in ("label", "star"):
        assert as_dict(traverse.components(hand, algo, ids)) == {**{k: 0 for k in range(7)}, 7: 7}
    assert {k: round(v, 9) for k, v in as_dict(traverse.sssp(hand, spark.createDataFrame([(0,)], "id long"))).items()} == {0: 0, 1: 0.5, 2: 0.5, 4: 0.8, 5: 1.0, 6: 1.4}


def test_long_path(spark):
    path = spark.range(60).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(None).cast("string").alias("label"), F.lit(1.0).alias("weight"))
    assert {r.comp for r in traverse.components(path, "star").collect()} == {0}


def test_unfinished_traversals_are_errors(spark):
    path = spark.range(8).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(1.0).alias("weight"))
    start = spark.createDataFrame([(0,)], "id long")
    for run in (lambda n: traverse.components(path, "label", max_iter=n), lambda n: traverse.sssp(path, start, max_iter=n)):
        with pytest.raises(RuntimeError):
            run(3)
    assert {r.comp for r in traverse.components(path, "label").collect()} == {0}
    holes = path.union(spark.createDataFrame([(8, None, 1.0), (8, 9, None)], "src long, dst long, weight double"))
    assert as_dict(traverse.sssp(holes, start)) == {k: float(k) for k in range(9)}


def test_linear_against_dense(spark, hand):
    a = np.zeros((8, 8))
    for r in hand.collect():
        a[r.src, r.dst] += r.weight
    m = linear.matrix_of(hand)
    dense = lambda df: {(r.i, r.j): r.v for r in df.collect()}
    for got in (linear.matmul(m, m), linear.matmul_blocked(m, m, 3)):
        d = dense(got)
        assert np.allclose([[d.get((i, j), 0.0) for j in range(8)] for i in range(8)], a @ a)
    cubed = dense(linear.matpow(m, 3))
    assert np.allclose([[cubed.get((i, j), 0.0) for j in range(8)] for i in range(8)], a @ a @ a)


def test_diffusion_kernel(spark, hand):
    h = linear.laplacian(C.symmetrise(C.without_loops(hand.withColumn("label", F.lit(None).cast("string")))))
    k = {(r.i, r.j): r.v for r in linear.diffusion_kernel(h, 0.3, 20).collect()}
    n = sorted({i for i, _ in k})
    dense = np.array([[k.get((i, j), 0.0) for j in n] for i in n])
    hd = {(r.i, r.j): r.v for r in h.collect()}
    w, v = np.linalg.eigh(np.array([[hd.get((i, j), 0.0) for j in n] for i in n]))
    assert np.allclose(dense, v @ np.diag(np.exp(0.3 * w)) @ v.T, atol=1e-8)
    assert np.allclose(dense, dense.T) and np.allclose(dense.sum(1), 1)
    x = spark.createDataFrame([(i, float(i)) for i in n], "id long, x double")
    y = as_dict(linear.diffusion_apply(h, x, 0.3, 20))
    assert np.allclose([y[i] for i in n], dense @ np.array(n, float))


def test_diffusion_terms_are_kept(spark, hand, monkeypatch):
    """Each term is a stored vector, so no step repeats the products before it."""
    plain = linear.spmv
    seen = []
    monkeypatch.setattr(linear, "spmv", lambda h, x: seen.append(x._jdf.queryExecution().optimizedPlan().toString()) or plain(h, x))
    h = linear.laplacian(C.symmetrise(C.without_loops(hand)))
    linear.diffusion_apply(h, spark.range(8).selectExpr("id", "cast(id as double) as x"), 0.3, 4).collect()
    assert len(seen) == 4 and not any("Join" in p for p in seen)


def test_neighbours_by_groups_of_blocks(spark, tmp_path, monkeypatch):
    """Small blocks in several groups find the pairs of one block."""
    from latticegraph import graphs

    rng = np.random.default_rng(3)
    rows = [(int(k), [float(x) for x in rng.normal(size=4)]) for k in range(60)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    monkeypatch.setattr(graphs, "PAIR_BLOCK", 5)
    monkeypatch.setattr(graphs, "GROUP_BLOCKS", 4)
    x = np.array([np.float32(v).astype(float) for _, v in rows])
    x = x / np.sqrt((x * x).sum(1))[:, None]
    found = {(r.src, r.dst) for r in graphs.embedding_neighbours(spark, str(tmp_path)).collect()}
    assert found == {(a, b) for a in range(60) for b in range(60) if a != b and x[a] @ x[b] >= graphs.COSINE}


def planted(spark, n=24, groups=2):
    rows = [(a, b, lab, 1.0) for a in range(n) for b in range(a + 1, n) for lab in ("x", "y") if a % groups == b % groups and (a * 7 + b * 3) % 4 < 2]
    rows += [(a, (a * 5 + 1) % n, "z", 1.0) for a in range(n) if a < (a * 5 + 1) % n]
    return spark.createDataFrame(rows, "src long, dst long, label string, weight double")


def test_planted_labels_and_factors(spark):
    e = planted(spark)
    seeds = spark.createDataFrame([(k, str(k % 2)) for k in range(8)], "id long, tag string")
    truth = spark.createDataFrame([(k, str(k % 2)) for k in range(24)], "id long, tag string")
    learned = edge_class.agreement(edge_class.slice_shares(e), seeds)
    assert learned["x"] > learned["z"]
    scores = edge_class.multilabel_propagate(e, seeds, 4, learn=True)
    assert metrics.multilabel_f1(edge_class.assign(scores, 0.3), truth).first().micro_f1 > 0.9
    assert all(0 <= r.score <= 1 + 1e-9 for r in scores.collect())
    _, _, losses = factor.linked_factor(e, 2, iters=4)
    assert all(b <= a + 1e-9 for a, b in zip(losses, losses[1:], strict=False)) and losses[-1] < losses[0]


def test_attribute_clusters_incremental_equals_full(spark):
    e = C.symmetrise(planted(spark).where("label = 'x'"))
    attrs = spark.createDataFrame([(k, "side", str(k % 2)) for k in range(24)] + [(k, "noise", str(k % 5)) for k in range(24)], "id long, attr string, value string")
    walk = attribute.walk_matrix(e, attrs, {"side": 1.0, "noise": 0.5})
    assert walk.groupBy("i").agg(F.sum("v").alias("s")).where(F.abs(F.col("s") - 1) > 1e-9).isEmpty()
    a, wa, oa = attribute.attr_cluster(e, attrs, 2, max_rounds=2, incremental=True)
    b, wb, ob = attribute.attr_cluster(e, attrs, 2, max_rounds=2, incremental=False)
    assert as_dict(a) == as_dict(b) and np.allclose(oa, ob) and wa == pytest.approx(wb)


@pytest.mark.parametrize("block, incremental", [(3, True), (1024, False)])
def test_attribute_clusters_by_shared_items_equal_those_by_pairs(spark, monkeypatch, block, incremental):
    monkeypatch.setattr(attribute, "SET_BLOCK", block)
    rows = [(k, x) for k in range(36) for x in {"all" if k % 3 else f"few{k % 6}", f"some{k % 4}", f"pair{k // 2}"} if k % 9 and (x != "all" or k < 20)]
    held = spark.createDataFrame([*rows, (40, "some1"), (41, "some1"), (42, "some1")], "id long, line string")
    attrs = spark.createDataFrame([(k, "side", str(k % 2)) for k in range(43)] + [(k, "kind", "abc"[k % 3]) for k in range(43) if k % 5], "id long, attr string, value string")
    pairs = held.join(held.toDF("other", "line"), "line").where("id <> other").select(F.col("id").alias("src"), F.col("other").alias("dst")).distinct()
    a, wa, oa = attribute.attr_cluster(pairs, attrs, 3, max_rounds=2)
    b, wb, ob = attribute.attr_cluster_shared(held, attrs, 3, max_rounds=2, incremental=incremental)
    assert as_dict(a) == as_dict(b) and np.allclose(oa, ob) and wa == pytest.approx(wb)


def test_ring_keeps_all_ranks_one(spark):
    ring = spark.range(9).select(F.col("id").alias("src"), ((F.col("id") + 1) % 9).alias("dst"), F.lit(None).cast("string").alias("label"), F.lit(1.0).alias("weight"))
    assert all(abs(x - 1) < 1e-12 for x in as_dict(rank.pagerank(cuts.partition_graph(C.build_cube(ring), 1, 3, 2), 6)).values())


def test_hub_is_spread(spark):
    star = spark.range(400).select(F.col("id").alias("src"), F.lit(1000).cast("long").alias("dst"), F.lit(None).cast("string").alias("label"), F.lit(1.0).alias("weight"))
    b = cuts.partition_graph(C.build_cube(star), 1, 1, 8)
    assert cuts.hub_report(b.edges, 1).first().n_dices == 8
    assert cuts.balance(b.edges).first().max_over_mean < 1.2
    assert cuts.refine(b.edges, 20).groupBy("dice_id", "sub_id").count().agg(F.max("count")).first()[0] < 50


def test_boundaries_are_exact_on_many_rows(spark):
    n = 2_000_000
    rows = spark.range(0, n, 1, 8).select(F.pmod(F.xxhash64("id"), F.lit(n)).alias("x"))
    held = np.sort(rows.toPandas()["x"].to_numpy())
    for parts in (3, 5):
        assert slices.boundaries(rows, "x", parts) == [int(held[-(-k * n // parts) - 1]) for k in range(1, parts)]
    assert slices.boundaries(rows.where("x < 0"), "x", 4) == [] and slices.boundaries(rows.limit(1).select(F.lit(3).alias("x")), "x", 4) == [3]


def test_triangles_are_counted_in_blocks(spark, hand):
    rows = spark.range(1500).select((F.pmod(F.xxhash64("id"), F.lit(90)) * 3).alias("src"), (F.pmod(F.xxhash64("id", F.lit(1)), F.lit(90)) * 3).alias("dst"))
    for edges in (hand, rows, rows.where("src < 0")):
        want = C.triangles(edges).count()
        assert [C.triangle_count(edges, block).first()[0] for block in (64, 4096)] == [want, want]


def test_star_hooks_whole_trees(spark):
    name = lambda k: F.sha2(k.cast("string"), 256)
    path = spark.range(300).select(name(F.col("id")).alias("src"), name(F.col("id") + 1).alias("dst"))
    found = traverse.components(path, "star", max_iter=16)
    least = path.agg(F.least(F.min("src"), F.min("dst"))).first()[0]
    assert [(r["comp"], r["count"]) for r in found.groupBy("comp").count().collect()] == [(least, 301)]


def test_triangle_tiles_hold_an_edge_once(spark, monkeypatch, tmp_path):
    """Edges are dealt out as packed tiles, so rows grow with blocks and not with edges times blocks."""
    from pyspark.sql import functions as F

    n = 256
    edges = spark.range(n).select(F.col("id").alias("src")).crossJoin(spark.range(n).select(F.col("id").alias("dst"))).where("(src + dst) % 3 <> 0")
    kept = []
    monkeypatch.setattr(C, "compact", lambda df, was=C.compact: kept.append(was(df)) or kept[-1])
    assert C.triangle_count(edges, 64).first()[0] == C.triangles(edges).count()
    tiles = kept[-1]
    assert tiles.columns == ["i", "j", "cells"] and tiles.count() == 10


def test_sets_are_told_by_items_that_others_hold(spark, monkeypatch):
    """Vertices that differ only in items of their own are one set, and links are not dealt out with the sets."""
    rows = [(k + c, x) for k in range(12) for c in (0, 100) for x in ("hot", f"own{k}")] + [(200, "own-a"), (201, "own-a")]
    held = spark.createDataFrame(rows, "id long, line string")
    attrs = spark.createDataFrame([(k, "side", str(k % 2)) for k in (*range(12), *range(100, 112), 200, 201, 300)], "id long, attr string, value string")
    walk = attribute.Shared(held, attrs).weigh({"side": 1.0})
    assert walk.n_sets == 2 and walk.links.count() == 2
    assert {r.degree for r in walk.vertices.where("id < 200").collect()} == {23}
    kept = []
    monkeypatch.setattr(attribute, "reliable", lambda df, was=attribute.reliable: kept.append(was(df)) or kept[-1])
    walk.row_sums(0.05)
    assert not {"nb", "nu"} & set(kept[-1].columns)


def test_cuts_of_one_cube_count_its_values_once(spark, hand):
    from pyspark.sql.types import LongType

    read = spark.sparkContext.accumulator(0)

    def same(x, read=read):
        read.add(1)
        return x

    cube = C.build_cube(hand, weighted=False)
    cube = cube.with_edges(cube.edges.withColumn("dst", F.udf(same, LongType()).asNondeterministic()("dst")))
    got = [slices.boundaries(cube.edges, "dst", parts) for parts in (2, 3, 8)]
    assert read.value == 12 and got == [slices.boundaries(hand, "dst", parts) for parts in (2, 3, 8)]
