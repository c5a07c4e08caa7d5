"""Products, components and shortest paths through blocks, access plans, and the cuts' effect on tasks."""

from __future__ import annotations

from pyspark.sql import functions as F

from latticegraph.algo import on_blocks
from latticegraph.graphs import SQL, graph
from latticegraph.partition.cuts import access_plan, partition_cubes, partition_graph
from latticegraph.plans.catalog import query
from latticegraph.plans.ranking import cube_of

UNITS = ("strip", "slice", "dice")


def _vector(edges):
    """Out-degrees, and one for vertices without out-edges."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1.0).alias("o")), F.struct(F.col("dst").alias("id"), F.lit(0.0).alias("o")))).alias("e")).select("e.*")
    return ends.groupBy("id").agg(F.greatest(F.sum("o"), F.lit(1.0)).alias("x"))


def _spmv_sql(g: str, row: str, col: str) -> str:
    return f"with e as materialized ({SQL[g]}), x as (select id, greatest(sum(o), 1.0) as x from (select src as id, 1.0 as o from e union all select dst, 0.0 from e) group by 1) select {row} as id, round(sum(weight * x), 6) as y from e join x on x.id = e.{col} group by 1"


def _product(g: str, unit: str, reads: str):
    @query(f"spmv_blocks_{unit}_{reads}_{g}", _spmv_sql(g, *(("src", "dst") if reads == "out" else ("dst", "src"))))
    def run(spark, d):
        edges = graph(spark, d, g)
        cube = partition_cubes(cube_of(spark, d, g), reads, p=2, q=2, r=2, unit=unit)
        return on_blocks.spmv(next(iter(cube.values())), _vector(edges)).withColumn("y", F.round("y", 6))


for _unit in UNITS:
    _product("g1", _unit, "out")
_product("g1", "dice", "in")
_product("g4", "strip", "out")


def _reach_sql(g: str) -> str:
    return f"with recursive e as materialized ({SQL[g]}), b as materialized (select distinct src as x, dst as y from e union select dst, src from e), r(id, root) as (select x, x from b union select b.y, r.root from r join b on b.x = r.id where r.root < b.y) select id, min(root) as comp from r group by 1"


def _component(g: str, unit: str):
    @query(f"components_blocks_{unit}_{g}", _reach_sql(g))
    def run(spark, d):
        return on_blocks.components(partition_cubes(cube_of(spark, d, g), "both", p=2, q=2, r=2, unit=unit))


_component("g8", "strip")
_component("g8", "dice")


@query("components_blocks_g1", f"with e as ({SQL['g1']}), v as (select src as id from e union select dst from e) select id, (select min(id) from v) as comp from v")
def components_blocks_g1(spark, d):
    """The ordered-from graph hangs together, so the least id reaches everyone."""
    return on_blocks.components(partition_cubes(cube_of(spark, d, "g1"), "both", p=1, q=2, r=2, unit="dice"), by_index=True)


def _path_sql(g: str, source: str, steps: int, cost: str) -> str:
    parts = [f"e as materialized (select src, dst, min({cost}) as w from ({SQL[g]}) group by 1, 2)", f"d0 as (select cast({source} as bigint) as id, 0.0::double as dist)"]
    for k in range(1, steps + 1):
        parts.append(f"d{k} as materialized (select id, min(dist) as dist from (select * from d{k - 1} union all select e.dst, d.dist + e.w from e join d{k - 1} d on d.id = e.src) group by 1)")
    return "with " + ", ".join(parts) + f" select id, round(dist, 6) as dist from d{steps}"


def _path(weight: str, unit: str):
    @query(f"sssp_blocks_{weight}_{unit}_g8", _path_sql("g8", "0", 25, "weight" if weight == "weight" else "1.0"))
    def run(spark, d):
        b = partition_graph(cube_of(spark, d, "g8", True), 2, 2, 2, unit=unit)
        sources = spark.createDataFrame([(0,)], "id long")
        return on_blocks.sssp(b, sources, weight).select("id", F.round("dist", 6).alias("dist"))


_path("weight", "strip")
_path("hops", "dice")


#: The cut counts and the most edges of a block in ``access_plans``.
_PLAN_MOST = 64_000_000


@query(
    "access_plans",
    f"with n as (select count(*) as n_edges from ({SQL['g1']})) select app, 4 as p, 3 as q, 2 as r, cores, n_edges, "
    f"case when 3 >= cores and n_edges <= 3 * {_PLAN_MOST} then 'strip' when 12 >= cores and n_edges <= 12 * {_PLAN_MOST} then 'slice' else 'dice' end as unit, case when app = 'rank' then 'strip_id' else 'slice_id' end as first_key "
    "from (values ('rank', 2), ('rank', 8), ('components', 24), ('components', 99)) t(app, cores), n",
)
def access_plans(spark, d):
    """What a task works on for the edges of the customer-supplier graph."""
    rows, n_edges = [], graph(spark, d, "g1").count()
    for app, cores in (("rank", 2), ("rank", 8), ("components", 24), ("components", 99)):
        plan = access_plan(n_edges, 4, 3, 2, cores, app, _PLAN_MOST)
        rows.append((app, 4, 3, 2, cores, n_edges, plan.unit, plan.order[0]))
    return spark.createDataFrame(rows, "app string, p int, q int, r int, cores int, n_edges long, unit string, first_key string")


@query("block_tasks_g1", "select * from (values ('strip', 2, 1), ('slice', 4, 1), ('dice', 8, 1)) t(unit, tasks, most_blocks)")
def block_tasks_g1(spark, d):
    """p, q and r change what is done: as many hash partitions as blocks of the unit, none with more than one."""
    rows = []
    for unit in UNITS:
        b = partition_graph(cube_of(spark, d, "g1"), 2, 2, 2, unit=unit, how="hash")
        keys = {"strip": ["strip_id"], "slice": ["slice_id", "strip_id"], "dice": ["slice_id", "strip_id", "dice_id"]}[unit]
        per = b.edges.select("strip_token", *keys).distinct().groupBy(F.pmod(F.hash("strip_token"), F.lit(b.tasks))).agg(F.count("*").alias("n"))
        tasks, most = per.agg(F.count("*").cast("int"), F.max("n").cast("int")).first()
        rows.append((unit, tasks, most))
    return spark.createDataFrame(rows, "unit string, tasks int, most_blocks int")


# stored cubes


def _stored(spark, d, cache_index=False):
    from latticegraph.session import fresh_path
    from latticegraph.storage.layout import StoredCube, write_cube

    b = partition_graph(cube_of(spark, d, "g1"), 1, 3, 2, how="hash", unit="strip")
    return StoredCube(spark, write_cube(b, fresh_path(spark, "stored")), cache_index)


_TOUCHED = f"with e as ({SQL['g1']}) select src, dst, weight from e where src in (1, 7, 22) or dst in (1, 7, 22)"


def _lookup(name: str, cache_index: bool):
    @query(name, _TOUCHED)
    def run(spark, d):
        return _stored(spark, d, cache_index).edges_of(spark.createDataFrame([(1,), (7,), (22,)], "id long")).select("src", "dst", "weight")


_lookup("edges_of_stored_g1", False)
_lookup("edges_of_cached_index_g1", True)


@query("dice_index_stored_g1", f"with e as ({SQL['g1']}) select 0 as slice_id, cast(dst % 3 as integer) as strip_id, cast(src % 2 as integer) as dice_id, count(*) as n_edges, true as on_disk from e group by 2, 3")
def dice_index_stored_g1(spark, d):
    found = _stored(spark, d).dice_index()
    return found.groupBy("slice_id", "strip_id", "dice_id").agg(F.sum("n_edges").alias("n_edges"), F.bool_and((F.col("n_bytes") > 0) & (F.length("path") > 0)).alias("on_disk"))


@query("one_load_per_block_g1", "select 6::bigint as blocks, true as once")
def one_load_per_block_g1(spark, d):
    files, blocks = _stored(spark, d).loads()
    return spark.createDataFrame([(blocks, files <= blocks)], "blocks long, once boolean")


def _stored_rank_sql():
    from latticegraph.plans.model import shares_sql
    from latticegraph.plans.ranking import chain_sql

    return chain_sql(shares_sql("g1", False), 3)


@query("pagerank_stored_g1", _stored_rank_sql())
def pagerank_stored_g1(spark, d):
    """Rank steps on a compressed cube that is read back and dealt to its tasks once."""
    from latticegraph.algo import rank
    from latticegraph.session import fresh_path
    from latticegraph.storage.layout import read_cube, write_cube

    path = write_cube(partition_graph(cube_of(spark, d, "g1"), 2, 2, 2, unit="slice"), fresh_path(spark, "stored"))
    return rank.rounded(rank.pagerank(read_cube(spark, path, keep=True), 3), "rank")
