"""Graphs derived from the given tables: edge frames (src, dst, label, weight).

Each builder has its SQL twin in ``SQL``; labels are null where edges have none.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from latticegraph.operators.joins import looked_up
from latticegraph.session import reliable
from latticegraph.tables import load

#: Keys of the second side of bipartite graphs start here.
OFFSET = 1_000_000
LINE_LENGTH = 20
COSINE = 0.3
#: Vectors of a block when pairs are looked for.
PAIR_BLOCK = 2048
#: Blocks of a group at most; a vector is sent once for each group.
GROUP_BLOCKS = 8


def _edges(df: DataFrame, src, dst, label=None, weight=None) -> DataFrame:
    """Parallel rows merged to one edge per (src, dst, label), weight their number or ``weight``."""
    label = F.lit(None).cast("string") if label is None else label
    keyed = df.select(src.alias("src"), dst.alias("dst"), label.alias("label"))
    return keyed.groupBy("src", "dst", "label").agg((weight if weight is not None else F.count("*")).cast("double").alias("weight"))


def customer_supplier(spark: SparkSession, d: str) -> DataFrame:
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_suppkey")
    orders = load(spark, d, "orders").select("o_orderkey", "o_custkey")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return _edges(joined, F.col("o_custkey"), F.col("l_suppkey") + OFFSET)


def part_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Parts of one order, smaller key first."""
    a = load(spark, d, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("x"))
    b = a.select("o", F.col("x").alias("y"))
    return _edges(a.join(b, "o").where("x < y"), F.col("x"), F.col("y"))


def supplier_pairs(spark: SparkSession, d: str, by: str = "nation") -> DataFrame:
    """(s, t, tag), s < t: two suppliers of one order and its buyer's nation or segment, a row for each order. Buyers are joined to the lines, which are fewer than the pairs."""
    lines = load(spark, d, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_suppkey").alias("s")).repartition("o").distinct()
    orders = load(spark, d, "orders").select(F.col("o_orderkey").alias("o"), "o_custkey")
    tag = F.col("c_nationkey").cast("string") if by == "nation" else F.col("c_mktsegment")
    buyers = load(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), tag.alias("tag"))
    bought = lines.join(orders.join(buyers, "o_custkey").select("o", "tag"), "o")
    return bought.join(lines.withColumnRenamed("s", "t"), "o").where("s < t").select("s", "t", "tag")


def supplier_multigraph(spark: SparkSession, d: str, by: str = "nation") -> DataFrame:
    """Suppliers that share an order; the label is the buyer's nation or segment."""
    return _edges(supplier_pairs(spark, d, by), F.col("s"), F.col("t"), F.col("tag"))


def user_topics(spark: SparkSession, d: str) -> DataFrame:
    events = load(spark, d, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    return _edges(events.where("k is not null"), F.col("user_id"), F.col("k") + OFFSET, F.col("event_type"))


def page_links(spark: SparkSession, d: str) -> DataFrame:
    links = load(spark, d, "pages").select("url", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("href"))
    return _edges(links, F.col("url"), F.col("href"))


def embedding_neighbours(spark: SparkSession, d: str, least: float = COSINE) -> DataFrame:
    """Pairs of cosine at least ``least``, in both directions: vectors in groups of up to GROUP_BLOCKS blocks of about PAIR_BLOCK
    rows, one pair of groups a task, which takes them block by block, and of which only the pairs that are near enough come out."""
    v = load(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    blocks = max(1, -(-v.count() // PAIR_BLOCK))
    groups = min(blocks, max(-(-blocks // GROUP_BLOCKS), 2 * math.ceil(spark.sparkContext.defaultParallelism**0.5)))
    own = F.pmod(F.xxhash64("vec_id"), F.lit(groups)).cast("int")
    others = F.transform(F.sequence(F.lit(0), F.lit(groups - 1)), lambda k: F.struct(F.least(own, k).alias("a"), F.greatest(own, k).alias("b")))
    dealt = v.select("vec_id", "v", own.alias("own"), F.explode(others).alias("p")).select("vec_id", "v", "own", "p.a", "p.b")

    def near(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("vec_id")
        ids, side = rows["vec_id"].to_numpy(), rows["own"].to_numpy()
        x = np.array(rows["v"].tolist())
        x = x / np.sqrt((x * x).sum(1))[:, None]
        first, second = np.flatnonzero(side == rows["a"].iloc[0]), np.flatnonzero(side == rows["b"].iloc[0])
        same = rows["a"].iloc[0] == rows["b"].iloc[0]
        found = []
        for s in range(0, len(first), PAIR_BLOCK):
            for t in range(s if same else 0, len(second), PAIR_BLOCK):
                p, q = first[s : s + PAIR_BLOCK], second[t : t + PAIR_BLOCK]
                cosine = x[p] @ x[q].T
                r, c = np.nonzero(cosine >= least)
                a, b = ids[p[r]], ids[q[c]]
                keep = a < b if same and s == t else a != b
                found.append(pd.DataFrame({"i": np.minimum(a, b)[keep], "j": np.maximum(a, b)[keep], "c": cosine[r, c][keep]}))
        return pd.concat(found) if found else pd.DataFrame({"i": np.zeros(0, np.int64), "j": np.zeros(0, np.int64), "c": np.zeros(0)})

    pairs = dealt.groupBy("a", "b").applyInPandas(near, "i long, j long, c double")
    one = pairs.select(F.col("i").alias("src"), F.col("j").alias("dst"), F.lit(None).cast("string").alias("label"), F.col("c").alias("weight"))
    return one.union(one.select(F.col("dst"), F.col("src"), "label", "weight"))


def document_lines(spark: SparkSession, d: str) -> DataFrame:
    """Documents and the longer lines they hold: the bipartite form, linear in size."""
    return load(spark, d, "documents").select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).where(F.length("line") >= LINE_LENGTH)


def shared_lines(spark: SparkSession, d: str) -> DataFrame:
    """(id, line, n, least): the longer lines that n > 1 documents hold, by their MD5, and the least of these documents. Two
    documents share a line just where they share such a row, so every link is there and the rows are linear in the text."""
    held = reliable(document_lines(spark, d).select(F.col("doc_id").alias("id"), F.md5("line").alias("line")).distinct())
    spread = held.groupBy("line").agg(F.count("*").alias("n"), F.min("id").alias("least")).where("n > 1")
    return looked_up(held, spread, "line", "id")


def document_links(spark: SparkSession, d: str) -> DataFrame:
    """Documents and the lines they share, in place of pairs of documents; the weight is the number of other documents with the line."""
    key = lambda kind, c: F.concat(F.lit(kind + ":"), F.col(c).cast("string"))
    return shared_lines(spark, d).select(key("d", "id").alias("src"), key("l", "line").alias("dst"), F.lit("line").alias("label"), (F.col("n") - 1).cast("double").alias("weight"))


def document_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Documents that share lines; pairs grow with the square of a line's spread, so for small tables."""
    a = document_lines(spark, d)
    pairs = a.join(a.select(F.col("doc_id").alias("other"), "line"), "line").where("doc_id < other")
    return _edges(pairs, F.col("doc_id"), F.col("other"), F.lit("line"))


def nation_trade(spark: SparkSession, d: str) -> DataFrame:
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_suppkey")
    joined = (
        lines.join(load(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(load(spark, d, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(load(spark, d, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    )
    return _edges(joined, F.col("c_nationkey").cast("long"), F.col("s_nationkey").cast("long"))


def event_succession(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    steps = load(spark, d, "events").select("event_type", F.lead("event_type").over(w).alias("after")).where("after is not null")
    return _edges(steps, F.col("event_type"), F.col("after"))


def commerce(spark: SparkSession, d: str) -> DataFrame:
    """Three kinds of vertices: customers order parts, suppliers sell parts, customers buy from suppliers."""
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    joined = lines.join(load(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    key = lambda kind, c: F.concat(F.lit(kind + ":"), F.col(c).cast("string"))
    triples = F.array(
        F.struct(key("c", "o_custkey").alias("s"), key("p", "l_partkey").alias("d"), F.lit("ordered").alias("k")),
        F.struct(key("s", "l_suppkey").alias("s"), key("p", "l_partkey").alias("d"), F.lit("sold").alias("k")),
        F.struct(key("c", "o_custkey").alias("s"), key("s", "l_suppkey").alias("d"), F.lit("bought").alias("k")),
    )
    return _edges(joined.select(F.explode(triples).alias("t")), F.col("t.s"), F.col("t.d"), F.col("t.k"))


def conversation_turns(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("conv_id").orderBy("turn")
    steps = load(spark, d, "conversations").select("role", "turn", F.lead("role").over(w).alias("after")).where("after is not null")
    return _edges(steps, F.col("role"), F.col("after"), F.when(F.col("turn") % 2 == 0, "even").otherwise("odd"))


def containment(spark: SparkSession, d: str) -> DataFrame:
    """The tree of regions, nations, customers and suppliers; edges run from the part to the whole."""
    up = lambda df, a, x, b, y, label: df.select(F.concat(F.lit(a + ":"), F.col(x).cast("string")).alias("src"), F.concat(F.lit(b + ":"), F.col(y).cast("string")).alias("dst"), F.lit(label).alias("label"), F.lit(1.0).alias("weight"))
    n = up(load(spark, d, "nation"), "n", "n_nationkey", "r", "n_regionkey", "nation")
    c = up(load(spark, d, "customer"), "c", "c_custkey", "n", "c_nationkey", "customer")
    return n.union(c).union(up(load(spark, d, "supplier"), "s", "s_suppkey", "n", "s_nationkey", "supplier"))


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "g1": customer_supplier,
    "g2": part_pairs,
    "g3": supplier_multigraph,
    "g4": user_topics,
    "g5": page_links,
    "g6": embedding_neighbours,
    "g7": document_pairs,
    "g8": nation_trade,
    "g9": event_succession,
    "g10": commerce,
    "g11": conversation_turns,
    "g12": containment,
}

_T = "cast(null as varchar) as label"
#: The same graphs for DuckDB; each is a query with columns src, dst, label, weight.
SQL = {
    "g1": f"select o_custkey as src, l_suppkey + {OFFSET} as dst, {_T}, cast(count(*) as double) as weight from lineitem join orders on l_orderkey = o_orderkey group by 1, 2",
    "g2": f"select a.l_partkey as src, b.l_partkey as dst, {_T}, cast(count(*) as double) as weight from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_partkey < b.l_partkey group by 1, 2",
    "g3": "select a.s as src, b.s as dst, cast(c_nationkey as varchar) as label, cast(count(*) as double) as weight from (select distinct l_orderkey as o, l_suppkey as s from lineitem) a join (select distinct l_orderkey as o, l_suppkey as s from lineitem) b on a.o = b.o and a.s < b.s join orders on o_orderkey = a.o join customer on c_custkey = o_custkey group by 1, 2, 3",
    "g4": f"select user_id as src, cast(json_extract(props, '$.k') as bigint) + {OFFSET} as dst, event_type as label, cast(count(*) as double) as weight from events where json_extract(props, '$.k') is not null group by 1, 2, 3",
    "g5": f"select url as src, href as dst, {_T}, cast(count(*) as double) as weight from (select url, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) as href from pages) group by 1, 2",
    "g6": f"with v as (select vec_id, [cast(x as double) for x in embedding] as e from embeddings), p as (select a.vec_id as i, b.vec_id as j, list_inner_product(a.e, b.e) / sqrt(list_inner_product(a.e, a.e) * list_inner_product(b.e, b.e)) as c from v a join v b on a.vec_id <> b.vec_id) select i as src, j as dst, {_T}, c as weight from p where c >= {COSINE}",
    "g7": f"select a.doc_id as src, b.doc_id as dst, 'line' as label, cast(count(*) as double) as weight from (select distinct doc_id, unnest(string_split(text, chr(10))) as line from documents) a join (select distinct doc_id, unnest(string_split(text, chr(10))) as line from documents) b on a.line = b.line and a.doc_id < b.doc_id where length(a.line) >= {LINE_LENGTH} group by 1, 2",
    "g8": f"select cast(c_nationkey as bigint) as src, cast(s_nationkey as bigint) as dst, {_T}, cast(count(*) as double) as weight from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey group by 1, 2",
    "g9": f"select event_type as src, after as dst, {_T}, cast(count(*) as double) as weight from (select event_type, lead(event_type) over (partition by user_id order by ts, event_id) as after from events) where after is not null group by 1, 2",
    "g10": "select src, dst, label, cast(count(*) as double) as weight from (select 'c:' || o_custkey as src, 'p:' || l_partkey as dst, 'ordered' as label from lineitem join orders on l_orderkey = o_orderkey union all select 's:' || l_suppkey, 'p:' || l_partkey, 'sold' from lineitem join orders on l_orderkey = o_orderkey union all select 'c:' || o_custkey, 's:' || l_suppkey, 'bought' from lineitem join orders on l_orderkey = o_orderkey) group by all",
    "g11": "select role as src, after as dst, case when turn % 2 = 0 then 'even' else 'odd' end as label, cast(count(*) as double) as weight from (select role, turn, lead(role) over (partition by conv_id order by turn) as after from conversations) where after is not null group by 1, 2, 3",
    "g12": "select 'n:' || n_nationkey as src, 'r:' || n_regionkey as dst, 'nation' as label, 1.0::double as weight from nation union all select 'c:' || c_custkey, 'n:' || c_nationkey, 'customer', 1.0 from customer union all select 's:' || s_suppkey, 'n:' || s_nationkey, 'supplier', 1.0 from supplier",
}

_HELD = f"select distinct doc_id, md5(line) as line from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) where length(line) >= {LINE_LENGTH}"
#: ``document_links`` for DuckDB.
LINKS_SQL = f"select 'd:' || doc_id as src, 'l:' || line as dst, 'line' as label, cast(n - 1 as double) as weight from ({_HELD}) join (select line, count(*) as n from ({_HELD}) group by 1 having count(*) > 1) using (line)"


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return BUILDERS[name](spark, sf_dir)
