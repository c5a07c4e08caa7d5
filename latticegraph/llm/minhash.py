"""Near duplicates: circulant MinHash, banding, exact verification, connected components.

Documents with equal shingle sets fall into one class first, and only the
smallest id of a class goes on, so a group of copies costs one row each. Two
permutations of the 32-bit universe give every signature coordinate: the first
scatters the shingles, the second is shifted by one for each next coordinate.
Bands of the signature make buckets. In a bucket every member is verified against
the smallest id, which settles nearly all of them; members that end up in
different components are then compared block by block, behind a signature
estimate far below the threshold, so no pairs inside a component are ever made.
All links rest on full sets of 64-bit shingle hashes.

Defined results: a null or empty text, or one without words, has an empty set and
is its own component; fewer words than a shingle are one shingle; a row without
doc_id is kept by itself; rows that repeat a doc_id and a text share one
component; a text of any length is read whole; further columns, clashing names too, are
ignored by ``near_duplicates`` and kept by ``one_of_each``; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.algo.traverse import components
from latticegraph.llm.common import stored
from latticegraph.operators.joins import PARTS, looked_up

SHINGLE = 5
SHARE = 75
BANDS, ROWS = 40, 5
COORDINATES = BANDS * ROWS
SHIFTS = np.arange(COORDINATES, dtype=np.uint32)[:, None]
#: Estimates this far below the threshold (over five standard deviations) are not verified.
ESTIMATE_SLACK = 0.16
BLOCK = 256
BLOOM_BITS_MOST = 1 << 27
#: Links that one task joins to components; more, counted first, go by rounds over all tasks.
GATHERED = 1 << 20
EMPTY = np.zeros(0, np.uint64)


def mixed64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def permuted32(x: np.ndarray) -> np.ndarray:
    """A permutation of the 32-bit universe."""
    x = x ^ (x >> np.uint32(16))
    x *= np.uint32(0x7FEB352D)
    x ^= x >> np.uint32(15)
    x *= np.uint32(0x846CA68B)
    x ^= x >> np.uint32(16)
    return x


def shingles(text: bytes | None, size: int = SHINGLE) -> np.ndarray:
    """The sorted distinct 64-bit hashes of the text's word shingles."""
    words = text.lower().split() if text else []
    if not words:
        return EMPTY
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    width = min(size, len(h))
    out = np.full(len(h) - width + 1, width, np.uint64)
    for k in range(width):
        out = mixed64(out * np.uint64(0x9E3779B97F4A7C15) + h[k : k + len(out)])
    return np.unique(out)


def signature(own: np.ndarray) -> np.ndarray:
    """All coordinates from two permutations: the second, circularly shifted, over the first."""
    scattered = permuted32(((own >> np.uint64(32)) ^ own).astype(np.uint32) * np.uint32(0x9E3779B1))
    least = np.full(COORDINATES, 0xFFFFFFFF, np.uint32)
    for k in range(0, len(scattered), 512):
        np.minimum(least, permuted32(scattered[None, k : k + 512] - SHIFTS).min(1), out=least)
    return least


def band_keys(least: np.ndarray) -> np.ndarray:
    rows = least.reshape(BANDS, ROWS).astype(np.uint64)
    key = np.arange(1, BANDS + 1, dtype=np.uint64)
    for k in range(ROWS):
        key = mixed64(key * np.uint64(0x9E3779B97F4A7C15) + rows[:, k])
    return key.view(np.int64)


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = batch.column(1).cast(pa.binary())
        for start in range(0, batch.num_rows, 1024):
            part = batch.slice(start, 1024)
            sizes, prints, keys, sketches = [], [], [], []
            for k in range(part.num_rows):
                own = shingles(texts[start + k].as_py())
                sizes.append(len(own))
                if len(own):
                    least = signature(own)
                    prints.append(xxhash.xxh3_128_hexdigest(own.tobytes()))
                    keys.append(band_keys(least))
                    sketches.append(least.astype(np.uint8).tobytes())
                else:
                    prints.append(None)
                    keys.append([])
                    sketches.append(b"")
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes, pa.int64()), pa.array(prints, pa.string()), pa.array(keys, pa.list_(pa.int64())), pa.array(sketches, pa.binary())], ["doc_id", "n_shingles", "print", "keys", "sketch"])


def signatures(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, a 128-bit print of the set, band keys and an 8-bit sketch, a row per document."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_sign, "doc_id long, n_shingles long, print string, keys array<long>, sketch binary")


def bloom(ids: DataFrame, column: str) -> tuple[np.ndarray, int]:
    """A Bloom filter of at most BLOOM_BITS_MOST bits, whatever the number of ids; it only saves work."""
    n = ids.count()
    bits = 1 << max(16, min(BLOOM_BITS_MOST.bit_length() - 1, int(16 * n).bit_length()))
    places = F.explode(F.array(*[F.pmod(F.xxhash64(F.col(column), F.lit(s)), F.lit(bits)) for s in (1, 2, 3)]))
    words = ids.select(places.alias("p")).groupBy(F.shiftright("p", 6).alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(p & 63 as int))")).alias("b")).toArrow()
    out = np.zeros(bits >> 6, np.int64)
    out[words.column("w").to_numpy()] = words.column("b").to_numpy()
    return out.view(np.uint64), bits


def _chosen_sets(filter_of):
    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, bits = filter_of.value
        for batch in batches:
            places = np.stack([batch.column(k).to_numpy() for k in (2, 3, 4)])
            places = np.mod(places, bits)
            inside = ((words[places >> 6] >> (places & 63).astype(np.uint64)) & np.uint64(1)).all(0)
            ids, texts = batch.column(0), batch.column(1).cast(pa.binary())
            at = np.flatnonzero(inside)
            for start in range(0, len(at), 256):
                part = at[start : start + 256]
                sets = [np.sort(shingles(texts[k].as_py()).view(np.int64)) for k in part.tolist()]  # as signed numbers, for the binary search
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(part)), pa.array(sets, pa.list_(pa.int64()))], ["id", "set"])

    return choose


def sets_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """id and full shingle set of the documents named in ``ids`` (column id); other texts never leave their partition."""
    fixed = docs.sparkSession.sparkContext.broadcast(bloom(ids, "id"))
    doc = F.col("doc_id").cast("long")
    rows = docs.where(F.col("doc_id").isNotNull()).select(doc.alias("id"), "text", *[F.xxhash64(doc, F.lit(s)).alias(f"h{s}") for s in (1, 2, 3)])
    found = rows.mapInArrow(_chosen_sets(fixed), "id long, set array<long>")
    return found.join(ids, "id", "left_semi").where(F.size("set") > 0).groupBy("id").agg(F.min("set").alias("set"))


def _linked(size_a, size_b, both):
    return 100 * both >= SHARE * (size_a + size_b - both)


def _compare(rows: list[dict]) -> list[tuple[int, int]]:
    """Links between members of different components in one block of one bucket; one link suffices for two components."""
    probes, held = [r for r in rows if r["probe"]], [r for r in rows if not r["probe"]]
    if not probes or not held:
        return []
    sketch_h = np.stack([np.frombuffer(r["sketch"], np.uint8) for r in held])
    comp_h, id_h = np.array([r["comp"] for r in held]), np.array([r["id"] for r in held])
    main_h, size_h = np.array([not r["minor"] for r in held]), np.array([len(r["set"]) for r in held])
    top: dict[int, int] = {}

    def find(x: int) -> int:
        while top.get(x, x) != x:
            top[x] = top.get(top[x], top[x])
            x = top[x]
        return x

    links = []
    for r in probes:
        own = r["set"]
        close = (comp_h != r["comp"]) & (main_h | (id_h > r["id"])) & (4 * np.minimum(size_h, len(own)) >= 3 * np.maximum(size_h, len(own)))
        close &= (sketch_h == np.frombuffer(r["sketch"], np.uint8)).mean(1) >= SHARE / 100 - ESTIMATE_SLACK
        for k in np.flatnonzero(close).tolist():
            a, b = find(r["comp"]), find(int(comp_h[k]))
            if a == b:
                continue
            other = held[k]["set"]
            at = np.searchsorted(own, other)
            at[at == len(own)] = 0
            if _linked(len(own), len(other), int((own[at] == other).sum())):
                top[max(a, b)] = min(a, b)
                links.append((r["comp"], int(comp_h[k])))
    return links


def _compare_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    rows, now = [], None

    def links_of(rows):
        found = _compare(rows)
        return pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.int64())], ["a", "b"])

    for batch in batches:
        keys = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True))
        plain = {n: batch.column(n).to_pylist() for n in ("id", "comp", "minor", "probe", "sketch")}
        sets = batch.column("set")
        for k, key in enumerate(keys):
            if key != now and rows:
                yield links_of(rows)
                rows = []
            now = key
            rows.append({n: v[k] for n, v in plain.items()} | {"set": sets[k].values.to_numpy(zero_copy_only=False)})
    if rows:
        yield links_of(rows)


def links_across(hot: DataFrame, comp: DataFrame, facts: DataFrame) -> DataFrame:
    """Links (a, b) between components that share buckets.

    In each such bucket all members outside the component with most members are
    probed against all members, in blocks of at most about BLOCK by BLOCK rows.
    """
    labelled = hot.select("key", "id").join(comp, "id", "left").select("key", "id", F.coalesce("comp", "id").alias("comp"))
    counted = labelled.groupBy("key", "comp").agg(F.count("*").alias("k"))
    mixed = counted.groupBy("key").agg(F.max_by("comp", F.struct("k", -F.col("comp"))).alias("main"), F.sum("k").alias("m"), (F.sum("k") - F.max("k")).alias("s"), F.count("*").alias("parts")).where("parts > 1")
    rows = labelled.join(mixed, "key").select("key", "id", "comp", (F.col("comp") != F.col("main")).alias("minor"), F.ceil(F.col("m") / BLOCK).alias("nb"), F.ceil(F.col("s") / BLOCK).alias("np"))
    full = rows.join(facts, "id")
    b, p = F.pmod(F.xxhash64("id", F.lit(1)), F.col("nb")), F.pmod(F.xxhash64("id", F.lit(2)), F.col("np"))
    held = full.select("key", b.alias("b"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("np") - 1)).alias("p"), "id", "comp", "minor", F.lit(False).alias("probe"), "sketch", "set")
    probes = full.where("minor").select("key", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nb") - 1)).alias("b"), p.alias("p"), "id", "comp", "minor", F.lit(True).alias("probe"), "sketch", "set")
    # sizes of sets are compared in JVM code no earlier: a bucket's rows are few and the check is cheap
    placed = held.unionByName(probes).repartition("key", "b", "p").sortWithinPartitions("key", "b", "p")
    return placed.mapInArrow(_compare_blocks, "a long, b long")


def _least_reachable(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, comp) from all links: roots hook to the least root that a link leads to, and trees are flattened, until no link is left between two trees."""
    links = [np.stack([batch.column(k).to_numpy() for k in (0, 1)]) for batch in batches]
    ids, ends = np.unique(np.concatenate([np.zeros((2, 0), np.int64), *links], axis=1), return_inverse=True)
    a, b = ends.reshape(2, -1)
    up = np.arange(len(ids))
    while len(a):
        np.minimum.at(up, np.maximum(a, b), np.minimum(a, b))
        while not np.array_equal(up, further := up[up]):
            up = further
        a, b = up[a], up[b]
        a, b = a[a != b], b[a != b]
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[up])], ["id", "comp"])


def joined_up(links: DataFrame) -> DataFrame:
    """(id, comp) of the ends of ``links`` (stored): the least id reachable. Few links need no rounds, each of which is many stages over all partitions."""
    edges = links.toDF("src", "dst")
    if edges.count() > GATHERED:
        return components(edges)
    return stored(edges.coalesce(1).mapInArrow(_least_reachable, "id long, comp long"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id (least doc_id reachable), kept (doc_id = component_id)."""
    signed = stored(signatures(docs))
    known = signed.where("n_shingles > 0 and doc_id is not null")
    # copies meet in the tasks that read them; a row per class goes on
    own = known.groupBy("print").agg(F.min(F.struct("doc_id", "n_shingles", "keys", "sketch")).alias("r"))
    reps = stored(own.select("print", "r.*"))
    member = looked_up(known.select("doc_id", "n_shingles", "print"), reps.select("print", F.col("doc_id").alias("rep")), "print", "doc_id").select("doc_id", "n_shingles", "rep")
    bands = reps.select(F.col("doc_id").alias("id"), F.col("n_shingles").alias("n"), F.explode("keys").alias("key"))
    shared = bands.groupBy("key").agg(F.min(F.struct("id", "n")).alias("c"), F.count("*").alias("m")).where("m > 1").select("key", "c")
    hot = stored(bands.join(shared, "key").select("key", "id", "n", F.col("c.id").alias("c"), F.col("c.n").alias("cn")))
    star = hot.where("id <> c").select("c", "id", "n", "cn").distinct()
    ids = stored(hot.select("id").distinct())
    sets = stored(sets_of(docs, ids))
    near = stored(star.where("4 * least(n, cn) >= 3 * greatest(n, cn)").select("c", "id", F.pmod(F.xxhash64("id"), F.lit(PARTS)).alias("part")))
    # the set of a centre goes to at most PARTS tasks, whatever the number of its documents
    centres = near.select("c", "part").distinct().join(sets.select(F.col("id").alias("c"), F.col("set").alias("set_c")), "c")
    both = F.size(F.array_intersect("set", "set_c"))
    verified = stored(near.join(sets, "id").join(centres, ["c", "part"]).where(_linked(F.size("set"), F.size("set_c"), both)).select("c", "id"))
    first = joined_up(verified)
    facts = sets.join(reps.select(F.col("doc_id").alias("id"), "sketch"), "id")
    across = stored(links_across(hot, first, facts))
    second = joined_up(across).select(F.col("id").alias("comp"), F.col("comp").alias("top"))
    joined = first.join(second, "comp", "left").select("id", F.coalesce("top", "comp").alias("comp"))
    lone = second.join(first, second["comp"] == first["id"], "left_anti").select(F.col("comp").alias("id"), F.col("top").alias("comp"))
    final = joined.union(lone)
    linked = member.join(final, member["rep"] == final["id"], "left").select("doc_id", "n_shingles", F.coalesce("comp", "rep").alias("component_id"))
    rest = signed.where("n_shingles = 0 or doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return linked.union(rest).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` without the documents that are not the least id of their component; of rows that repeat an id and text, all stay."""
    gone = near_duplicates(docs).where("not kept").select(F.col("doc_id").alias("__gone")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["__gone"], "left_anti")
