"""Quality classification by nearest-neighbour voting among labelled latent-semantic vectors.

A text becomes two bags of hashed terms, runs of character classes (letters of
either case, digits, each mark) and character trigrams, with the number of
immediately repeated words as a term of its own. TF-IDF and a truncated singular
value decomposition of a bounded sample of labelled rows (FIT_ROWS of each label, of
at most FIT_BYTES) give the latent space. The labelled vectors, a few MB whatever
the input, go to every task; each document's cosines with all of them are exact,
computed block by block, and its NEIGHBOURS nearest vote weighted by similarity.
Whole texts are read; nothing is shuffled but the labels of the sample.

Defined results: with no labelled rows every score is 0.5; a null or empty text
has no direction and scores the labels' mean; cosines are compared to six digits, and
ties among neighbours go to the earlier sample row, in order of id; of a labelled id
with several texts the least one teaches, and of its labels the greatest; a text of
any length is read whole; repeated rows give one row each; an empty table gives no
rows; further columns, clashing names too, are ignored by ``classify`` and kept by
``keep_good``.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.llm.common import crc_of, sample_by_hash

FIT_ROWS = 1000
FIT_BYTES = 1 << 16
LATENT = 48
NEIGHBOURS = 15
POWER = 8
SHAPES, TRIGRAMS, EXTRA = 2048, 2048, 8
WIDTH = SHAPES + TRIGRAMS + EXTRA
#: Share of the content block against the shape block.
CONTENT = 0.35
BLOCK = 512
MIX = np.uint32(2654435761)


def _classes() -> np.ndarray:
    """Class of each byte: marks are classes of their own; bytes of longer characters count as small letters."""
    table = np.arange(256, dtype=np.uint32)
    table[ord("a") : ord("z") + 1] = 1
    table[ord("A") : ord("Z") + 1] = 2
    table[ord("0") : ord("9") + 1] = 3
    table[128:] = 1
    return table


CLASS = _classes()


def terms(text: bytes) -> np.ndarray:
    """Term counts of one text."""
    out = np.zeros(WIDTH, np.float32)
    if not text:
        return out
    raw = np.frombuffer(text, np.uint8)
    shape = CLASS[raw]
    runs = shape[np.append(True, shape[1:] != shape[:-1])]
    found, last = [], None
    for n in range(4):
        if len(runs) <= n:
            break
        last = (runs if last is None else last[:-1] * np.uint32(31) + runs[n:]) * MIX ^ np.uint32(n)
        found.append((last * MIX) >> np.uint32(21))
    out[:SHAPES] = np.bincount(np.concatenate(found), minlength=SHAPES)
    if len(raw) > 2:
        x = raw.astype(np.uint32)
        out[SHAPES : SHAPES + TRIGRAMS] = np.bincount((((x[:-2] * np.uint32(961) + x[1:-1]) * np.uint32(961) + x[2:]) * MIX) >> np.uint32(21), minlength=TRIGRAMS)
    words = text.split()
    if words:
        again = sum(map(eq, words, islice(words, 1, None))) / len(words)
        out[SHAPES + TRIGRAMS + min(EXTRA - 1, int(again * 16))] = len(found[0]) if again else 0
    return out


def weigh(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    """Log term frequency by inverse document frequency, both blocks of unit length, content weighted down. Works in place."""
    v = np.log1p(counts, out=counts)
    v *= idf
    for a, b, share in ((0, SHAPES, 1.0), (SHAPES, SHAPES + TRIGRAMS, CONTENT), (SHAPES + TRIGRAMS, WIDTH, 1.0)):
        part = v[:, a:b]
        part *= share / np.maximum(np.sqrt(np.einsum("ij,ij->i", part, part))[:, None], 1e-9)
    return v


def unit(v: np.ndarray) -> np.ndarray:
    return v / np.maximum(np.sqrt((v * v).sum(1, keepdims=True)), 1e-9)


def fit(rows: list[tuple[bytes, int]]) -> dict | None:
    """The latent space and the labelled vectors in it."""
    if not rows:
        return None
    counts = np.empty((len(rows), WIDTH), np.float32)
    for k, (text, _) in enumerate(rows):
        counts[k] = terms(text)
    idf = np.log((1 + len(rows)) / (1 + (counts > 0).sum(0))).astype(np.float32) + 1
    x = weigh(counts, idf)
    # subspace iteration for the leading right singular vectors: a few thin matrices instead of a full decomposition
    wide = min(LATENT + 16, *x.shape)
    q = np.random.default_rng(2).normal(size=(WIDTH, wide)).astype(np.float32)
    for _ in range(8):
        q = np.linalg.qr(x.T @ (x @ q))[0]
    _, values, turn = np.linalg.svd(x @ q, full_matrices=False)
    keep = min(LATENT, int((values > 1e-6 * max(values[0], 1e-30)).sum()))
    basis = q @ turn[: max(keep, 1)].T
    return {"idf": idf, "basis": basis, "vectors": unit(x @ basis), "labels": np.array([y for _, y in rows], np.float32)}


def vote(model: dict, counts: np.ndarray) -> np.ndarray:
    known = counts.any(1)
    latent = unit(weigh(counts, model["idf"]) @ model["basis"])
    labels = model["labels"]
    cosine = latent @ model["vectors"].T
    cosine = np.round(cosine, 6)  # as exact as single precision; equal vectors are equally near whatever block they stand in
    k = min(NEIGHBOURS, len(labels))
    near = np.argpartition(-cosine, k - 1, axis=1)[:, :k]
    least = np.take_along_axis(cosine, near, 1).min(1, keepdims=True)
    tied = np.flatnonzero((cosine >= least).sum(1) > k)
    near[tied] = np.argsort(-cosine[tied], axis=1, kind="stable")[:, :k]
    weight = np.maximum(np.take_along_axis(cosine, near, 1), 1e-3) ** POWER
    score = (weight * labels[near]).sum(1) / weight.sum(1)
    return np.where(known, score, labels.mean())


def _scorer(model_of):
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = model_of.value
        for batch in batches:
            texts = batch.column(batch.num_columns - 1).cast(pa.binary())
            for start in range(0, batch.num_rows, BLOCK):
                part = batch.slice(start, BLOCK)
                if model is None:
                    scores = np.full(part.num_rows, 0.5)
                else:
                    counts = np.stack([terms(texts[start + k].as_py() or b"") for k in range(part.num_rows)])
                    scores = np.clip(vote(model, counts).astype(np.float64), 0, 1)
                columns = [*part.columns[:-1], pa.array(scores)]
                yield pa.RecordBatch.from_arrays(columns, [f"c{k}" for k in range(len(columns))])

    return score


def learn(docs: DataFrame, labels: DataFrame, folds: int = 4, held: int = 2, fit_rows: int = FIT_ROWS) -> dict | None:
    """A model from the rows outside the held-out fold; labels are joined by id after the bounded choice."""
    fold = F.pmod(crc_of("doc_id"), F.lit(folds)) == held
    marked = labels.where(~fold & F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).select("doc_id", F.col("quality").cast("int").alias("quality"))
    chosen = sample_by_hash(marked.groupBy("doc_id").agg(F.max("quality").alias("quality")), "doc_id", fit_rows, "quality")
    texts = docs.where(F.octet_length("text") <= FIT_BYTES).select("doc_id", "text")
    found = texts.join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.first("quality").alias("quality"))
    rows = found.orderBy("doc_id").collect()
    return fit([(r.text.encode(), int(r.quality > 0)) for r in rows])


def score(docs: DataFrame, model: dict | None, extra: tuple = ()) -> DataFrame:
    """The columns ``extra`` (names or expressions, named) of every row, with its score."""
    picked = docs.select(*extra, F.col("text").alias("__text"))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in picked.schema.fields[:-1])
    return picked.mapInArrow(_scorer(docs.sparkSession.sparkContext.broadcast(model)), f"{kinds}, score double")


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.7, folds: int = 4, held: int = 2) -> DataFrame:
    """Per document: doc_id, held_out, score, predicted (score >= threshold)."""
    fold = F.pmod(crc_of("doc_id"), F.lit(folds)) == held
    found = score(docs, learn(docs, labels, folds, held), ("doc_id", fold.alias("held_out")))
    return found.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.7) -> DataFrame:
    """``docs`` without the rows that score below the threshold; all of them where nothing is labelled."""
    model = learn(docs, labels)
    if model is None:
        return docs
    renamed = docs.toDF(*[f"c{k}" for k in range(len(docs.columns))])
    text = renamed.columns[docs.columns.index("text")]
    found = score(renamed.withColumn("text", F.col(text)), model, tuple(renamed.columns))
    return found.where(F.col("score") >= threshold).drop("score").toDF(*docs.columns)
