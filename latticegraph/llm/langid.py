"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Trained with follow-the-regularised-leader and elastic-net penalties on a bounded
sample per language (FIT_ROWS rows of at most FIT_BYTES each), then calibrated by
a temperature on a part of it held back. Prediction reads whole texts, batch by
batch, without a shuffle; the model is a few hundred KB whatever the input.

Defined results: text that is null or has no letter is ``und`` with score 0; with
no labelled rows every row is ``und``; rows of one language only predict it with
score 1; ties among languages go to the first in name order; repeated rows give one
row each; an empty table gives no rows; a text of any length is read whole; further
columns, clashing names too, are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.llm.common import crc_of, sample_by_hash

SLOTS = 1 << 14
FIT_ROWS = 500
FIT_BYTES = 1 << 16
EPOCHS = 3
ALPHA, BETA, L1, L2 = 0.5, 1.0, 0.2, 0.5
#: Characters that may be letters; str.isalpha tells by Unicode category.
LETTER = re.compile(r"[^\W\d_]")
MIX = np.uint32(2654435761)


def has_letter(text: str | None) -> bool:
    """Whether a character of a Unicode letter category stands in the text; superscripts, fractions and circled numbers are none."""
    return any(m[0].isalpha() for m in LETTER.finditer(text or ""))


def grams(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Slots of the 1-, 2- and 3-grams of the lower-cased text, and their counts."""
    c = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    one = c * MIX
    found = [one]
    if len(c) > 1:
        two = (one[:-1] ^ (c[1:] + np.uint32(0x9E37))) * MIX
        found.append(two)
    if len(c) > 2:
        found.append((two[:-1] ^ (c[2:] + np.uint32(0x79B9))) * MIX)
    slots = np.concatenate(found) >> np.uint32(32 - 14)
    counts = np.bincount(slots, minlength=SLOTS)
    at = np.flatnonzero(counts)
    return at, counts[at]


def weighted(text: str, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at, counts = grams(text)
    v = np.log1p(counts) * idf[at]
    return at, v / max(float(np.sqrt(v @ v)), 1e-12)


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(-1, keepdims=True))
    return e / e.sum(-1, keepdims=True)


def train(rows: list[tuple[str, str]]) -> dict | None:
    """A model from (text, language) rows."""
    rows = [(t, y) for t, y in rows if has_letter(t)]
    classes = sorted({y for _, y in rows})
    if not classes:
        return None
    rng = np.random.default_rng(11)
    rows = [rows[k] for k in rng.permutation(len(rows))]
    held = max(1, len(rows) // 5) if len(rows) > 20 else 0
    df = np.zeros(SLOTS)
    for text, _ in rows[held:]:
        df[grams(text)[0]] += 1
    idf = np.log((1 + len(rows) - held) / (1 + df)) + 1
    z, n = np.zeros((SLOTS, len(classes))), np.zeros((SLOTS, len(classes)))

    def weights(at: np.ndarray) -> np.ndarray:
        w = -(z[at] - np.sign(z[at]) * L1) / ((BETA + np.sqrt(n[at])) / ALPHA + L2)
        return np.where(np.abs(z[at]) <= L1, 0.0, w)

    data = [(*weighted(t, idf), classes.index(y)) for t, y in rows[held:]]
    for _ in range(EPOCHS):
        for at, v, y in data:
            w = weights(at)
            p = softmax(v @ w)
            p[y] -= 1
            g = v[:, None] * p
            step = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / ALPHA
            z[at] += g - step * w
            n[at] += g * g
    w = weights(np.arange(SLOTS))
    temperature = 1.0
    if held and len(classes) > 1:
        logits = np.array([(v @ w[at]) for at, v in (weighted(t, idf) for t, _ in rows[:held])])
        truth = np.array([classes.index(y) for _, y in rows[:held]])
        loss = {t: -np.log(softmax(logits / t)[np.arange(held), truth] + 1e-12).mean() for t in np.geomspace(0.05, 5, 41)}
        temperature = float(min(loss, key=loss.get))
    return {"classes": classes, "idf": idf.astype(np.float32), "w": w.astype(np.float32), "temperature": temperature}


def _predictor(model_of, text_at: int):
    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = model_of.value
        for batch in batches:
            labels, scores = [], []
            for k in range(batch.num_rows):
                text = batch.column(text_at)[k].as_py()
                if model is None or not has_letter(text):
                    labels.append("und")
                    scores.append(0.0)
                    continue
                at, v = weighted(text, model["idf"])
                p = softmax((v @ model["w"][at]).astype(np.float64) / model["temperature"])
                best = int(p.argmax())
                labels.append(model["classes"][best])
                scores.append(float(p[best]))
            keep = [c for k, c in enumerate(batch.columns) if k != text_at]
            yield pa.RecordBatch.from_arrays([*keep, pa.array(labels, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return predict


def identify(docs: DataFrame, folds: int = 5, held: int = 0, fit_rows: int = FIT_ROWS) -> DataFrame:
    """Per document: doc_id, held_out (crc32 of the id mod ``folds`` is ``held``), lang_pred, score."""
    spark = docs.sparkSession
    fold = F.pmod(crc_of("doc_id"), F.lit(folds)) == held
    known = docs.where(~fold & F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.octet_length("text") <= FIT_BYTES))
    model = train([(r.text, r.lang) for r in sample_by_hash(known.select("doc_id", "text", "lang"), "doc_id", fit_rows, "lang").orderBy("doc_id", "text").collect()])
    rows = docs.select("doc_id", fold.alias("held_out"), "text")
    kind = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, held_out boolean, lang_pred string, score double"
    return rows.mapInArrow(_predictor(spark.sparkContext.broadcast(model), 2), kind)
