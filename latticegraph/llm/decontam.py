"""Benchmark decontamination with an FM-index for every shard of training documents.

A task cuts its documents into shards of bounded size. A shard's words become
symbols (words that no phrase uses share one), the symbol string gets a suffix
array, its Burrows-Wheeler transform goes into a wavelet matrix, and all phrases
are searched backwards at once; occurrences are located by walking to the
nearest sampled suffix position. Nothing is shuffled: documents stay where they
were read, and the phrases, in blocks of bounded size, go to them, one block at a
time in the memory of a task.

Defined results: a null or empty text has no words and no hits; a phrase table
without rows or words leaves every document clean; repeated rows give one row
each; items that repeat an id count once; a null item id counts as ''; texts of any
length are read whole, one alone making a shard where it is longer than SHARD_BYTES;
further columns of the inputs, clashing names too, are ignored by ``contamination``
and kept by ``remove``.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WORD = re.compile(rb"[0-9a-z\x80-\xff]+")
WINDOW = 10
SHARD_BYTES = 4 << 20
SAMPLE_STEP = 16
BLOCK_BYTES = 4 << 20
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
END, OTHER, FIRST = 0, 1, 2


class WaveletMatrix:
    """Rank and access over a symbol string, one bit vector a level."""

    def __init__(self, symbols: np.ndarray, top: int):
        self.n, self.levels, self.zeros = len(symbols), [], []
        self.bits = max(1, int(top).bit_length())
        now = symbols
        for level in range(self.bits - 1, -1, -1):
            bit = ((now >> level) & 1).astype(bool)
            packed = np.packbits(bit, bitorder="little")
            words = np.zeros(self.n // 64 + 1, np.uint64)
            words.view(np.uint8)[: len(packed)] = packed
            before = np.zeros(len(words) + 1, np.int64)
            np.cumsum(np.bitwise_count(words), out=before[1:])
            self.levels.append((words, before))
            self.zeros.append(self.n - int(before[-1]))
            now = np.concatenate([now[~bit], now[bit]])

    @staticmethod
    def _ones(level, at: np.ndarray) -> np.ndarray:
        words, before = level
        block = at >> 6
        mask = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return before[block] + np.bitwise_count(words[block] & mask)

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often symbol[i] stands before place at[i]."""
        low, high = np.zeros_like(at), at.copy()
        for k, level in enumerate(self.levels):
            one = ((symbol >> (self.bits - 1 - k)) & 1).astype(bool)
            a, b = self._ones(level, low), self._ones(level, high)
            low = np.where(one, self.zeros[k] + a, low - a)
            high = np.where(one, self.zeros[k] + b, high - b)
        return high - low

    def access_rank(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The symbol at each place, and how often it stands before it."""
        symbol, low, here = np.zeros_like(at), np.zeros_like(at), at.copy()
        for k, level in enumerate(self.levels):
            words, _ = level
            one = ((words[here >> 6] >> (here & 63).astype(np.uint64)) & np.uint64(1)).astype(bool)
            a, b = self._ones(level, low), self._ones(level, here)
            symbol = (symbol << 1) | one
            low = np.where(one, self.zeros[k] + a, low - a)
            here = np.where(one, self.zeros[k] + b, here - b)
        return symbol, here - low


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Suffix order by prefix doubling; after the first sort, only tied groups are sorted again."""
    n = len(symbols)
    key = np.zeros(n, np.uint64)
    width = max(1, int(symbols.max()).bit_length())
    depth = min(n, 64 // width)
    for k in range(depth):
        part = np.zeros(n, np.uint64)
        part[: n - k] = symbols[k:]
        key = (key << np.uint64(width)) | part
    order = np.argsort(key, kind="stable")
    ranked = key[order]
    new = np.ones(n, bool)
    new[1:] = ranked[1:] != ranked[:-1]
    head = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.empty(n, np.int64)
    rank[order] = head
    while True:
        tied = ~new
        tied[:-1] |= ~new[1:]
        at = np.flatnonzero(tied)
        if not len(at):
            return order
        rows = order[at]
        after = rows + depth
        second = np.where(after < n, rank[np.minimum(after, n - 1)] + 1, 0)
        first = rank[rows]
        sub = np.lexsort((second, first))
        rows, first, second = rows[sub], first[sub], second[sub]
        order[at] = rows
        fresh = np.ones(len(at), bool)
        fresh[1:] = (first[1:] != first[:-1]) | (second[1:] != second[:-1])
        new[at] = fresh
        rank[rows] = np.maximum.accumulate(np.where(fresh, at, 0))
        depth *= 2


class FMIndex:
    """Counts and locates phrases in a symbol string that ends with the unique symbol END."""

    def __init__(self, symbols: np.ndarray, top: int, step: int = SAMPLE_STEP):
        order = suffix_array(symbols)
        self.n = len(symbols)
        self.matrix = WaveletMatrix(symbols[order - 1], top)
        self.first = np.zeros(top + 2, np.int64)
        np.cumsum(np.bincount(symbols, minlength=top + 1), out=self.first[1:])
        self.sampled = order % step == 0
        self.sample_rank = np.cumsum(self.sampled) - 1
        self.positions = order[self.sampled]

    def search(self, phrases: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row ranges of right-aligned phrases, all stepped backwards together."""
        last = phrases[:, -1]
        low, high = self.first[last].copy(), self.first[last + 1].copy()
        for back in range(2, phrases.shape[1] + 1):
            alive = np.flatnonzero((high > low) & (lengths >= back))
            if not len(alive):
                break
            c = phrases[alive, -back]
            low[alive] = self.first[c] + self.matrix.rank(c, low[alive])
            high[alive] = self.first[c] + self.matrix.rank(c, high[alive])
        return low, high

    def locate(self, rows: np.ndarray) -> np.ndarray:
        out = np.full(len(rows), -1, np.int64)
        walk, steps = np.arange(len(rows)), 0
        rows = rows.copy()
        while len(walk):
            done = self.sampled[rows]
            out[walk[done]] = self.positions[self.sample_rank[rows[done]]] + steps
            walk, rows = walk[~done], rows[~done]
            if len(walk):
                symbol, before = self.matrix.access_rank(rows)
                rows = self.first[symbol] + before
                steps += 1
        return out


def phrases_of(items: list[tuple[str, str | None]], window: int) -> dict | None:
    """Vocabulary, distinct windows of the items and the items of each window, in arrays, as a payload for the tasks."""
    vocabulary: dict[bytes, int] = {}
    names: dict[str, int] = {}
    rows, lengths, owner = [], [], []
    for item, text in items:
        words = WORD.findall((text or "").encode().lower())
        if not words:
            continue
        ids = np.array([vocabulary.setdefault(w, len(vocabulary) + FIRST) for w in words], np.int32)
        if len(ids) < window:
            own = np.full((1, window), OTHER, np.int32)
            own[0, window - len(ids) :] = ids
        else:
            own = np.lib.stride_tricks.sliding_window_view(ids, window)
        rows.append(own)
        lengths.append(np.full(len(own), min(window, len(ids)), np.int32))
        owner.append(np.full(len(own), names.setdefault(item, len(names)), np.int32))
    if not rows:
        return None
    phrases, lengths, owner = np.concatenate(rows), np.concatenate(lengths), np.concatenate(owner)
    order = np.lexsort((owner, *phrases.T))  # OTHER is no word's number, so padding tells lengths apart
    phrases, lengths, owner = phrases[order], lengths[order], owner[order]
    new = np.append(True, (phrases[1:] != phrases[:-1]).any(1))
    fresh = new | np.append(True, owner[1:] != owner[:-1])
    cut = np.append(np.flatnonzero(new[fresh]), int(fresh.sum()))
    return {"vocabulary": vocabulary, "phrases": phrases[new].astype(np.int64), "lengths": lengths[new].astype(np.int64), "owners": owner[fresh], "cut": cut, "names": list(names)}


def match_shard(ids: list[np.ndarray], payload: dict) -> tuple[list[list[tuple[int, int]]], list[set[str]]]:
    """Merged word spans and item ids for each document of one shard."""
    spans: list[list[tuple[int, int]]] = [[] for _ in ids]
    items: list[set[str]] = [set() for _ in ids]
    counts = np.array([len(x) for x in ids], np.int64)
    starts = np.concatenate([[0], np.cumsum(counts + 1)])
    total = int(starts[-1])
    if total <= len(ids):
        return spans, items
    symbols = np.full(total + 1, OTHER, np.int64)
    for s, x in zip(starts, ids, strict=False):
        symbols[s : s + len(x)] = x
    keep = np.ones(total, bool)  # of each run of words that no phrase uses, one symbol stays
    keep[1:] = (symbols[1:total] != OTHER) | (symbols[: total - 1] != OTHER)
    place = np.flatnonzero(keep)
    text = np.append(symbols[place], END)
    top = int(payload["phrases"].max())
    index = FMIndex(text, top)
    low, high = index.search(payload["phrases"], payload["lengths"])
    found = np.flatnonzero(high > low)
    if not len(found):
        return spans, items
    reach = high[found] - low[found]
    which = np.repeat(found, reach)
    rows = np.arange(int(reach.sum())) - np.repeat(np.cumsum(reach) - reach, reach) + np.repeat(low[found], reach)
    at = place[index.locate(rows)]
    doc = np.searchsorted(starts, at, side="right") - 1
    end = at + payload["lengths"][which]
    order = np.lexsort((at, doc))
    for d, a, b in zip(doc[order].tolist(), (at - starts[doc])[order].tolist(), (end - starts[doc])[order].tolist(), strict=True):
        own = spans[d]
        if own and a <= own[-1][1]:
            own[-1] = (own[-1][0], max(own[-1][1], b))
        else:
            own.append((a, b))
    pairs = np.unique(np.stack([doc, which], 1), axis=0)
    owners, cut, names = payload["owners"], payload["cut"], payload["names"]
    for d, w in pairs.tolist():
        items[d].update(names[k] for k in owners[cut[w] : cut[w + 1]].tolist())
    return spans, items


def _read(block: Broadcast) -> dict:
    """A block's payload, not kept: of many blocks one at a time is in memory."""
    path = getattr(block, "_path", None)
    return block.load_from_path(path) if path and os.path.exists(path) else block.value


def _numbers(text: pa.BinaryScalar, vocabulary: dict[bytes, int]) -> np.ndarray:
    """The symbols of a text's words; the words themselves are not kept."""
    raw = text.as_py()
    words = WORD.findall(raw.lower()) if raw else ()
    return np.fromiter(map(vocabulary.get, words, repeat(OTHER)), np.int32, len(words))


def _found(counts: list[int], spans: list[list], items: list[set[str]]) -> list[pa.Array]:
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
    return [pa.array(counts, pa.int64()), pa.array([[{"start": a, "end": b} for a, b in x] for x in spans], kind), pa.array([sorted(x) for x in items], pa.list_(pa.string()))]


def _scanner(blocks: list[Broadcast], text_at: int, cut: bool = False):
    """A mapInArrow function that adds word counts, spans and items to each row, or cuts the spans out of its text where it
    finds them, in the same worker; every shard is searched for block after block."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only = blocks[0].value if len(blocks) == 1 else None
        for batch in batches:
            texts = batch.column(text_at).cast(pa.binary())
            sizes = [n or 0 for n in pc.binary_length(texts).to_pylist()]
            start = 0
            while start < batch.num_rows:
                end, size = start, 0
                while end < batch.num_rows and (end == start or size + sizes[end] <= SHARD_BYTES):
                    size += sizes[end]
                    end += 1
                spans: list[list] = [[] for _ in range(start, end)]
                items: list[set[str]] = [set() for _ in spans]
                counts = [0] * len(spans)
                for n, block in enumerate(blocks):
                    payload = only or _read(block)
                    ids = [_numbers(texts[k], payload["vocabulary"]) for k in range(start, end)]
                    counts = [len(x) for x in ids] if not n else counts
                    for k, (s, i) in enumerate(zip(*match_shard(ids, payload), strict=True)):
                        spans[k] = merged(spans[k] + s) if spans[k] and s else spans[k] or s
                        items[k] |= i
                    del ids, payload
                if not blocks:
                    counts = [len(_numbers(texts[k], {})) for k in range(start, end)]
                own = batch.slice(start, end - start)
                columns = list(own.columns)
                if not cut:
                    columns += _found(counts, spans, items)
                elif any(spans):
                    columns[text_at] = _cut(columns[text_at], spans)
                del own, spans, items, counts
                yield pa.RecordBatch.from_arrays(columns, [f"c{k}" for k in range(len(columns))])
                start = end

    return scan


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def phrase_blocks(benchmark: DataFrame, block_bytes: int, window: int = WINDOW) -> Iterator[list[tuple[str, str | None]]]:
    """The items in blocks of about ``block_bytes`` of text; each block is brought to the driver alone. A longer item goes in parts that lose no window."""
    size, longest = benchmark.agg(F.sum(F.octet_length("text")), F.max(F.octet_length("text"))).first()
    blocks = max(1, -(-(size or 0) // block_bytes))
    rows = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item"), F.col("text").alias("words"))
    if (longest or 0) > block_bytes:
        step = max(window, block_bytes // 16)
        own = F.regexp_extract_all(F.translate("words", UPPER, UPPER.lower()), F.lit(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"), F.lit(0))
        long = rows.where(F.octet_length("words") > block_bytes).select("item", own.alias("own"))
        starts = F.sequence(F.lit(0), F.greatest(F.size("own") - window, F.lit(0)), F.lit(step))
        parts = long.select("item", F.explode(F.transform(starts, lambda k: F.array_join(F.slice("own", k + 1, step + window - 1), " "))).alias("words"))
        rows = rows.where(F.coalesce(F.octet_length("words"), F.lit(0)) <= block_bytes).unionByName(parts)
    for k in range(blocks):
        part = rows if blocks == 1 else rows.where(F.pmod(F.xxhash64("item", "words"), F.lit(blocks)) == k)
        yield [(r.item, r.words) for r in part.collect()]


def _sent(benchmark: DataFrame, window: int, block_bytes: int) -> list[Broadcast]:
    """The phrases, a broadcast for each block."""
    send = benchmark.sparkSession.sparkContext.broadcast
    return [send(p) for p in (phrases_of(block, window) for block in phrase_blocks(benchmark, block_bytes, window)) if p]


def scan(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The rows of ``docs`` with __words, __spans (merged word spans, end exclusive) and __items (sorted ids)."""
    names = docs.columns
    out = docs.toDF(*[f"c{k}" for k in range(len(names))])
    sent = _sent(benchmark, window, block_bytes)
    body = [f"`{f.name}` {f.dataType.simpleString()}" for f in out.schema.fields]
    body += ["`__words` bigint", "`__spans` array<struct<start: bigint, end: bigint>>", "`__items` array<string>"]
    return out.mapInArrow(_scanner(sent, names.index("text")), ", ".join(body)).toDF(*names, "__words", "__spans", "__items")


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """Per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, spans."""
    found = scan(docs.select("doc_id", "text"), benchmark, window)
    hit = F.aggregate("__spans", F.lit(0).cast("long"), lambda total, s: total + s["end"] - s["start"])
    return found.select(
        "doc_id",
        F.col("__words").alias("n_words"),
        hit.alias("n_hit"),
        F.size("__items").cast("long").alias("n_items"),
        F.sha2(F.array_join("__items", ",").cast("binary"), 256).alias("items_sha256"),
        (hit > 0).alias("contaminated"),
        F.transform("__spans", lambda s: F.concat_ws(":", s["start"].cast("string"), s["end"].cast("string"))).alias("word_spans"),
    )


def _cut(texts: pa.Array, spans: list[list[tuple[int, int]]]) -> pa.Array:
    out = []
    for text, own in zip(texts, spans, strict=True):
        text = text.as_py()
        if own:
            raw = text.encode()
            words = [m.span() for m in WORD.finditer(raw.lower())]
            kept, at = [], 0
            for a, b in own:
                kept.append(raw[at : words[a][0]])
                at = words[b - 1][1]
            text = b"".join([*kept, raw[at:]]).decode()
        out.append(text)
    return pa.array(out, texts.type)


def remove(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """``docs`` with every merged span cut out of its text; other texts and all other columns stay as they are."""
    names = docs.columns
    numbered = docs.toDF(*[f"c{k}" for k in range(len(names))])
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in numbered.schema.fields)
    return numbered.mapInArrow(_scanner(_sent(benchmark, window, BLOCK_BYTES), names.index("text"), cut=True), kinds).toDF(*names)
