"""Token ids in flat unsigned files with 64-bit document offsets, read back through memory maps.

Format. ``part-<k>-<attempt>.ids`` holds the ids of one partition, little-endian,
16 bits each where the vocabulary allows it, else 32; ``.off`` holds n + 1 64-bit
offsets into it; ``.key`` holds the n document ids as 64-bit integers. Documents
ascend by id within and across partitions. ``manifest.json`` lists the partitions
with their base, the ids of all partitions before, a prefix sum over one row per
partition. A task writes under a name of its own attempt and renames when done,
and only names that its finished rows carry enter the manifest, so a lost
executor or a second attempt leaves the result as it is.

Defined results: null text is the empty text, one end id; a null doc_id stands
first and reads back as null; repeated rows give one document each, equal ids in
the order of their texts; an empty table gives an empty manifest; a text of any
length is encoded whole, in a batch of its own beyond PIECE_BYTES; further columns,
clashing names too, are ignored. A special token that stands in a text gets its own
id, as the tokenizers library does by default.
"""

from __future__ import annotations

import json
import os
import re
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticegraph.llm.common import pieces, reliable, shared_dir

CACHE_ENTRIES = 600_000
NULL_KEY = -(1 << 63)
#: White space before a space or line break: there the text cannot be cut into words for the cache.
UNSAFE = re.compile(r"\s[ \n]")
JOINED_WORDS = 20_000
INDEX = "part long, name string, n_docs long, n_tokens long"


def local_path(uri: str) -> str:
    """The path of a shared folder; memory maps need one that every executor mounts."""
    if uri.startswith("file:"):
        return "/" + uri[5:].lstrip("/")
    if "://" in uri:
        raise ValueError(f"memory-mapped token files need a mounted shared folder, not {uri}")
    return uri


class Encoder:
    """The tokenizer behind bounded caches of words, space-led and bare.

    Its pre-tokeniser never joins a non-space with the space or line break after
    it, so a text cut there encodes to the same ids word by word, line breaks
    being a token of their own. Where white space precedes a space or line break, or
    a special token stands in the text, the whole text goes to the tokenizer. Words not yet known are encoded many
    at a time and told apart by the token that a lead always starts.
    """

    def __init__(self, model: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(model)
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.whole = re.compile("|".join([UNSAFE.pattern, *map(re.escape, added)]))
        size = self.tokenizer.get_vocab_size()
        self.dtype = np.dtype("<u2" if size <= 1 << 16 else "<u4")
        tokens = [self.tokenizer.id_to_token(k) or "" for k in range(size)]
        self.spaced = np.array([t.startswith("\u0120") for t in tokens])
        self.breaks = self._ids("\n")
        self.led: dict[str, bytes] = {}
        self.bare: dict[str, bytes] = {}

    def _ids(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, self.dtype).tobytes()

    def _fill(self, cache: dict[str, bytes], wanted: set[str], lead: str) -> None:
        missing = [w for w in wanted if w not in cache]
        if len(cache) + len(missing) > CACHE_ENTRIES:
            known = {w: cache[w] for w in wanted if w in cache}  # the frequent ones stay
            cache.clear()
            cache.update(known)
        for k in range(0, len(missing), JOINED_WORDS):
            words = missing[k : k + JOINED_WORDS]
            ids = np.array(self.tokenizer.encode(lead + lead.join(words), add_special_tokens=False).ids, self.dtype)
            first = self.spaced[ids] if lead == " " else ids == np.frombuffer(self.breaks, self.dtype)[0]
            at = np.append(np.flatnonzero(first), len(ids)) * self.dtype.itemsize
            skip = 0 if lead == " " else self.dtype.itemsize
            if len(at) == len(words) + 1:
                raw = ids.tobytes()
                cache.update((w, raw[a + skip : b]) for w, a, b in zip(words, at[:-1].tolist(), at[1:].tolist(), strict=True))
            else:
                cache.update((w, self._ids(lead + w)[skip:]) for w in words)

    def encode(self, texts: list[str]) -> list[bytes]:
        cut = [None if self.whole.search(t) else [line.split(" ") for line in t.split("\n")] for t in texts]
        bare, led = set(), set()
        for lines in cut:
            for line in lines or ():
                bare.add(line[0])
                led.update(line[1:])
        self._fill(self.bare, bare, "\n")
        self._fill(self.led, led, " ")
        get, first = self.led.__getitem__, self.bare
        return [self._ids(t) if lines is None else self.breaks.join([first[x[0]] + b"".join(map(get, x[1:])) for x in lines]) for t, lines in zip(texts, cut, strict=True)]


@lru_cache(1)
def encoder_of(model: str) -> Encoder:
    """One encoder for all tasks of a Python worker: loaded once, its caches kept."""
    return Encoder(model)


def _writer(folder: str, model: str, end_id: int):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        name = f"part-{part:06d}-{uuid.uuid4().hex[:12]}"
        os.makedirs(folder, exist_ok=True)
        encoder = encoder_of(model)
        end = np.array([end_id], encoder.dtype).tobytes()
        total = docs = 0
        path = f"{folder}/.{name}"
        with open(path + ".ids", "wb") as ids, open(path + ".off", "wb") as offsets, open(path + ".key", "wb") as keys:
            offsets.write(np.zeros(1, "<u8").tobytes())
            for batch in batches:
                keys.write(np.array([NULL_KEY if k is None else k for k in batch.column(0).to_pylist()], "<i8").tobytes())
                texts = batch.column(1)
                sizes = pc.binary_length(texts.cast(pa.binary())).to_pylist()
                for a, b in pieces(sizes, rows=4096):
                    coded = [x + end for x in encoder.encode([t or "" for t in texts.slice(a, b - a).to_pylist()])]
                    ids.write(b"".join(coded))
                    at = np.cumsum([len(x) // encoder.dtype.itemsize for x in coded]) + total
                    offsets.write(at.astype("<u8").tobytes())
                    total, docs = int(at[-1]), docs + len(coded)
        for kind in (".ids", ".off", ".key"):
            os.replace(path + kind, f"{folder}/{name}{kind}")
        if docs:
            yield pa.RecordBatch.from_arrays([pa.array([part]), pa.array([name]), pa.array([docs]), pa.array([total])], ["part", "name", "n_docs", "n_tokens"])

    return write


def write(docs: DataFrame, model: str, end_id: int = 0, folder: str | None = None) -> str:
    """Encode ``docs`` (doc_id, text) into files below ``folder``; returns the folder. One small row per partition reaches the driver."""
    spark = docs.sparkSession
    folder = folder or f"{local_path(shared_dir(spark))}/token-files-{uuid.uuid4().hex}"
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    placed = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    index = reliable(placed.mapInArrow(_writer(folder, model, end_id), INDEX)).orderBy("part").collect()
    base, parts = 0, []
    for r in index:
        parts.append({"name": r.name, "base": base, "n_docs": r.n_docs, "n_tokens": r.n_tokens})
        base += r.n_tokens
    os.makedirs(folder, exist_ok=True)
    from tokenizers import Tokenizer

    wide = Tokenizer.from_file(model).get_vocab_size() > 1 << 16
    with open(f"{folder}/manifest.json.tmp", "w") as f:
        json.dump({"dtype": "<u4" if wide else "<u2", "n_tokens": base, "parts": parts}, f)
    os.replace(f"{folder}/manifest.json.tmp", f"{folder}/manifest.json")
    return folder


class Part:
    """One partition's files, memory-mapped."""

    def __init__(self, folder: str, name: str, dtype: str, n_docs: int, n_tokens: int):
        self.ids = np.memmap(f"{folder}/{name}.ids", dtype, "r", shape=(n_tokens,))
        self.offsets = np.memmap(f"{folder}/{name}.off", "<u8", "r", shape=(n_docs + 1,))
        self.keys = np.memmap(f"{folder}/{name}.key", "<i8", "r", shape=(n_docs,))

    def __len__(self) -> int:
        return len(self.keys)

    def __getitem__(self, k: int) -> np.ndarray:
        return self.ids[int(self.offsets[k]) : int(self.offsets[k + 1])]


def _reader(folder: str, dtype: str):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                part = Part(folder, row["name"], dtype, row["n_docs"], row["n_tokens"])
                for a in range(0, len(part), 4096):
                    b = min(len(part), a + 4096)
                    offsets = part.offsets[a : b + 1].astype(np.int64)
                    sums = [zlib.crc32(part[k].astype("<u4").tobytes()) for k in range(a, b)]
                    keys = [None if k == NULL_KEY else k for k in part.keys[a:b].tolist()]
                    yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(offsets[:-1] + row["base"]), pa.array(np.diff(offsets)), pa.array(sums, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return read


def read(spark: SparkSession, folder: str) -> DataFrame:
    """Per document, from the files: doc_id, start, n_tokens, ids_crc32."""
    with open(f"{folder}/manifest.json") as f:
        manifest = json.load(f)
    parts = manifest["parts"]
    rows = spark.createDataFrame([(p["name"], p["base"], p["n_docs"], p["n_tokens"]) for p in parts], "name string, base long, n_docs long, n_tokens long")
    if parts:
        rows = rows.repartition(len(parts))
    return rows.mapInArrow(_reader(folder, manifest["dtype"]), "doc_id long, start long, n_tokens long, ids_crc32 long")
