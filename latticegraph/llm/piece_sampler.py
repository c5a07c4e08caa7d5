"""Sampled segmentation into vocabulary pieces: forward filtering, backward sampling.

Between two pieces of a text the lattice can only be crossed where a space mark
follows another character (no piece spans that), so texts fall into short spans
whose lattices are independent. For the distinct spans of a batch, forward sums
over all segmentations are filled in between the nodes that no piece passes over,
for all such stretches at once, position by position, and for long stretches
(scripts without spaces, encoded data) in blocks side by side; then one segmentation
per occurrence is drawn backwards, again for all at once. Each draw's random number
is a hash of the row key, the occurrence and the position, and each sum is of one
text's numbers alone, so a text with the same key segments alike on any cluster.

A piece's weight falls with its rank in the vocabulary as a power law
(``sharpness``); control pieces and the unknown piece take no part; a character
outside the vocabulary goes as byte pieces, and so does a literal space mark, which
makes decoding lossless.

Defined results: null text is the empty text, without pieces; a null key counts
as ''; repeated rows segment alike; texts of any length are handled whole; an empty
table gives no rows; further columns, clashing names too, are ignored by ``encode``
and kept by ``with_pieces``.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.llm.common import pieces

MARK = "▁"
SHARPNESS = 1.0
BATCH_BYTES = 1 << 20
#: Characters whose lattices are held at once; beyond it a stretch without spaces is cut too.
GROUP = 1 << 19
#: Stretches longer than this are summed in BLOCKS blocks of BLOCK nodes, and drawn from their end by pointers.
LONG, BLOCK, BLOCKS = 512, 128, 128
#: Nodes whose shares are worked out at once.
NODES = 1 << 15
#: Cuts before each run of space marks that follows another character.
SPAN = re.compile(r" *[^ ]*")
ONE = np.uint64(1)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Vocabulary:
    """Pieces by a hash of their characters, with log weights; bytes of the fallback."""

    STEP = np.uint64(0x9E3779B97F4A7C15)

    def __init__(self, model: str, sharpness: float = SHARPNESS):
        import sentencepiece

        found = sentencepiece.SentencePieceProcessor(model_file=model)
        self.bytes = np.zeros(256, np.int64)
        texts, ids = [], []
        self.pieces: list[bytes] = [b""] * found.vocab_size()
        for k in range(found.vocab_size()):
            piece = found.id_to_piece(k)
            if found.is_byte(k):
                value = int(piece[3:5], 16)
                self.bytes[value], self.pieces[k] = k, bytes([value])
            elif not (found.is_control(k) or found.is_unknown(k) or found.is_unused(k)):
                plain = piece.replace(MARK, " ")
                if re.search(r"[^ ] ", plain):
                    raise ValueError(f"piece {piece!r} spans a cut between words")
                self.pieces[k] = plain.encode()
                texts.append(plain)
                ids.append(k)
        beside = {(ord(x) << 21) | ord(y) for t in texts for x, y in zip(t, t[1:], strict=False)}
        self.pairs = np.array(sorted(beside) or [0], np.uint64)
        rank = np.argsort(np.argsort(ids)) + 2.0
        weight = -sharpness * np.log(rank)
        self.longest = max(map(len, texts))
        self.least = float(weight.min()) - 1.0
        heads = sorted({t[:n] for t in texts for n in range(1, len(t) + 1)})  # beginnings of pieces, pieces among them
        hashes = self._hashes(heads)
        order = np.argsort(hashes)
        own = {t: (k, w) for t, k, w in zip(texts, ids, weight.tolist(), strict=True)}
        self.hashes = hashes[order]
        self.ids, self.weight = (np.array([own.get(t, (-1, 0.0))[n] for t in heads])[order] for n in (0, 1))
        if (np.diff(self.hashes) == 0).any():
            raise ValueError("two beginnings of pieces share a hash")
        # a direct table over the top bits finds a hash in one or two looks
        self.bits = 20
        self.slot = np.searchsorted(self.hashes, np.arange(1 << self.bits, dtype=np.uint64) << np.uint64(64 - self.bits)).astype(np.int32)
        self.crowd = int(np.bincount((self.hashes >> np.uint64(64 - self.bits)).astype(np.int64)).max())

    def _hashes(self, texts: list[str]) -> np.ndarray:
        lengths = np.array(list(map(len, texts)))
        chars = np.frombuffer("".join(t.ljust(self.longest) for t in texts).encode("utf-32-le"), np.uint32).reshape(len(texts), -1)
        h = np.zeros(len(texts), np.uint64)
        for n in range(self.longest):
            now = lengths > n
            h[now] = mixed(h[now] * self.STEP + chars[now, n] + ONE)
        return h

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each hash among the beginnings of pieces, or -1."""
        at = self.slot[(h >> np.uint64(64 - self.bits)).astype(np.int64)].astype(np.int64)
        out = np.full(len(h), -1, np.int64)
        last = len(self.hashes) - 1
        for k in range(self.crowd):
            here = np.minimum(at + k, last)
            hit = self.hashes[here] == h
            out[hit] = here[hit]
        return out


@lru_cache(2)
def vocabulary(model: str, sharpness: float = SHARPNESS) -> Vocabulary:
    return Vocabulary(model, sharpness)


class Lattices:
    """Edges and forward sums of many spans, laid end to end.

    Node ``n`` is the place after character ``n - 1`` of the joined spans; every span
    owns its length plus one nodes. Edges are sorted by the node they end at, with the
    running share of each among the ways to reach it, for drawing.
    """

    def __init__(self, spans: list[str], words: Vocabulary):
        lengths = np.fromiter(map(len, spans), np.int64, len(spans))
        chars = np.frombuffer("".join(spans).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        self.base = np.concatenate([[0], np.cumsum(lengths + 1)])
        owner = np.repeat(np.arange(len(spans)), lengths)
        node = np.arange(len(chars)) + owner  # node before each character
        room = np.repeat(np.cumsum(lengths), lengths) - np.arange(len(chars))
        start, end, piece, weight = [], [], [], []
        h, live = np.zeros(len(chars), np.uint64), np.arange(len(chars))
        single = np.zeros(len(chars), bool)
        for n in range(1, words.longest + 1):
            live = live[room[live] >= n]
            if not len(live):
                break
            h[live] = mixed(h[live] * words.STEP + chars[live + n - 1] + ONE)
            at = words.find(h[live])
            live, at = live[at >= 0], at[at >= 0]  # others begin no longer piece either
            hit = words.ids[at] >= 0
            if n == 1:
                hit &= chars[live] != ord(MARK)
                single[live[hit]] = True
            who = live[hit]
            start.append(node[who].astype(np.int32))
            end.append((node[who] + n).astype(np.int32))
            piece.append(words.ids[at[hit]].astype(np.int32))
            weight.append(words.weight[at[hit]])
        bare = np.flatnonzero(~single)  # characters without a piece: one edge that stands for their bytes
        start.append(node[bare].astype(np.int32))
        end.append((node[bare] + 1).astype(np.int32))
        piece.append((-1 - chars[bare].astype(np.int64)).astype(np.int32))
        weight.append(np.full(len(bare), words.least))
        del h, live, single, room, owner
        start, end, piece, weight = map(np.concatenate, (start, end, piece, weight))
        order = np.lexsort((start, end))
        self.start, self.piece, self.weight = start[order], piece[order], weight[order]
        total = int(self.base[-1])
        self.first = np.zeros(total + 1, np.int64)
        np.cumsum(np.bincount(end, minlength=total), out=self.first[1:])
        across = np.bincount(start + 1, minlength=total + 1) - np.bincount(end, minlength=total + 1)
        free = np.flatnonzero(np.cumsum(across)[:total] == 0)  # nodes that no edge passes over: sums on either side do not meet
        last = np.zeros(total, bool)
        last[self.base[1:] - 1] = True
        begins = free[:-1][~last[free[:-1]]]
        self._forward(begins, np.diff(free)[~last[free[:-1]]], total)
        self._shares(total)

    def _forward(self, begins: np.ndarray, lengths: np.ndarray, total: int) -> None:
        """Log sums over all ways to the inner nodes of each stretch between free nodes; the k-th nodes of all stretches together, long stretches in blocks."""
        self.alpha = np.zeros(total)
        for k in np.flatnonzero(lengths > LONG).tolist():
            self._blockwise(int(begins[k]), int(lengths[k]))
        short = np.flatnonzero((lengths <= LONG) & (lengths > 1))
        short = short[np.argsort(-lengths[short], kind="stable")]
        live, falling = begins[short], lengths[short]
        for k in range(1, int(falling.max(initial=0))):
            live = live[: np.searchsorted(-falling, -k, side="left")]
            nodes = live + k
            a, n = self.first[nodes], self.first[nodes + 1] - self.first[nodes]
            cut = np.cumsum(n) - n
            edges = np.repeat(a - cut, n) + np.arange(int(n.sum()))
            value = self.alpha[self.start[edges]] + self.weight[edges]
            top = np.maximum.reduceat(value, cut)
            self.alpha[nodes] = top + np.log(np.add.reduceat(np.exp(value - np.repeat(top, n)), cut))

    def _blockwise(self, begin: int, length: int) -> None:
        """The inner nodes of one long stretch. Blocks of BLOCK nodes step side by side, once for every state they can be
        entered in; the entries then pass through the blocks in turn, and a second pass fills the nodes in."""
        a, b = int(self.first[begin + 1]), int(self.first[begin + length])
        ends = np.repeat(np.arange(1, length), np.diff(self.first[begin + 1 : begin + length + 1]))
        back = ends - (self.start[a:b] - begin)
        reach = int(back.max())
        state = np.full(reach, -np.inf)  # log sums of the nodes before: the last one is the nearest
        state[-1] = 0.0
        for low in range(1, length, BLOCK * BLOCKS):
            high = min(length, low + BLOCK * BLOCKS)
            rows = -(-(high - low) // BLOCK)
            ways = np.full((rows * BLOCK, reach), -np.inf)  # of each node the weight of its edge from each distance
            x, y = np.searchsorted(ends, (low, high))
            ways[ends[x:y] - low, reach - back[x:y]] = self.weight[a + x : a + y]
            ways[high - low :, -1] = 0.0
            ways = ways.reshape(rows, BLOCK, reach)
            now = np.where(np.eye(reach, dtype=bool), 0.0, -np.inf)[None].repeat(rows, 0)
            for t in range(BLOCK):
                now = _stepped(now, ways[:, None, t])[0]
            entries = np.empty((rows, reach))
            for r in range(rows):
                entries[r] = state
                state = _logsum(now[r] + state[:, None], 0)
            held, found = entries, np.empty((rows, BLOCK))
            for t in range(BLOCK):
                held, found[:, t] = _stepped(held, ways[:, t])
            self.alpha[begin + low : begin + high] = found.reshape(-1)[: high - low]
            if high - low < rows * BLOCK:
                return

    def _shares(self, total: int) -> None:
        """Of each edge, in order, the running share among the ways to the node it ends at; sums of one node alone, so that what stands beside it does not round it."""
        self.share = np.zeros(len(self.start))
        for low in range(0, total, NODES):
            bounds = self.first[low : min(total, low + NODES) + 1]
            n = np.diff(bounds)
            a, b = int(bounds[0]), int(bounds[-1])
            at, n = bounds[:-1][n > 0] - a, n[n > 0]
            if not len(n):
                continue
            value = self.alpha[self.start[a:b]] + self.weight[a:b]
            grown = np.exp(value - np.repeat(np.maximum.reduceat(value, at), n))
            run = np.zeros(len(n))
            for j in range(int(n.max())):
                more = np.flatnonzero(n > j)
                run[more] += grown[at[more] + j]
                grown[at[more] + j] = run[more]
            share = self.share[a:b]
            np.divide(grown, np.repeat(run, n), out=share)
            share[at + n - 1] = 1.0
        del self.alpha, self.weight

    def _drawn(self, node: np.ndarray, begin, seed) -> np.ndarray:
        """The edge drawn at each node: the first whose running share exceeds the node's random number."""
        u = (mixed(seed + (node - begin).astype(np.uint64) * Vocabulary.STEP) >> np.uint64(11)).astype(np.float64) / float(1 << 53)
        low, high = self.first[node], self.first[node + 1] - 1
        while (low < high).any():
            mid = (low + high) >> 1
            right = self.share[mid] <= u
            low, high = np.where(right & (low < high), mid + 1, low), np.where(right, high, np.minimum(mid, high))
        return low

    def _chased(self, begin: int, end: int, seed: np.uint64) -> tuple[np.ndarray, np.ndarray]:
        """Pieces and places of one occurrence of a long span: drawn at all nodes at once, then followed from the end."""
        edge = np.concatenate([self._drawn(np.arange(a, min(a + NODES, end + 1)), begin, seed) for a in range(begin + 1, end + 1, NODES)])
        before = (self.start[edge] - begin).tolist()
        path, now = [], end - begin
        while now > 0:
            path.append(now - 1)
            now = before[now - 1]
        chosen = edge[np.array(path[::-1], np.int64)]
        return self.piece[chosen], self.start[chosen] - begin

    def draw(self, which: np.ndarray, seeds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each occurrence of a span a segmentation, drawn backwards: (occurrence, piece) in text order."""
        begin, now = self.base[which], self.base[which + 1] - 1
        out_who, out_piece, out_at = [], [], []
        for k in np.flatnonzero(now - begin > LONG).tolist():
            piece, at = self._chased(int(begin[k]), int(now[k]), seeds[k])
            out_who.append(np.full(len(piece), k))
            out_piece.append(piece)
            out_at.append(at)
        who = np.flatnonzero((now > begin) & (now - begin <= LONG))
        while len(who):
            edge = self._drawn(now[who], begin[who], seeds[who])
            out_who.append(who)
            out_piece.append(self.piece[edge])
            now[who] = self.start[edge]
            out_at.append(now[who] - begin[who])
            who = who[now[who] > begin[who]]
        if not out_who:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        w, p, a = map(np.concatenate, (out_who, out_piece, out_at))
        order = np.argsort(w * (int(a.max()) + 1) + a, kind="stable")
        return w[order], p[order]


def _logsum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis, keepdims=True)
    top[top == -np.inf] = 0.0
    with np.errstate(divide="ignore"):
        return np.log(np.exp(x - top).sum(axis)) + top.squeeze(axis)


def _stepped(held: np.ndarray, ways: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log sums of the nodes before, one node on, and that of the new node."""
    new = _logsum(held + ways, -1)
    return np.concatenate([held[..., 1:], new[..., None]], -1), new


def spans_of(text: str, words: Vocabulary) -> list[str]:
    """The text in stretches that no piece crosses: cut before space marks, and beyond GROUP characters where two characters stand together in no piece."""
    own = SPAN.findall(text)
    own.pop()  # the empty match at the end
    if len(text) <= GROUP or max(map(len, own)) <= GROUP:
        return own
    out = []
    for span in own:
        if len(span) > GROUP:
            c = np.frombuffer(span.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
            both = (c[:-1] << np.uint64(21)) | c[1:]
            free = np.flatnonzero(words.pairs[np.minimum(np.searchsorted(words.pairs, both), len(words.pairs) - 1)] != both) + 1
            at = 0
            while (k := np.searchsorted(free, at + GROUP)) < len(free):
                out.append(span[at : free[k]])
                at = int(free[k])
            span = span[at:]
        out.append(span)
    return out


def sample(texts: list[str], keys: list[str], words: Vocabulary) -> list[np.ndarray]:
    """Piece ids of each text."""
    known: dict[str, int] = {}
    flat: list[int] = []
    counts = np.zeros(len(texts), np.int64)
    for k, text in enumerate(texts):
        own = spans_of(text, words)
        flat += [known.setdefault(s, len(known)) for s in own]
        counts[k] = len(own)
    if not flat:
        return [np.zeros(0, np.int64)] * len(texts)
    which = np.array(flat, np.int64)
    seed = np.fromiter((xxhash.xxh3_64_intdigest(k.encode("utf-8", "surrogatepass")) for k in keys), np.uint64, len(keys))
    ordinal = np.arange(len(which)) - np.repeat(np.cumsum(counts) - counts, counts)
    seeds = mixed(np.repeat(seed, counts) + ordinal.astype(np.uint64))
    found = []
    distinct = list(known)
    for a, b in pieces(list(map(len, distinct)), rows=len(distinct), size=2 * GROUP):  # lattices of bounded size, whatever the batch
        mine = np.flatnonzero((which >= a) & (which < b))
        who, piece = Lattices(distinct[a:b], words).draw(which[mine] - a, seeds[mine])
        found.append((mine[who], piece))
    occurrence, piece = (np.concatenate(x) for x in zip(*found, strict=True))
    if len(found) > 1:
        order = np.argsort(occurrence, kind="stable")
        occurrence, piece = occurrence[order], piece[order]
    doc_of = np.repeat(np.arange(len(texts)), counts)[occurrence]
    bare = np.flatnonzero(piece < 0)
    if len(bare):  # characters go as their UTF-8 bytes
        raw = [chr(-1 - p).encode("utf-8", "surrogatepass") for p in piece[bare].tolist()]
        sizes = np.ones(len(piece), np.int64)
        sizes[bare] = [len(r) for r in raw]
        at = (np.cumsum(sizes) - sizes)[bare]
        doc_of, piece = np.repeat(doc_of, sizes), np.repeat(piece, sizes)
        spread = np.repeat(at - np.cumsum(sizes[bare]) + sizes[bare], sizes[bare]) + np.arange(int(sizes[bare].sum()))
        piece[spread] = words.bytes[np.frombuffer(b"".join(raw), np.uint8)]
    return np.split(piece, np.cumsum(np.bincount(doc_of, minlength=len(texts)))[:-1])


def decode(ids, words: Vocabulary) -> str:
    return b"".join([words.pieces[k] for k in ids]).decode("utf-8", "surrogatepass")


def _encoder(model: str, sharpness: float, digest: bool):
    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(model, sharpness)
        for batch in batches:
            keys, texts = batch.column(batch.num_columns - 2), batch.column(batch.num_columns - 1)
            for a, b in pieces(pc.binary_length(texts.cast(pa.binary())).to_pylist(), rows=4096, size=BATCH_BYTES):
                own = [t or "" for t in texts.slice(a, b - a).to_pylist()]
                ids = sample(own, keys.slice(a, b - a).to_pylist(), words)
                columns = list(batch.slice(a, b - a).columns[:-2])
                if digest:
                    columns += [pa.array([len(x) for x in ids], pa.int64()), pa.array([zlib.crc32(x.astype("<u4").tobytes()) for x in ids], pa.int64()), pa.array([decode(x, words) == t for x, t in zip(ids, own, strict=True)])]
                else:
                    at = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype(np.int32)
                    columns.append(pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(ids).astype(np.int32), pa.int32())))
                yield pa.RecordBatch.from_arrays(columns, [f"c{k}" for k in range(len(columns))])

    return encode


def _prepared(docs: DataFrame, kept: list) -> DataFrame:
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit(""))
    return docs.select(*kept, key.alias("__key"), F.col("text").alias("__text"))


def encode(docs: DataFrame, model: str, sharpness: float = SHARPNESS) -> DataFrame:
    """Per document: doc_id, n_pieces, ids_crc32 (of little-endian 32-bit ids), round_trip (decoding gave the text)."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    rows = _prepared(docs, ["doc_id"])
    return rows.mapInArrow(_encoder(model, sharpness, True), f"doc_id {kind}, n_pieces long, ids_crc32 long, round_trip boolean")


def with_pieces(docs: DataFrame, model: str, sharpness: float = SHARPNESS) -> DataFrame:
    """All columns of ``docs`` and piece_ids."""
    renamed = docs.select(*[F.col(f"`{c}`").alias(f"c{k}") for k, c in enumerate(docs.columns)], "doc_id", "text")
    kinds = ", ".join(f"c{k} {f.dataType.simpleString()}" for k, f in enumerate(docs.schema.fields))
    rows = _prepared(renamed, [f"c{k}" for k in range(len(docs.columns))])
    return rows.mapInArrow(_encoder(model, sharpness, False), f"{kinds}, piece_ids array<int>").toDF(*docs.columns, "piece_ids")


def decoded(rows: DataFrame, model: str, column: str = "piece_ids") -> DataFrame:
    """doc_id and the text that the pieces of ``column`` stand for."""

    def back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(model)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([None if x is None else decode(x, words) for x in batch.column(1).to_pylist()], pa.string())], ["doc_id", "text"])

    return rows.select("doc_id", column).mapInArrow(back, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, text string")
