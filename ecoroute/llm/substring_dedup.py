"""Substring dedup: count-min sketches say which windows may be repeated, an exact second pass groups only those.

Texts are dealt by hash into chunks.  A chunk sketches its distinct windows (in how many of its documents each starts,
up to two), and sends each shard of the hash space its cells.  A shard merges the chunks' sketches (counts stop at two)
and answers each chunk which of its cells reached two: the estimate never is too low, so no repeated window is lost.
In the second pass a chunk sends the windows estimated repeated, once each with the smallest of its own doc_ids; a
shard groups them exactly (by a 128-bit hash) and answers which of them also start in a smaller document elsewhere.

What moves besides the texts (once, for all passes) are sorted, compressed arrays.  Chunks and shards grow with the
square root of the input, so that one chunk's message to one shard keeps its size.

Defined results: null and empty texts have no words; equal doc_ids are one document, none smaller than the other;
null ids come after all others; texts shorter than a window lose nothing; texts are taken whole; other columns drop.
"""

from __future__ import annotations

import hashlib
from functools import cached_property

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ecoroute.llm.common import text_bytes, text_volume
from ecoroute.llm.packing import pack, rises, unpack

ROWS = 2
#: Cells of a sketch row for each window that a shard expects.
CELLS_EACH = 8
LEAST_CHUNK, LEAST_SHARD, MESSAGE = 2 << 20, 8 << 20, 6000
NO_ID = np.iinfo(np.int64).max
_SCHEMA = "chunk long, shard long, kind int, body binary"
_ODD = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0xD6E8FEB86659FD93), np.uint64(0xFF51AFD7ED558CCD))


class Chunk:
    """The windows of some documents, laid out one after the other in the order of (doc_id, text)."""

    def __init__(self, table: pa.Table, width: int):
        ids = [NO_ID if x is None else x for x in table.column("doc_id").to_pylist()]
        texts = table.column("text").to_pylist()
        order = sorted(range(len(ids)), key=lambda k: (ids[k], texts[k]))
        self.ids = np.array([ids[k] for k in order], np.int64)
        self.words = [texts[k].split() for k in order]
        self.sizes = np.array(list(map(len, self.words)), np.int64)
        self.ends = np.cumsum(self.sizes)
        flat = pa.array([w for ws in self.words for w in ws], pa.binary()).dictionary_encode()
        known = flat.dictionary.to_pylist()
        at = flat.indices.to_numpy(zero_copy_only=False)
        n = len(at) - width + 1
        doc_of = np.repeat(np.arange(len(order)), self.sizes)
        self.start = np.flatnonzero(doc_of[:n] == doc_of[width - 1 :]) if n > 0 else np.zeros(0, np.int64)
        self.doc = doc_of[self.start] if len(self.start) else np.zeros(0, np.int64)
        self.width = width
        self._words = known, at, n
        self.h1 = self._hashed(0)

    @cached_property
    def h2(self) -> np.ndarray:
        """The other half of each window's hash; the sketches do without it."""
        return self._hashed(1)

    def _hashed(self, seed: int) -> np.ndarray:
        known, at, n = self._words
        return self._rolled(np.array([xxhash.xxh64_intdigest(w, seed) for w in known], np.uint64), at, n, _ODD[seed])

    def _rolled(self, of_word: np.ndarray, at: np.ndarray, n: int, odd: np.uint64) -> np.ndarray:
        if not len(self.start):
            return np.zeros(0, np.uint64)
        x, h = of_word[at], np.zeros(n, np.uint64)
        for k in range(self.width):
            h = h * odd + x[k : k + n]
        h = h[self.start]
        h ^= h >> np.uint64(31)
        return (h * _ODD[3]) ^ (h >> np.uint64(29))

    def cells(self, shards: int, log_cells: int) -> tuple[np.ndarray, np.ndarray, list]:
        """Each window's place among the distinct first hashes, whether those start in two documents, and per sketch row
        (cells with shard in front, each hash's place among them)."""
        order = np.argsort(self.h1)
        h, ids = self.h1[order], self.ids[self.doc[order]]
        new = np.concatenate([[True], h[1:] != h[:-1]]) if len(h) else np.zeros(0, bool)
        rank = np.cumsum(new) - 1
        place_of = np.empty(len(h), np.int64)
        place_of[order] = rank
        u, many = h[new], np.zeros(int(new.sum()), bool)
        many[rank[1:][~new[1:] & (ids[1:] != ids[:-1])]] = True
        shard = (u % np.uint64(shards)) << np.uint64(log_cells)
        rows = [np.unique(shard | ((u * odd) >> np.uint64(64 - log_cells)), return_inverse=True) for odd in _ODD[:ROWS]]
        return place_of, many, rows

    def repeated(self, answers: dict[int, list[np.ndarray]], shards: int, log_cells: int) -> np.ndarray:
        """Windows (positions in ``start``) that the merged sketches estimate in two documents or more."""
        place_of, many, rows = self.cells(shards, log_cells)
        sure = np.ones(len(many), bool)
        for r, (cells, place) in enumerate(rows):
            owner = cells >> np.uint64(log_cells)
            full = [np.unpackbits(answers[s][r], count=int(n)) for s, n in zip(*np.unique(owner, return_counts=True), strict=True)]
            sure &= np.concatenate([np.zeros(0, np.uint8), *full]).astype(bool)[place]
        return np.flatnonzero(sure[place_of])

    def candidates(self, at: np.ndarray, shards: int) -> tuple[np.ndarray, ...]:
        """Distinct windows among those at ``at``, by (shard, h1, h2): shard, h1, h2, smallest doc_id; and each one's place."""
        h1, h2, shard = self.h1[at], self.h2[at], self.h1[at] % np.uint64(shards)
        order = np.lexsort((self.doc[at], h2, h1, shard))
        a, b, s = h1[order], h2[order], shard[order]
        new = np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])]) if len(a) else np.zeros(0, bool)
        place = np.empty(len(at), np.int64)
        place[order] = np.cumsum(new) - 1
        return s[new], a[new], b[new], self.ids[self.doc[at][order[new]]], place


def _table(rows: list[tuple]) -> pa.Table:
    kinds = (pa.int64(), pa.int64(), pa.int32(), pa.binary())
    columns = list(zip(*rows, strict=True)) or [()] * 4
    return pa.table([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["chunk", "shard", "kind", "body"])


def _sketch(table: pa.Table, width: int, shards: int, log_cells: int) -> pa.Table:
    chunk = table.column("chunk")[0].as_py()
    _, many, rows = Chunk(table, width).cells(shards, log_cells)
    parts: dict[int, list] = {}
    for cells, place in rows:
        counts = np.bincount(place, weights=1 + many, minlength=len(cells))
        owner = cells >> np.uint64(log_cells)
        for s in np.unique(owner).tolist():
            lo, hi = np.searchsorted(owner, np.array([s, s + 1], np.uint64))
            own = (cells[lo:hi] & np.uint64((1 << log_cells) - 1)).astype(np.uint32)
            parts.setdefault(s, []).extend([rises(own), np.packbits(counts[lo:hi] > 1)])
    return _table([(chunk, s, 0, pack(*arrays)) for s, arrays in parts.items()])


def _merge(table: pa.Table, log_cells: int) -> pa.Table:
    shard = table.column("shard")[0].as_py()
    sent = [unpack(b.as_py()) for b in table.column("body")]
    answers = [[] for _ in sent]
    for r in range(ROWS):
        total = np.zeros(1 << log_cells, np.uint8)
        cells = [np.cumsum(x[2 * r], dtype=np.uint32) for x in sent]
        for c, x in zip(cells, sent, strict=True):
            total[c] = np.minimum(total[c] + 1 + np.unpackbits(x[2 * r + 1], count=len(c)), 2)
        for out, c in zip(answers, cells, strict=True):
            out.append(np.packbits(total[c] > 1))
    return _table([(c.as_py(), shard, 1, pack(*a)) for c, a in zip(table.column("chunk"), answers, strict=True)])


def _answers(table: pa.Table, kind: int) -> dict[int, list[np.ndarray]]:
    rows = zip(table.column("shard").to_pylist(), table.column("kind").to_pylist(), table.column("body"), strict=True)
    return {s: unpack(b.as_py()) for s, k, b in rows if k == kind}


def _send(texts: pa.Table, told: pa.Table, width: int, shards: int, log_cells: int) -> pa.Table:
    if not len(texts) or not len(told):
        return _table([])
    own = Chunk(texts, width)
    shard, h1, h2, ids, _ = own.candidates(own.repeated(_answers(told, 1), shards, log_cells), shards)
    chunk, out = texts.column("chunk")[0].as_py(), []
    for s in np.unique(shard).tolist():
        lo, hi = np.searchsorted(shard, np.array([s, s + 1], np.uint64))
        out.append((chunk, s, 2, pack(rises(h1[lo:hi]), h2[lo:hi], ids[lo:hi])))
    return _table(out)


def _group(table: pa.Table) -> pa.Table:
    shard = table.column("shard")[0].as_py()
    sent = [unpack(b.as_py()) for b in table.column("body")]
    sizes = [len(x[0]) for x in sent]
    h1, h2, ids = (np.concatenate([(np.cumsum(x[k], dtype=np.uint64) if k == 0 else x[k]) for x in sent]) for k in range(3))
    order = np.lexsort((ids, h2, h1))
    a, b = h1[order], h2[order]
    first = np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
    smallest = ids[order][np.flatnonzero(first)][np.cumsum(first) - 1]
    over = np.empty(len(ids), bool)
    over[order] = smallest < ids[order]
    bits = np.split(over, np.cumsum(sizes)[:-1])
    return _table([(c.as_py(), shard, 3, pack(np.packbits(x))) for c, x in zip(table.column("chunk"), bits, strict=True)])


def _strip(texts: pa.Table, told: pa.Table, width: int, shards: int, log_cells: int) -> pa.Table:
    names = ["doc_id", "text", "n_words", "n_removed", "kept_sha256"]
    kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string()]
    if not len(texts):
        return pa.table([pa.array([], k) for k in kinds], names=names)
    own = Chunk(texts, width)
    gone = np.zeros(int(own.sizes.sum()) + 1, np.int64)
    if len(told):
        at = own.repeated(_answers(told, 1), shards, log_cells)
        shard, _, _, least, place = own.candidates(at, shards)
        bits = _answers(told, 3)
        full = [np.unpackbits(bits[s][0], count=int(n)) for s, n in zip(*np.unique(shard, return_counts=True), strict=True)]
        elsewhere = np.concatenate([np.zeros(0, np.uint8), *full]).astype(bool)
        hit = own.start[at[elsewhere[place] | (own.ids[own.doc[at]] > least[place])]]
        np.add.at(gone, hit, 1)
        np.add.at(gone, hit + width, -1)
    mask = np.cumsum(gone)[:-1] > 0
    out = []
    for i, words, end in zip(own.ids.tolist(), own.words, own.ends.tolist(), strict=True):
        lost = mask[end - len(words) : end]
        kept = b" ".join(w for w, x in zip(words, lost.tolist(), strict=True) if not x) if lost.any() else b" ".join(words)
        out.append((None if i == NO_ID else i, kept.decode(), len(words), int(lost.sum()), hashlib.sha256(kept).hexdigest()))
    return pa.table([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=names)


def strip_repeats(docs: DataFrame, width: int = 13) -> DataFrame:
    """(doc_id, text, n_words, n_removed, kept_sha256): each text's words but those of windows that also start in a
    document with a smaller doc_id, joined by single spaces."""
    _, size = text_volume(docs)
    step = int((MESSAGE * size) ** 0.5)
    chunks, shards = -(-size // max(LEAST_CHUNK, step)) or 1, -(-size // max(LEAST_SHARD, step)) or 1
    log_cells = max(10, (CELLS_EACH * size // (6 * shards)).bit_length())
    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_bytes().alias("text"), F.pmod(F.xxhash64("doc_id", "text"), F.lit(chunks)).alias("chunk"))
    by_chunk = dealt.groupBy("chunk")
    told = (
        by_chunk.applyInArrow(lambda t: _sketch(t, width, shards, log_cells), _SCHEMA)
        .groupBy("shard")
        .applyInArrow(lambda t: _merge(t, log_cells), _SCHEMA)
    )
    exact = (
        by_chunk.cogroup(told.groupBy("chunk"))
        .applyInArrow(lambda t, answers: _send(t, answers, width, shards, log_cells), _SCHEMA)
        .groupBy("shard")
        .applyInArrow(lambda t: _group(t), _SCHEMA)
    )
    return by_chunk.cogroup(told.unionByName(exact).groupBy("chunk")).applyInArrow(
        lambda t, answers: _strip(t, answers, width, shards, log_cells),
        "doc_id long, text string, n_words long, n_removed long, kept_sha256 string",
    )
