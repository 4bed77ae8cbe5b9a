"""Benchmark decontamination with a broadcast hash set of normalised test n-grams.

The items' windows are broadcast in blocks of bounded size (``MAX_INDEX_BYTES`` of item text; a benchmark beyond it is
scanned block after block, in one chain of stages), training windows are looked up, and hits are verified as words.

Defined results: null or empty texts and items have no words; an item shorter than the window is one window of its own
length; null item ids read as ''; repeated items each count; any text length; columns beside ``text`` pass through.
Results are prefixed with ``_dc_``.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

MAX_INDEX_BYTES = 16 << 20
#: Upper case becomes lower case, and all ASCII but letters and digits separates words.
_NORMAL = bytes(b + 32 if 65 <= b <= 90 else 32 if b < 48 or 58 <= b <= 96 or 123 <= b <= 127 else b for b in range(256))
_WORD = re.compile(rb"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")
_BASE = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: bytes) -> list[bytes]:
    return text.translate(_NORMAL).split()


class ItemIndex:
    """Windows of some items: word numbers, window hashes by length, and exact windows with their items."""

    def __init__(self, items: list[tuple[str, bytes]], window: int):
        self.vocab: dict[bytes, int] = {}
        self.exact: dict[int, dict[tuple, set]] = defaultdict(lambda: defaultdict(set))
        for item, text in items:
            ids = tuple(self.vocab.setdefault(w, len(self.vocab) + 1) for w in words_of(text))
            for i in range(max(1, len(ids) - window + 1) if ids else 0):
                own = ids[i : i + window]
                self.exact[len(own)][own].add(item)
        self.exact = {n: dict(d) for n, d in self.exact.items()}
        self.hashes = {n: np.unique(self._hash(np.array(list(d), dtype=np.uint64))) for n, d in self.exact.items()}

    @staticmethod
    def _hash(rows: np.ndarray) -> np.ndarray:
        out = np.zeros(len(rows), np.uint64)
        for k in range(rows.shape[1]):
            out = (out + rows[:, k]) * _BASE
            out ^= out >> np.uint64(29)
        return out

    def find(self, ids: np.ndarray) -> list[tuple[int, int, set]]:
        """(start, length, items) of each window; ``ids`` has 0 for words of no item."""
        found = []
        unknown = np.concatenate([[0], np.cumsum(ids == 0)])
        for n, hashes in self.hashes.items():
            if len(ids) < n:
                continue
            at = np.flatnonzero(unknown[n:] == unknown[:-n])
            if not len(at):
                continue
            rows = ids[at[:, None] + np.arange(n)]
            h = self._hash(rows.astype(np.uint64))
            hit = hashes[np.minimum(np.searchsorted(hashes, h), len(hashes) - 1)] == h
            for i, row in zip(at[hit].tolist(), rows[hit].tolist(), strict=True):
                if (items := self.exact[n].get(tuple(row))) is not None:
                    found.append((i, n, items))
        return found


def cut_spans(text: bytes, hit: np.ndarray) -> bytes:
    """The text without the runs of hit words and what stands inside a run."""
    out, last, open_at, end = [], 0, None, 0
    for k, m in enumerate(_WORD.finditer(text)):
        if hit[k]:
            open_at = m.start() if open_at is None else open_at
            end = m.end()
        elif open_at is not None:
            out.append(text[last:open_at])
            last, open_at = end, None
    if open_at is not None:
        out.append(text[last:open_at])
        last = end
    return b"".join([*out, text[last:]])


def blocks_of(benchmark: DataFrame, window: int, max_bytes: int = MAX_INDEX_BYTES) -> Iterator[ItemIndex]:
    """The benchmark as indexes of at most ``max_bytes`` of text each (an item longer than that is a block of its own)."""
    block, size = [], 0
    chosen = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")), F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    for item, text in chosen.toLocalIterator():
        if block and size + len(text) > max_bytes:
            yield ItemIndex(block, window)
            block, size = [], 0
        block.append((item, bytes(text)))
        size += len(text)
    yield ItemIndex(block, window)


def _scan_block(docs: DataFrame, index: Broadcast, out: T.StructType, rewrite: bool) -> DataFrame:
    names = docs.columns

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = index.value
        get = own.vocab.get
        for batch in batches:
            counts, n_hit, hits, items, texts = [], [], [], [], []
            held = dict(zip(batch.schema.names, batch.columns, strict=True))
            before = held["_dc_hits"]
            for k, text in enumerate(held["text"]):
                words = words_of(raw := (text.as_py() or "").encode())
                ids = np.fromiter(map(get, words, repeat(0)), np.int64, len(words))
                mask = np.zeros(len(words), bool)
                if (old := before[k].as_py()) is not None:
                    mask = np.unpackbits(np.frombuffer(old, np.uint8), count=len(words)).astype(bool)
                seen = set(held["_dc_items"][k].as_py() or ())
                for at, n, who in own.find(ids):
                    mask[at : at + n] = True
                    seen |= who
                counts.append(len(words))
                n_hit.append(int(mask.sum()))
                hits.append(np.packbits(mask).tobytes() if mask.any() else None)
                items.append(sorted(seen))
                if rewrite:
                    texts.append(cut_spans(raw, mask).decode() if mask.any() else text.as_py())
            if rewrite:
                held["text"] = pa.array(texts, held["text"].type)
            held |= {"_dc_words": pa.array(counts, pa.int64()), "_dc_n_hit": pa.array(n_hit, pa.int64()), "_dc_hits": pa.array(hits, pa.binary()), "_dc_items": pa.array(items, pa.list_(pa.string()))}
            yield pa.RecordBatch.from_arrays([held[n] for n in names], names=names)

    return docs.mapInArrow(scan, out)


def scan(docs: DataFrame, benchmark: DataFrame, window: int = 10, rewrite: bool = False) -> DataFrame:
    """``docs`` with ``_dc_words`` and ``_dc_n_hit`` (counts), ``_dc_hits`` (bits of hit words, null: none) and ``_dc_items`` (sorted ids);
    ``rewrite``: hit words are cut out of ``text``."""
    df = docs.withColumns(
        {
            "_dc_words": F.lit(0).cast("long"),
            "_dc_n_hit": F.lit(0).cast("long"),
            "_dc_hits": F.lit(None).cast("binary"),
            "_dc_items": F.lit(None).cast("array<string>"),
        }
    )
    out = T.StructType([T.StructField(f.name, f.dataType, True) for f in df.schema])
    ahead = None
    for index in blocks_of(benchmark, window):
        if ahead is not None:
            df = _scan_block(df, ahead, out, False)
        ahead = docs.sparkSession.sparkContext.broadcast(index)
    return _scan_block(df, ahead, out, rewrite)


def remove_spans(docs: DataFrame, benchmark: DataFrame, window: int = 10) -> DataFrame:
    """``docs`` with the hit words, and what stands between hit neighbours, cut out of ``text``; all else as it was."""
    return scan(docs, benchmark, window, rewrite=True).drop("_dc_words", "_dc_n_hit", "_dc_hits", "_dc_items")
