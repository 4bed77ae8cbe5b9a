"""Byte-level BPE: counting by merges alone, and encoding and decoding by a two-tier lookup.

Counting (:class:`MergeCounter`): a pre-token's symbols are a linked list, its mergeable neighbours a heap; the lowest
rank is popped again and again, and the count is the initial symbols less the merges.  No identifiers are made.

Encoding (:class:`TwoTier`): a minimal perfect hash resolves pre-tokens that are vocabulary entries; the others go
through a heap over linked bytes.  Both keep what they found in a memo of bounded size.

Defined results: null text is empty and has no tokens; every text is taken whole; rows that repeat are counted each;
columns beside ``doc_id`` and ``text`` are dropped.
"""

from __future__ import annotations

import base64
import hashlib
import json
import re
from collections.abc import Callable, Iterator
from heapq import heapify, heappop, heappush
from itertools import chain
from pathlib import Path

import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame

from ecoroute.llm.common import slices

#: Fixed value: Unicode white space, which is what the tokenizers' own pattern means by it.
_SPACE = r"\t-\r\x20\x85\xa0  -     　"
#: Pre-tokens in one generation of a worker's memo.
MEMO = 1 << 18
#: Longer pre-tokens are not remembered.
MEMO_CHARS = 64


def pretoken_finder(pattern: str) -> Callable[[str], list[str]]:
    """findall of a tokenizer's pattern, with white space spelt out; texts within Latin-1 go to a faster engine."""
    inside = pattern.replace(r"[^\s", f"[^{_SPACE}").replace(r"\s", f"[{_SPACE}]").replace(r"\S", f"[^{_SPACE}]")
    anywhere = regex.compile(inside).findall
    low = [chr(c) for c in range(256)]
    letters = "".join(re.escape(c) for c in low if regex.match(r"\p{L}", c))
    digits = "".join(re.escape(c) for c in low if regex.match(r"\p{N}", c))
    spaces = _SPACE[: _SPACE.index(r"\xa0") + 4]
    narrow = re.compile(
        pattern.replace(r"[^\s\p{L}\p{N}]", f"[^{spaces}{letters}{digits}]")
        .replace(r"\p{L}", f"[{letters}]")
        .replace(r"\p{N}", f"[{digits}]")
        .replace(r"\s", f"[{spaces}]")
        .replace(r"\S", f"[^{spaces}]")
    ).findall

    def find(text: str) -> list[str]:
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return anywhere(text)
        return narrow(text)

    return find


class Memo(dict):
    """What has been worked out, in two generations of at most ``MEMO`` entries."""

    def __init__(self) -> None:
        super().__init__()
        self.older: dict = {}

    def __missing__(self, token: str):
        if (out := self.older.get(token)) is None:
            out = self.work_out(token)
        if len(token) <= MEMO_CHARS:
            if len(self) >= MEMO:
                self.older = dict(self)
                self.clear()
            self[token] = out
        return out


def _byte_letters() -> list[str]:
    """The letter of the .json files for each byte: printable bytes stand for themselves, the others follow 255."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = (chr(256 + k) for k in range(256))
    return [chr(b) if b in plain else next(others) for b in range(256)]


class MergeCounter(Memo):
    """Pre-token -> number of tokens, worked out when first asked for."""

    def __init__(self, tokenizer_json: str, pattern: str):
        super().__init__()
        data = json.loads(Path(tokenizer_json).read_text())
        merges = [m if isinstance(m, list) else m.split(" ") for m in data["model"]["merges"]]
        number = data["model"]["vocab"]
        self.width = len(number) + 1
        self.first = [number[c] for c in _byte_letters()]
        self.ranks = {number[a] * self.width + number[b]: r for r, (a, b) in enumerate(merges)}
        self.product = [number[a + b] for a, b in merges]
        special = sorted((x["content"] for x in data["added_tokens"]), key=len, reverse=True)
        self.pieces = re.compile("|".join(map(re.escape, special))).split if special else lambda text: [text]
        self.find = pretoken_finder(pattern)

    def work_out(self, token: str) -> int:
        """Initial symbols less merges.  A heap entry is rank * n + position; what has changed since is passed over."""
        rank, product, width = self.ranks.get, self.product, self.width
        part = [self.first[b] for b in token.encode()]
        left = n = len(part)
        heap = [r * n + i for i in range(n - 1) if (r := rank(part[i] * width + part[i + 1])) is not None]
        if not heap:
            return n
        heapify(heap)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        while heap:
            r, i = divmod(heappop(heap), n)
            if (a := part[i]) < 0 or (j := after[i]) == n or rank(a * width + part[j]) != r:
                continue
            a = part[i] = product[r]
            part[j] = -1
            after[i] = k = after[j]
            left -= 1
            if k < n:
                before[k] = i
                if (r := rank(a * width + part[k])) is not None:
                    heappush(heap, r * n + i)
            if (h := before[i]) >= 0 and (r := rank(part[h] * width + a)) is not None:
                heappush(heap, r * n + h)
        return left

    def count(self, text: str) -> int:
        """Tokens of a text; special strings inside it are one token each."""
        pieces = self.pieces(text)
        return len(pieces) - 1 + sum(sum(map(self.__getitem__, self.find(p))) for p in pieces)


class PerfectHash:
    """Minimal perfect hash of byte strings by hashing into buckets and displacing each bucket's keys together."""

    def __init__(self, keys: list[bytes]):
        self.n = n = len(keys)
        self.keys: list[bytes] = [b""] * n
        self.slots_of = [0] * (n // 3 + 1)
        buckets: list[list[bytes]] = [[] for _ in self.slots_of]
        for key in keys:
            buckets[xxhash.xxh3_64_intdigest(key) % len(buckets)].append(key)
        free = bytearray(b"\1") * n
        for b in sorted(range(len(buckets)), key=lambda b: -len(buckets[b])):
            own, seed = buckets[b], 1
            if len(own) < 2:
                break
            while len(set(at := [xxhash.xxh3_64_intdigest(k, seed) % n for k in own])) < len(own) or not all(free[x] for x in at):
                seed += 1
            self.slots_of[b] = seed
            for k, x in zip(own, at, strict=True):
                free[x], self.keys[x] = 0, k
        left = (i for i in range(n) if free[i])
        for b, own in enumerate(buckets):
            if len(own) == 1:
                slot = next(left)
                self.keys[slot], self.slots_of[b] = own[0], -slot - 1

    def slot(self, key: bytes) -> int:
        """The key's own number in 0..n-1, or -1 for a key that is not among them."""
        d = self.slots_of[xxhash.xxh3_64_intdigest(key) % len(self.slots_of)]
        at = -d - 1 if d < 0 else xxhash.xxh3_64_intdigest(key, d) % self.n
        return at if self.keys[at] == key else -1


class TwoTier(Memo):
    """Pre-token -> tuple of ids, worked out when first asked for."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        super().__init__()
        self.ranks = ranks
        self.hash = PerfectHash(list(ranks))
        self.ids = [ranks[k] for k in self.hash.keys]
        self.bytes_of = dict(zip(self.ids, self.hash.keys, strict=True))
        self.text_of = {i: str(i) for i in self.ids}
        self.find = pretoken_finder(pattern)

    @staticmethod
    def from_file(path: str, pattern: str) -> TwoTier:
        pairs = (line.split() for line in Path(path).read_bytes().splitlines() if line)
        return TwoTier({base64.b64decode(a): int(b) for a, b in pairs}, pattern)

    def work_out(self, token: str) -> tuple[int, ...]:
        raw = token.encode()
        at = self.hash.slot(raw)
        return (self.ids[at],) if at >= 0 else tuple(self.merged(raw))

    def merged(self, raw: bytes) -> list[int]:
        """Ids of a pre-token that is no vocabulary entry: a heap over links from each part's start to the next.
        A heap entry is (rank * n + start); it counts if the part and its neighbour still have that rank together."""
        rank, n = self.ranks.get, len(raw)
        heap = [r * n + i for i in range(n - 1) if (r := rank(raw[i : i + 2])) is not None]
        heapify(heap)
        after, before = list(range(1, n + 2)), list(range(-1, n))
        while heap:
            r, i = divmod(heappop(heap), n)
            if (j := after[i]) >= n or j < 0 or rank(raw[i : (k := after[j])]) != r:
                continue
            after[i], after[j], before[k] = k, -1, i
            if k < n and (r := rank(raw[i : after[k]])) is not None:
                heappush(heap, r * n + i)
            if (h := before[i]) >= 0 and (r := rank(raw[h:k])) is not None:
                heappush(heap, r * n + h)
        out, i = [], 0
        while i < n:
            out.append(rank(raw[i : after[i]]))
            i = after[i]
        return out

    def encode(self, text: str) -> list[int]:
        return list(chain.from_iterable(map(self.__getitem__, self.find(text))))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


_loaded: dict = {}


def _own(key: tuple, make: Callable):
    """One instance for each worker process."""
    if key not in _loaded:
        _loaded.clear()
        _loaded[key] = make()
    return _loaded[key]


def count_tokens(docs: DataFrame, tokenizer_json: str, pattern: str) -> DataFrame:
    """(doc_id, n_bytes, n_tokens) of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _own(("count", tokenizer_json), lambda: MergeCounter(tokenizer_json, pattern))
        for batch in batches:
            texts = [t.as_py() or "" for t in batch.column(1)]
            sizes = pa.array([len(t) if t.isascii() else len(t.encode()) for t in texts], pa.int64())
            counts = pa.array([own.count(t) for t in texts], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), sizes, counts], names=["doc_id", "n_bytes", "n_tokens"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_bytes long, n_tokens long")


def encode(docs: DataFrame, rank_file: str, pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids array<int>, ids_sha256, decoded_sha256): the ids, and the hash of what they decode to."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _own(("encode", rank_file), lambda: TwoTier.from_file(rank_file, pattern))
        names = ["doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256"]
        for batch in batches:
            for a, b in slices(batch.column(1)):
                part = batch.slice(a, b - a)
                rows = [own.encode(t.as_py() or "") for t in part.column(1)]
                said = [hashlib.sha256(" ".join(map(own.text_of.__getitem__, ids)).encode()).hexdigest() for ids in rows]
                back = [hashlib.sha256(own.decode(ids)).hexdigest() for ids in rows]
                columns = [part.column(0), pa.array(map(len, rows), pa.int64()), pa.array(rows, pa.list_(pa.int32())), pa.array(said), pa.array(back)]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    kind = docs.schema["doc_id"].dataType.simpleString()
    out = f"doc_id {kind}, n_tokens long, ids array<int>, ids_sha256 string, decoded_sha256 string"
    return docs.select("doc_id", "text").mapInArrow(run, out)
