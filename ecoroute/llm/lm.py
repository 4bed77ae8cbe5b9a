"""Language-model scoring with an n-gram trie of order three in Elias-Fano levels.

One pass over the training texts counts words, pairs and triples, all of them.  A task counts its own part and sends each
shard its share as sorted, compressed arrays; the task of a shard adds up what all tasks sent it and writes its levels.

Levels (files in the shared folder, memory-mapped by scorers).  A word is told apart by 64 bits of hash; a pair is in the
shard of its first word (and ``FAN`` parts of its second, so that a common word's pairs are spread); a triple is in the
shard of its first two words:
* words: hashes (Elias-Fano) with exact counts; back-off weights in a file of their own;
* contexts: words that start a pair (``CONTEXT_BITS`` of hash, Elias-Fano), a monotone pointer to each one's range of pairs;
* pairs: the second word, as ``KEY_BITS`` of hash relative to its context (the context's place above them makes the whole
  level rise), quantised counts, quantised back-off weights, a monotone pointer to the range of triples;
* triples: the third word relative to its pair, and quantised smoothed probabilities.
A query finds the context's place, reads its range from the pointers, and searches the successor inside that range.

Probabilities are interpolated absolute discounting down to the add-one word distribution, each level normalised:
p(w) = (c(w) + 1) / (N + V + 1), one share being left for words never seen;
p(w | v) = (c(v, w) - D) / c(v) + weight(v) p(w) with weight(v) = D * successors(v) / c(v), and alike for (u, v).
A text's first token follows an end, and has no triple.

Defined results: null and empty texts are one end token; texts are taken whole; rows that repeat count each; no training
rows: N = V = 0 and every token has probability 1; columns beside ``doc_id`` and ``text`` are dropped.
"""

from __future__ import annotations

import os
import struct
import tempfile
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ecoroute.llm.common import cut, fresh_path, slices, text_bytes, text_volume
from ecoroute.llm.packing import EliasFano, pack, rises, spread, unpack

DISCOUNT = 0.75
#: Text bytes for each shard, and the parts over which one first word's pairs are spread.
SHARD_BYTES, FAN = 16 << 20, 8
#: Text bytes that are scored at once.
SCORED_BYTES = 2 << 20
#: Tokens that a task counts before it sends, fewer than 2 ** 21: three places in a block's words make one number.
BLOCK = 2_000_000
_PLACE = np.uint64(21)
#: Bits of a context's hash, and of a successor's, which is told apart among the successors of its own context only.
CONTEXT_BITS, KEY_BITS = 48, 28
END = np.uint64(xxhash.xxh64_intdigest(b"\n"))
_SENT = "kind int, shard int, body binary"
_HALF, _MASK = np.uint64(32), (np.uint64(1) << _PLACE) - np.uint64(1)
#: Codes of counts: exact below, powers above; of probabilities and weights: steps of a decade.
_PLAIN, _GROWTH, _STEP = 1 << 15, 1.0005, 4096


def tokens_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each token, tokens of each text): words, then an end."""
    words = [(x.as_py() or b"").lower().split() for x in column]
    sizes = np.array([len(w) + 1 for w in words], np.int64)
    flat = pa.array([w for ws in words for w in (*ws, b"\n")], pa.binary()).dictionary_encode()
    known = np.array([xxhash.xxh64_intdigest(w) for w in flat.dictionary.to_pylist()], np.uint64)
    return (known[flat.indices.to_numpy(zero_copy_only=False)] if len(flat) else np.zeros(0, np.uint64)), sizes


@dataclass
class Grams:
    """A block of tokens as places in its distinct ``words``: two tokens that stand before the block, and the block's own;
    ``first`` marks the first token of a text, whose predecessor is an end and which has no triple."""

    words: np.ndarray
    places: np.ndarray
    first: np.ndarray

    @property
    def own(self) -> np.ndarray:
        return self.places[2:]

    @property
    def pairs(self) -> np.ndarray:
        """Of each place but the first with the one before: a token's own pair stands one behind the pair it goes on from."""
        return (self.places[:-1] << _PLACE) | self.places[1:]


def blocks(h: np.ndarray, sizes: np.ndarray) -> Iterator[Grams]:
    """The tokens of whole texts, in blocks: a long text goes on in the next one, with its last two tokens before it."""
    whole = np.concatenate([[END, END], h])
    first = np.zeros(len(h), bool)
    first[np.cumsum(sizes) - sizes] = True
    for at in range(0, len(h), BLOCK):
        words, places = np.unique(whole[at : at + BLOCK + 2], return_inverse=True)
        yield Grams(words, places.astype(np.uint64), first[at : at + BLOCK])


def shard_of(words: np.ndarray, shards: int) -> np.ndarray:
    return (((words >> _HALF) * np.uint64(shards)) >> _HALF).astype(np.int64)


def pair_shard(first: np.ndarray, second: np.ndarray, shards: int) -> np.ndarray:
    part = spread(second) % np.uint64(FAN)
    return shard_of(spread(first * np.uint64(FAN) + part), shards)


def _key(words: np.ndarray) -> np.ndarray:
    return (words >> np.uint64(64 - KEY_BITS)).astype(np.uint32)


def _context(words: np.ndarray) -> np.ndarray:
    return words >> np.uint64(64 - CONTEXT_BITS)


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [()] * 3
    kinds = (pa.int32(), pa.int32(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["kind", "shard", "body"])


def _parts(owner: np.ndarray, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """(order that sorts by owner and keeps what it was inside one, where each owner's part starts)."""
    if shards <= 1 << 16:
        owner = owner.astype(np.uint16)  # sorted by digits
    return np.argsort(owner, kind="stable"), np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=shards))])


def _runs(sorted_keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distinct keys, rows of each) of sorted keys."""
    at = np.flatnonzero(np.concatenate([[True], sorted_keys[1:] != sorted_keys[:-1]])) if len(sorted_keys) else np.zeros(0, np.int64)
    return sorted_keys[at], np.diff(np.append(at, len(sorted_keys)))


def _message(grams: Grams, shards: int) -> Iterator[tuple]:
    """One row for each shard: its words and counts; its contexts and how many pairs each has; these pairs with their counts
    and how many triples each has; these triples and their counts."""
    counts = np.bincount(grams.own.astype(np.int64), minlength=len(grams.words))
    seen = np.flatnonzero(counts)
    every, goes_on = grams.pairs, np.flatnonzero(~grams.first)
    triples, triple_counts = _runs(np.sort((every[goes_on] << _PLACE) | grams.own[goes_on]))
    # the pair before a block's first token was counted by the block before, if it goes on from there
    ahead = every[:1] if len(grams.first) and not grams.first[0] else every[:0]
    pairs, pair_counts = _runs(np.sort(np.concatenate([every[1:], ahead])))
    pair_counts[np.searchsorted(pairs, ahead)] -= 1
    context, kinds = _runs(triples >> _PLACE)
    children = np.zeros(len(pairs), np.int64)
    children[np.searchsorted(pairs, context)] = kinds
    words, keys = grams.words[seen], _key(grams.words)
    left, right = (pairs >> _PLACE).astype(np.int64), (pairs & _MASK).astype(np.int64)
    pair_owner = pair_shard(grams.words[left], grams.words[right], shards)
    parts = _parts(shard_of(words, shards), shards), _parts(pair_owner, shards), _parts(np.repeat(pair_owner, children), shards)
    (w, w_at), (p, p_at), (t, t_at) = parts
    words, word_counts, left, pair_keys = words[w], counts[seen][w].astype(np.uint32), _context(grams.words)[left[p]], keys[right[p]]
    pair_counts, children = pair_counts[p].astype(np.uint32), children[p].astype(np.uint32)
    triple_keys, triple_counts = keys[(triples & _MASK).astype(np.int64)][t], triple_counts[t].astype(np.uint32)
    for s in range(shards):
        a, b, c = (slice(x[s], x[s + 1]) for x in (w_at, p_at, t_at))
        if a.stop > a.start or b.stop > b.start:
            contexts, own = _runs(left[b])
            yield 0, s, pack(
                rises(words[a]), word_counts[a], rises(contexts), own.astype(np.uint32), pair_keys[b], pair_counts[b], children[b], triple_keys[c], triple_counts[c]
            )


def _count_task(shards: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def send() -> Iterator[pa.RecordBatch]:
            h, sizes = (np.concatenate([x[k] for x in held]) for k in (0, 1))
            held.clear()
            for grams in blocks(h, sizes):
                yield _rows(list(_message(grams, shards)))

        for batch in batches:
            for a, b in slices(batch.column(0)):
                held.append(tokens_of(batch.column(0).slice(a, b - a)))
                if sum(len(h) for h, _ in held) >= BLOCK:
                    yield from send()
        if held:
            yield from send()

    return run


def _added(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct keys, their summed counts, the place of each key among them)."""
    distinct, place = np.unique(keys, return_inverse=True)
    return distinct, np.bincount(place, counts, len(distinct)).astype(np.int64), place


def store(root: str, name: str, arrays: list[np.ndarray]) -> None:
    """Write arrays one after the other, with a header of their types and sizes, under a name that appears when whole."""
    head = b"".join(struct.pack("<cQ", a.dtype.char.encode(), len(a)) for a in arrays)
    body = struct.pack("<Q", len(arrays)) + head
    body += b"\0" * (-len(body) % 64)
    parts = [body, *(x for a in arrays for x in (a.tobytes(), b"\0" * (-a.nbytes % 64)))]
    if (local := _local(root)) is not None:
        os.makedirs(local, exist_ok=True)
        with open(draft := f"{local}/{uuid.uuid4().hex}", "wb") as out:
            out.writelines(parts)
        os.replace(draft, f"{local}/{name}")
        return
    from pyarrow import fs

    system, path = fs.FileSystem.from_uri(f"{root}/{name}")
    with system.open_output_stream(path) as out:
        for x in parts:
            out.write(x)


def _local(root: str) -> str | None:
    return root.removeprefix("file://").removeprefix("file:") if root.startswith(("file:", "/")) else None


def mapped(root: str, name: str) -> list[np.ndarray]:
    """A stored file's arrays, memory-mapped; from a remote store it is first copied to an unnamed local file."""
    if (local := _local(root)) is not None:
        if not os.path.exists(f"{local}/{name}"):
            return []
        whole = np.memmap(f"{local}/{name}", np.uint8, "r")
    else:
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(f"{root}/{name}")
        if system.get_file_info(path).type == fs.FileType.NotFound:
            return []
        with tempfile.TemporaryFile() as own, system.open_input_stream(path) as there:
            while piece := there.read(1 << 20):
                own.write(piece)
            own.flush()
            whole = np.memmap(own, np.uint8, "r")
    whole = whole.view(np.ndarray)
    n = int(whole[:8].view(np.uint64)[0])
    heads = [struct.unpack_from("<cQ", whole[8 + 9 * k : 17 + 9 * k].tobytes()) for k in range(n)]
    at, out = 8 + 9 * n, []
    at += -at % 64
    for kind, size in heads:
        dtype = np.dtype(kind.decode())
        out.append(whole[at : at + size * dtype.itemsize].view(dtype))
        at += size * dtype.itemsize
        at += -at % 64
    return out


def count_codes(counts: np.ndarray) -> np.ndarray:
    power = _PLAIN + np.floor(np.log(np.maximum(counts, 1) / _PLAIN) / np.log(_GROWTH) + 0.5)
    return np.where(counts < _PLAIN, counts, np.clip(power, _PLAIN, 65535)).astype(np.uint16)


def counts_of(codes: np.ndarray) -> np.ndarray:
    return np.where(codes < _PLAIN, codes, _PLAIN * _GROWTH ** (codes - float(_PLAIN)))


def log_codes(shares: np.ndarray) -> np.ndarray:
    """Codes of numbers from 0 (exclusive) to 1."""
    return np.clip(np.round(-np.log10(shares) * _STEP), 0, 65535).astype(np.uint16)


def shares_of(codes: np.ndarray) -> np.ndarray:
    return 10.0 ** (codes / -float(_STEP))


def _ranges(starts_of: np.ndarray, n: int) -> list[np.ndarray]:
    """Monotone pointers: for each of n parents the first place of its children, and an end."""
    return EliasFano.arrays(np.searchsorted(starts_of, np.arange(n + 1)).astype(np.uint64))


def _shard_task(root: str, shards: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Adds up what one shard was sent and stores its levels; sends word shards the successors of their words here (kind 1),
        and the driver how many words and tokens it has (kind 2)."""
        sent, shard = [], None
        for batch in batches:
            for s, body in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                shard = s
                sent.append(unpack(body))
        if shard is None:
            return
        words, counts, _ = _added(np.concatenate([np.cumsum(x[0], dtype=np.uint64) for x in sent]), np.concatenate([x[1] for x in sent]))
        large = np.flatnonzero(counts >= 65535)
        store(root, f"words-{shard}", [*EliasFano.arrays(words), np.minimum(counts, 65535).astype(np.uint16), large, counts[large]])

        first = np.concatenate([np.repeat(np.cumsum(x[2], dtype=np.uint64), x[3].astype(np.int64)) for x in sent])
        contexts, place = np.unique(first, return_inverse=True)
        bits = np.uint64(KEY_BITS)
        pairs, pair_counts, at = _added((place.astype(np.uint64) << bits) | np.concatenate([x[4] for x in sent]), np.concatenate([x[5] for x in sent]))
        parent = np.repeat(at, np.concatenate([x[6] for x in sent]).astype(np.int64))
        third, triple_counts = (np.concatenate([x[k] for x in sent]) for k in (7, 8))
        del sent, first
        triples, triple_counts, _ = _added((parent.astype(np.uint64) << bits) | third, triple_counts)
        above = (triples >> bits).astype(np.int64)
        after = np.bincount(above, triple_counts, len(pairs))  # how often a pair goes on
        kinds = np.bincount(above, minlength=len(pairs))
        weight = np.where(kinds > 0, DISCOUNT * kinds / np.maximum(after, 1), 1.0)
        own = (pairs >> bits).astype(np.int64)
        store(
            root, f"grams-{shard}",
            [*EliasFano.arrays(contexts), *_ranges(own, len(contexts)),
             *EliasFano.arrays(pairs), count_codes(pair_counts), log_codes(weight), *_ranges(above, len(pairs)),
             *EliasFano.arrays(triples), log_codes((triple_counts - DISCOUNT) / after[above])],
        )
        successors = np.bincount(own, minlength=len(contexts))
        order, edges = _parts(shard_of(contexts << np.uint64(64 - CONTEXT_BITS), shards), shards)
        rows = [(2, shard, pack(np.array([len(words), counts.sum()], np.int64)))]
        for s in range(shards):
            if len(mine := order[edges[s] : edges[s + 1]]):
                rows.append((1, s, pack(rises(contexts[mine]), successors[mine])))
        yield _rows(rows)

    return run


def _weight_task(root: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Adds up the successors of one shard's words, and stores the words' back-off weights."""
        sent, shard = [], None
        for batch in batches:
            for s, body in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                shard = s
                sent.append(unpack(body))
        if shard is None:
            return
        level = Words(root, shard)
        keys, successors, _ = _added(np.concatenate([np.cumsum(x[0], dtype=np.uint64) for x in sent]), np.concatenate([x[1] for x in sent]))
        known = _context(level.keys.value(np.arange(level.keys.n)))
        place = np.searchsorted(keys, known)  # words that share the bits of a context share its successors
        weight = DISCOUNT * successors[place] / level.counts(np.arange(level.keys.n))
        store(root, f"weights-{shard}", [log_codes(np.minimum(weight, 1))])
        yield _rows([(3, shard, b"")])

    return run


@dataclass(frozen=True)
class Model:
    root: str
    shards: int
    n_words: int
    n_tokens: int


def train(docs: DataFrame) -> Model:
    """Counts all of ``docs`` in one pass and stores the levels in the shared folder."""
    spark = docs.sparkSession
    _, size = text_volume(docs)
    shards, root = max(1, -(-size // SHARD_BYTES)), fresh_path(spark, "lm")
    sent = docs.select(text_bytes().alias("text")).mapInArrow(_count_task(shards), _SENT)
    built = cut(sent.repartitionById(shards, F.col("shard")).mapInArrow(_shard_task(root, shards), _SENT), "lm-built")
    sizes = [unpack(bytes(r["body"]))[0] for r in built.where("kind = 2").select("body").collect()]
    built.where("kind = 1").repartitionById(shards, F.col("shard")).mapInArrow(_weight_task(root), _SENT).count()
    return Model(root, shards, int(sum(x[0] for x in sizes)), int(sum(x[1] for x in sizes)))


class Words:
    """A shard's words."""

    def __init__(self, root: str, shard: int):
        got = mapped(root, f"words-{shard}")
        self.keys, (self.small, self.large, self.big) = EliasFano.of(got) if got else EliasFano.of(EliasFano.arrays(np.zeros(0, np.uint64))), got[4:] or [np.zeros(0, np.int64)] * 3
        weights = mapped(root, f"weights-{shard}")
        self.weights = weights[0] if weights else None

    def counts(self, place: np.ndarray) -> np.ndarray:
        c = self.small[place].astype(np.int64)
        over = c == 65535
        c[over] = self.big[np.searchsorted(self.large, place[over])]
        return c


class Level:
    """A shard's contexts, pairs and triples."""

    def __init__(self, got: list[np.ndarray]):
        self.contexts, self.to_pairs, self.pairs = (EliasFano.of(got[k : k + 4]) for k in (0, 4, 8))
        self.counts, self.weights = got[12:14]
        self.to_triples, self.triples = EliasFano.of(got[14:18]), EliasFano.of(got[18:22])
        self.shares = got[22]

    @staticmethod
    def ranges(pointers: EliasFano, parent: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(first place, end) of each parent's successors; parents rise, and each one's range is read once."""
        own, times = _runs(parent)
        return tuple(np.repeat(pointers.value(x).astype(np.int64), times) for x in (own, own + 1))

    @staticmethod
    def below(level: EliasFano, ranges: tuple[np.ndarray, np.ndarray], parent: np.ndarray, key: np.ndarray) -> np.ndarray:
        """Place of each successor in its parent's range, -1 where there is none."""
        return level.successor(*ranges, (parent.astype(np.uint64) << np.uint64(KEY_BITS)) | key, KEY_BITS)


class Trie:
    """A worker's view of a stored model."""

    def __init__(self, model: Model):
        self.model, self.word_files, self.gram_files = model, {}, {}
        self.total = max(1, model.n_tokens + model.n_words + 1)

    def _words(self, s: int) -> Words:
        if s not in self.word_files:
            self.word_files[s] = Words(self.model.root, s)
        return self.word_files[s]

    def _grams(self, s: int) -> Level | None:
        if s not in self.gram_files:
            got = mapped(self.model.root, f"grams-{s}")
            self.gram_files[s] = Level(got) if got else None
        return self.gram_files[s]

    def _by_shard(self, owner: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        order, edges = _parts(owner, self.model.shards)
        for s in np.flatnonzero(np.diff(edges)):
            yield int(s), order[edges[s] : edges[s + 1]]

    def words(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(exact count, back-off weight) of each word hash; 0 and 1 for unknown ones."""
        counts, weights = np.zeros(len(keys), np.int64), np.ones(len(keys))
        if not self.model.n_words:
            return counts, weights
        for s, own in self._by_shard(shard_of(keys, self.model.shards)):
            level = self._words(s)
            place = level.keys.find(keys[own])
            own, place = own[place >= 0], place[place >= 0]
            if len(own):
                counts[own] = level.counts(place)
                if level.weights is not None:
                    weights[own] = shares_of(level.weights[place])
        return counts, weights

    def probability(self, grams: Grams) -> tuple[np.ndarray, np.ndarray]:
        """(count of each token's word, probability of each token after the one or two before it)."""
        own = grams.own.astype(np.int64)
        if not self.model.n_words:
            return np.zeros(len(own), np.int64), np.ones(len(own))
        counts, weights = self.words(grams.words)
        alone, keys = (counts + 1) / self.total, _key(grams.words)
        pairs, pair_of = np.unique(grams.pairs, return_inverse=True)
        left, right = (pairs >> _PLACE).astype(np.int64), (pairs & _MASK).astype(np.int64)
        seen, go_on, share = np.zeros(len(pairs)), np.ones(len(pairs)), np.zeros(len(own))
        owner = pair_shard(grams.words[left], grams.words[right], self.model.shards)
        later = np.flatnonzero(~grams.first)
        after = dict(self._by_shard(owner[pair_of[later]]))
        place, start, end = np.full(len(pairs), -1, np.int64), np.zeros(len(pairs), np.int64), np.zeros(len(pairs), np.int64)
        for s, mine in self._by_shard(owner):
            if (level := self._grams(s)) is None:
                continue
            context = level.contexts.find(_context(grams.words[left[mine]]))  # pairs rise by the hash of their first word
            mine, context = mine[context >= 0], context[context >= 0]
            found = level.below(level.pairs, level.ranges(level.to_pairs, context), context, keys[right[mine]])
            mine, found = mine[found >= 0], found[found >= 0]
            place[mine], seen[mine], go_on[mine] = found, counts_of(level.counts[found]), shares_of(level.weights[found])
            start[mine], end[mine] = level.ranges(level.to_triples, found)
            if s in after:
                tokens = later[after[s]]
                pair = pair_of[tokens]
                tokens, pair = tokens[place[pair] >= 0], pair[place[pair] >= 0]
                found = level.below(level.triples, (start[pair], end[pair]), place[pair], keys[own[tokens]])
                share[tokens[found >= 0]] = shares_of(level.shares[found[found >= 0]])
        two = np.where(seen > 0, (seen - DISCOUNT) / np.maximum(counts[left], 1), 0) + weights[left] * alone[right]
        two = two[pair_of[1:]]
        return counts[own], np.where(grams.first, two, share + go_on[pair_of[:-1]] * two)


_loaded: dict[str, Trie] = {}


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, n_tokens, n_known, base_score, score) of each text: log10 probabilities under the add-one base and the trie."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if model.root not in _loaded:
            _loaded.clear()
            _loaded[model.root] = Trie(model)
        trie = _loaded[model.root]
        for batch in batches:
            for a, b in slices(batch.column(1), SCORED_BYTES):
                h, sizes = tokens_of(batch.column(1).slice(a, b - a))
                got = [trie.probability(g) for g in blocks(h, sizes)]
                counts, p = (np.concatenate([x[k] for x in got]) for k in (0, 1))
                starts = np.cumsum(sizes) - sizes
                columns = [
                    batch.column(0).slice(a, b - a),
                    pa.array(sizes),
                    pa.array(np.add.reduceat((counts > 0).astype(np.int64), starts)),
                    pa.array(np.add.reduceat(np.log10((counts + 1) / trie.total), starts)),
                    pa.array(np.add.reduceat(np.log10(np.minimum(p, 1)), starts)),
                ]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_tokens", "n_known", "base_score", "score"])

    out = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_tokens long, n_known long, base_score double, score double"
    return docs.select("doc_id", text_bytes().alias("text")).mapInArrow(run, out)


def remainder(of: int, column: str = "doc_id") -> Column:
    """crc32 of the id's decimal text, modulo ``of``; a null id counts as ''."""
    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")), F.lit(of))
