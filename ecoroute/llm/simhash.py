"""SimHash near-dedup by a binary-trie self-join.

Fingerprints: a bit is set if it is set in over half of a text's shingle hashes.  The join finds pairs of distinct
fingerprints within a Hamming budget: two nodes of a binary trie are followed together, bits in which their paths
differ are counted, and a pair of nodes is given up when the count exceeds the budget.  The trie is the sorted array
itself (a node is a range, its children a split by one bit), and all node pairs of a level advance together.

To distribute it, a fingerprint is cut into budget + 1 blocks: two within the budget agree in one block at least, so
each block's value is a separate trie.  A value that holds more than an even share is cut again by blocks of the other
bits, and what is crowded even then is dealt into pairs of chunks: no task gets an unbounded group, no pair is lost.  Of
the links found in one task only a spanning forest leaves it, which keeps every connection without listing all pairs of a
dense group.

Defined results: null and empty texts have no shingles and the fingerprint zero, which links like any other; fewer
words than a shingle: the whole sequence is the one shingle; equal texts share a fingerprint and so a component; null
ids get a component id only through others; columns beside ``doc_id`` and ``text`` are dropped by ``link``.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ecoroute.llm.common import cut, slices
from ecoroute.llm.graph import components
from ecoroute.llm.packing import pack, rises, spread, unpack

#: Chunks are not made smaller than this many fingerprints.
LEAST_CHUNK = 512


def shingle_hashes(text: bytes, width: int, seed: int = 42) -> np.ndarray:
    """XXH64 of each shingle of ``width`` lower-cased words (A-Z), joined by single spaces."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line, h = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= width:
        return np.array([h(line, seed)], np.uint64)
    ends = list(accumulate(map(len, words), lambda a, n: a + n + 1))
    starts = [0, *(e + 1 for e in ends)]
    return np.array([h(line[a:b], seed) for a, b in zip(starts, ends[width - 1 :])], np.uint64)  # noqa: B905


def majority(hashes: np.ndarray) -> int:
    """The 64 bits that are set in over half of the hashes."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        rows = hashes[at : at + (1 << 15)].view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(rows, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = [majority(shingle_hashes((t.as_py() or "").encode(), width)) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.array(fps, np.uint64).view(np.int64))], names=["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, fp long")


def trie_pairs(values: np.ndarray, starts: np.ndarray, ends: np.ndarray, budget: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions (i, j), i < j, of values within ``budget`` bits inside each range [start, end).

    ``values``: uint64, or rows of several of them, rising inside a range.
    """
    out_i, out_j, words = [], [], values.reshape(len(values), -1)
    a0, a1 = starts.astype(np.int64), ends.astype(np.int64)
    a0, a1 = a0[a1 - a0 > 1], a1[a1 - a0 > 1]
    b0, b1, used = a0, a1, np.zeros(len(a0), np.int16)
    for bit in range(64 * words.shape[1] - 1, -2, -1):
        na, nb = a1 - a0, b1 - b0
        done = (na * nb <= 16) if bit >= 0 else np.ones(len(a0), bool)
        if done.any():  # small or finished node pairs: their leaves are compared outright
            n = (na * nb)[done]
            k = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            i, j = np.repeat(a0[done], n) + k // np.repeat(nb[done], n), np.repeat(b0[done], n) + k % np.repeat(nb[done], n)
            i, j = i[i < j], j[i < j]
            near = np.bitwise_count(words[i] ^ words[j]).sum(axis=1, dtype=np.int64) <= budget
            out_i.append(i[near])
            out_j.append(j[near])
            a0, a1, b0, b1, used = (x[~done] for x in (a0, a1, b0, b1, used))
        if not len(a0):
            break
        zeros = np.concatenate([[0], np.cumsum(((words[:, -1 - bit // 64] >> np.uint64(bit % 64)) & np.uint64(1)) == 0)])
        am, bm, own = a0 + zeros[a1] - zeros[a0], b0 + zeros[b1] - zeros[b0], a0 == b0
        kids = [(a0, am, b0, bm, used), (am, a1, bm, b1, used), (a0, am, bm, b1, used + 1)]
        other = ~own
        kids.append((am[other], a1[other], b0[other], bm[other], used[other] + 1))
        a0, a1, b0, b1, used = (np.concatenate(x) for x in zip(*kids, strict=True))
        go = (used <= budget) & (a1 > a0) & (b1 > b0) & ((a0 != b0) | (a1 - a0 > 1))
        a0, a1, b0, b1, used = (x[go] for x in (a0, a1, b0, b1, used))
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *out_i]), np.concatenate([none, *out_j])


def spanning(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """For each of n points the smallest point of its component."""
    root = np.arange(n)
    while len(i):
        low = np.minimum(root[i], root[j])
        np.minimum.at(root, root[i], low)
        np.minimum.at(root, root[j], low)
        while (root != (hop := root[root])).any():
            root = hop
        apart = root[i] != root[j]
        i, j = i[apart], j[apart]
    return root


def _by_group(batches: Iterator[pa.RecordBatch], keys: int, solve) -> Iterator[pa.RecordBatch]:
    """``solve`` on runs of whole groups of rows of longs that are sorted by their first ``keys`` columns."""
    rest = None
    for batch in batches:
        rows = np.stack([c.to_numpy() for c in batch.columns], axis=1)
        rest = rows if rest is None else np.concatenate([rest, rows])
        inside = np.flatnonzero((rest[:, :keys] != rest[-1, :keys]).any(axis=1)) if len(rest) else ()
        if len(inside):  # the last group may go on in the next batch
            yield solve(rest[: inside[-1] + 1])
            rest = rest[inside[-1] + 1 :]
    if rest is not None and len(rest):
        yield solve(rest)


def _join_task(budget: int):
    def solve(block: np.ndarray) -> pa.RecordBatch:
        edge = np.flatnonzero((block[1:, :3] != block[:-1, :3]).any(axis=1)) + 1
        starts, ends = np.concatenate([[0], edge]), np.concatenate([edge, [len(block)]])
        values = block[:, 3].copy().view(np.uint64) ^ np.uint64(1 << 63)
        root = spanning(len(block), *trie_pairs(values, starts, ends, budget))
        at = np.flatnonzero(root != np.arange(len(block)))
        return pa.RecordBatch.from_arrays([pa.array(block[root[at], 3]), pa.array(block[at, 3])], names=["a", "b"])

    return lambda batches: _by_group(batches, 3, solve)


def _dealt(rows: DataFrame, by: str, chunk: int) -> DataFrame:
    """``rows`` (with ``n``, their key's size) repeated for each pair (i, j) of their key's chunks that holds them."""
    pairs = F.expr(
        "if(c = 1, array(named_struct('i', 0L, 'j', 0L)), transform(filter(sequence(0L, c - 1), x -> x != own), "
        "x -> named_struct('i', least(x, own), 'j', greatest(x, own))))"
    )
    own = rows.withColumn("c", F.ceil(F.col("n") / chunk)).withColumn("own", F.pmod(F.xxhash64(by), "c"))
    return own.withColumn("p", F.explode(pairs)).withColumns({"i": F.col("p.i"), "j": F.col("p.j")}).drop("p", "c", "own")


def _blocks(value: Column, bits: int, blocks: int) -> list[tuple[Column, Column, int]]:
    """For each of ``blocks`` blocks of a value of ``bits`` bits: the block, the other bits closed up, and how many these are."""
    low = lambda x, n: x.bitwiseAND((1 << n) - 1) if n < 64 else x
    out = []
    for k in range(blocks):
        at, width = k * (bits // blocks), bits // blocks if k < blocks - 1 else bits - (blocks - 1) * (bits // blocks)
        below, upto = low(value, at), at + width
        above = F.shiftleft(F.shiftrightunsigned(value, upto), at) if upto < 64 else F.lit(0).cast("long")
        out.append((low(F.shiftrightunsigned(value, at), width), above.bitwiseOR(below) if at else above, bits - width))
    return out


def near_links(distinct: DataFrame, budget: int = 3, bits: int = 64) -> DataFrame:
    """Links (a, b) between distinct fingerprints ``fp`` within ``budget`` bits: a spanning forest of each task's links.

    A block value that holds more than an even share is cut again: its fingerprints agree in that block, so that two
    within the budget agree in one of budget + 1 blocks of the other bits too.  Only what stays crowded then is dealt into
    pairs of chunks.
    """
    blocks = budget + 1
    cells = [F.struct(F.lit(k).alias("k"), v.alias("v"), rest.alias("rest")) for k, (v, rest, _) in enumerate(_blocks(F.col("fp"), bits, blocks))]
    keyed = distinct.select("fp", F.explode(F.array(*cells)).alias("x")).select("fp", (F.col("x.v") * blocks + F.col("x.k")).alias("key"), "x.rest")
    sizes = cut(keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "sizes")
    rows, keys = sizes.agg(F.sum("n"), F.count(F.lit(1))).first()
    chunk = max(LEAST_CHUNK, 4 * (rows or 0) // max(1, keys))
    zero = F.lit(0).cast("long")
    calm = keyed.join(sizes.where(F.col("n") <= chunk), "key").select("key", zero.alias("i"), zero.alias("j"), "fp")
    crowded = keyed.join(sizes.where(F.col("n") > chunk).select("key"), "key")
    cells = [F.xxhash64("key", F.lit(k), v) for k, (v, _, _) in enumerate(_blocks(F.col("rest"), bits - bits // blocks, blocks))]
    again = crowded.select("fp", F.explode(F.array(*cells)).alias("key"))
    sizes = cut(again.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "sizes-again")
    tasks = calm.union(_dealt(again.join(sizes, "key"), "fp", chunk).select("key", "i", "j", "fp"))
    return tasks.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j", "fp").mapInArrow(_join_task(budget), "a long, b long")


def link(docs: DataFrame, width: int = 3, budget: int = 3) -> DataFrame:
    """(doc_id, fp, component_id): component_id is the smallest doc_id that can be reached over near fingerprints."""
    prints = cut(fingerprints(docs, width), "prints")
    distinct = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("first_id")), "distinct")
    roots = components(near_links(distinct, budget))
    member = distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    member = cut(member, "member")
    least = cut(member.groupBy("root").agg(F.min("first_id").alias("component_id")), "least")
    found = cut(member.join(least, "root").select("fp", "component_id"), "found")
    return prints.join(found, "fp").select("doc_id", "fp", "component_id")


# ---- similarity of whole texts: long fingerprints joined inside anchor buckets, candidates verified exactly ----

#: Words of a long fingerprint.
WORDS = 3
#: Bits in which texts with a Jaccard similarity of 0.8 differ at most: mean and 4.6 deviations, for any number of shingles
#: and (a bit of an even and an odd set differs more often) for fewer than ``FEW``.
MOST_APART, MOST_APART_FEW, FEW = 52, 62, 32
#: (buckets, minima in each bucket's key).  Texts of that similarity share a bucket with a chance of 1 - 0.36^8 = 0.9997;
#: those in a bucket of more than ``CROWD`` are dealt again by stricter keys, 1 - 0.59^16 = 0.9998.
LOOSE, STRICT, CROWD = (8, 2), (16, 4), 1024
#: Texts of a family that are first compared with each other, texts of a chunk when all pairs of chunks are compared, and
#: bytes of packed shingles for each of them.
FIRST_CHUNK, FULL_CHUNK, CHUNK_BYTES = 256, 2048, 4096
_MINIMA = LOOSE[0] * LOOSE[1] + STRICT[0] * STRICT[1]
_ODD = spread(np.arange(1, _MINIMA + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def long_print(distinct: np.ndarray) -> list[int]:
    """``WORDS`` signed longs: the majority bits of as many remixed hashes of the distinct shingles."""
    mixed = (distinct ^ np.uint64(0x9E3779B97F4A7C15 * k % (1 << 64)) for k in range(1, WORDS + 1))
    fps = [majority(spread(x)) for x in mixed]
    return [x - (1 << 64) if x >> 63 else x for x in fps]


def anchors(distinct: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the loose and of the strict buckets of a text: each mixes minima of its shingle hashes under fixed odd factors."""
    least = np.full(_MINIMA, np.uint64(2**64 - 1))
    for at in range(0, len(distinct), 2048):
        np.minimum(least, (distinct[at : at + 2048, None] * _ODD).min(axis=0), out=least)
    out, at = [], 0
    for salt, (n, each) in enumerate((LOOSE, STRICT)):
        key = np.arange(n, dtype=np.uint64) + np.uint64(1000 * salt)
        for column in least[at : at + n * each].reshape(n, each).T:
            key = spread(key * np.uint64(0x9E3779B97F4A7C15) + column)
        out.append(key.view(np.int64))
        at += n * each
    return out[0], out[1]


def _keys(docs: DataFrame) -> Column:
    """doc_id as a long without nulls: a null id stands behind all others, at its text's hash."""
    return F.coalesce(F.col("doc_id").cast("long"), F.xxhash64("text").bitwiseAND((1 << 62) - 1).bitwiseOR(1 << 62))


def _longs() -> list[str]:
    return [f"s{k}" for k in range(WORDS)]


def _prints(docs: DataFrame, width: int) -> DataFrame:
    """(id, size, s0.., loose, strict, shingles): distinct shingles, long fingerprint, bucket keys, and the sorted distinct
    shingle hashes (40 bits of each) in compact form."""
    names = ["id", "size", *_longs(), "loose", "strict", "shingles"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in slices(batch.column(1)):
                rows = batch.slice(a, b - a)
                hashes = [np.unique(shingle_hashes((t.as_py() or "").encode(), width)) for t in rows.column(1)]
                prints, keys = list(map(long_print, hashes)), list(map(anchors, hashes))
                longs = [pa.array([p[k] for p in prints], pa.int64()) for k in range(WORDS)]
                arrays = [pa.array([k[n] for k in keys], pa.list_(pa.int64())) for n in (0, 1)]
                bodies = pa.array([pack(rises(np.unique(h >> np.uint64(24)))) for h in hashes], pa.binary())
                size = pa.array(list(map(len, hashes)), pa.int64())
                yield pa.RecordBatch.from_arrays([rows.column(0), size, *longs, *arrays, bodies], names=names)

    longs = ", ".join(f"{n} long" for n in names[: 2 + WORDS])
    return docs.select(_keys(docs).alias("id"), "text").mapInArrow(run, f"{longs}, loose array<long>, strict array<long>, shingles binary")


def _budget(size_a: np.ndarray, size_b: np.ndarray) -> np.ndarray:
    return np.where(np.minimum(size_a, size_b) < FEW, MOST_APART_FEW, MOST_APART)


def _bucket_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """On rows (key, id, size, s0..) sorted by key, s0..: a spanning forest of the near pairs of each key."""

    def solve(block: np.ndarray) -> pa.RecordBatch:
        edge = np.flatnonzero(block[1:, 0] != block[:-1, 0]) + 1
        starts, ends = np.concatenate([[0], edge]), np.concatenate([edge, [len(block)]])
        sign = np.ascontiguousarray(block[:, 3:]).view(np.uint64) ^ np.uint64(1 << 63)
        i, j = trie_pairs(sign, starts, ends, MOST_APART_FEW)
        near = np.bitwise_count(sign[i] ^ sign[j]).sum(axis=1, dtype=np.int64) <= _budget(block[i, 2], block[j, 2])
        order = np.argsort(block[:, 1], kind="stable")
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        root = spanning(len(block), rank[i[near]], rank[j[near]])  # by id, so that tasks agree on a family's root
        at = np.flatnonzero(root != np.arange(len(block)))
        return pa.RecordBatch.from_arrays([pa.array(block[order[root[at]], 1]), pa.array(block[order[at], 1])], names=["a", "b"])

    yield from _by_group(batches, 1, solve)


def candidates(prints: DataFrame) -> DataFrame:
    """Links (a, b) of ids whose components, the families, hold every candidate pair.  A link says who may be similar and is
    not itself the pair to check.

    The texts of a bucket are joined as a trie of their fingerprints.  Those in a crowded bucket meet again in stricter
    buckets, and where these are crowded too, each links to the bucket's smallest id: no task holds a crowd, and what is
    linked too much costs time and never an answer.
    """
    wide = ["id", "size", *_longs()]
    loose = prints.select(*wide, F.explode("loose").alias("key"))
    crowd = lambda rows: cut(rows.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("least")).where(F.col("n") > CROWD), "crowds")
    crowds = crowd(loose)
    again = loose.join(crowds, "key", "left_semi").select("id").distinct()
    strict = prints.join(again, "id", "left_semi").select(*wide, F.explode("strict").alias("key"))
    tight = crowd(strict)
    stars = strict.join(tight, "key").where("id != least").select(F.col("least").alias("a"), F.col("id").alias("b"))
    tasks = loose.join(crowds, "key", "left_anti").unionByName(strict.join(tight, "key", "left_anti")).select("key", *wide)
    links = tasks.repartition("key").sortWithinPartitions("key", *_longs()).mapInArrow(_bucket_task, "a long, b long").union(stars)
    # a text has a link for each bucket at most: keep the one to its smallest neighbour, and link the other neighbours to that
    near = links.groupBy("b").agg(F.sort_array(F.collect_set("a")).alias("a"))
    edges = F.transform(F.concat(F.array("b"), F.slice("a", 2, LOOSE[0] + STRICT[0])), lambda x: F.struct(F.col("a")[0].alias("a"), x.alias("b")))
    return near.select(F.explode(edges).alias("x")).select("x.*").distinct()


def similar_forest(sign: np.ndarray, count: np.ndarray, side: np.ndarray | None, root: np.ndarray, bodies: list[bytes], similarity: float) -> list[tuple[int, int]]:
    """Of texts (rows of prints, packed shingles, known components) links that join all that similar pairs join.

    Each pair within the bits that similar texts differ in at most is checked exactly unless its texts are joined already;
    with ``side``, only pairs of different sides.
    """
    found, root = [], np.unique(root, return_inverse=True)[1]
    starts = codes = mark = None
    for x in range(len(root) - 1):
        go = root[x + 1 :] != root[x]
        if side is not None:
            go &= side[x + 1 :] != side[x]
        at = x + 1 + np.flatnonzero(go)
        if len(at):
            at = at[np.minimum(count[at], count[x]) >= similarity * np.maximum(count[at], count[x]) - 1]
            at = at[np.bitwise_count(sign[at] ^ sign[x]).sum(axis=1, dtype=np.int64) <= _budget(count[at], count[x])]
        if not len(at):
            continue
        if starts is None:
            sets = [np.cumsum(unpack(z)[0], dtype=np.uint64) for z in bodies]
            starts = np.concatenate([[0], np.cumsum([len(z) for z in sets])])
            known, codes = np.unique(np.concatenate(sets), return_inverse=True)
            mark = np.zeros(len(known), bool)
        size, own = np.diff(starts), codes[starts[x] : starts[x + 1]]
        at = at[np.minimum(size[at], size[x]) >= similarity * np.maximum(size[at], size[x])]
        mark[own] = True
        n = size[at]
        ends = np.cumsum(n)
        hits = mark[codes[np.repeat(starts[at] - (ends - n), n) + np.arange(n.sum())]]
        mark[own] = False
        upto = np.concatenate([[0], np.cumsum(hits)])
        both = upto[ends] - upto[ends - n]
        union = n + size[x] - both
        for y in at[(both >= similarity * union) & ((both > 0) | (union == 0))]:
            if root[y] != root[x]:
                found.append((x, y))
                root[root == root[y]] = root[x]
    return found


def _check_task(similarity: float):
    """On rows (family, i, j, own, root, id, size, s0.., shingles) sorted by family, i, j: links of each pair of chunks."""

    def solve(rows: pa.Table) -> pa.RecordBatch:
        longs = np.stack([c.to_numpy() for c in rows.columns[:-1]], axis=1)
        edge = np.flatnonzero((longs[1:, :3] != longs[:-1, :3]).any(axis=1)) + 1
        sign, links = np.ascontiguousarray(longs[:, 7:]).view(np.uint64), []
        for lo, hi in zip([0, *edge], [*edge, len(longs)], strict=True):
            side = longs[lo:hi, 3] if longs[lo, 1] != longs[lo, 2] else None
            bodies = rows.column(rows.num_columns - 1).slice(lo, hi - lo).to_pylist()
            links += [(longs[lo + x, 5], longs[lo + y, 5]) for x, y in similar_forest(sign[lo:hi], longs[lo:hi, 6], side, longs[lo:hi, 4], bodies, similarity)]
        a, b = np.array(links, np.int64).reshape(-1, 2).T
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = []
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([c.to_numpy() for c in batch.columns[:3]], axis=1)
            last = [c[-1].as_py() for c in rest[-1].columns[:3]] if rest else list(keys[0])
            new = np.flatnonzero((keys != keys[-1]).any(axis=1))
            cut_at = new[-1] + 1 if len(new) else 0
            if len(new) or last != list(keys[-1]):  # the last group may go on in the next batch
                done = [*rest, batch.slice(0, cut_at)]
                yield solve(pa.Table.from_batches([b for b in done if b.num_rows]))
                rest = []
            rest.append(batch.slice(cut_at))
        if rest:
            yield solve(pa.Table.from_batches(rest))

    return run


def _chunks(rows: int, n: str = "n", size: str = "bytes") -> Column:
    return F.greatest(F.ceil(F.col(n) / rows), F.ceil(F.col(size) / (rows * CHUNK_BYTES)))


def similar_links(members: DataFrame, similarity: float) -> DataFrame:
    """Links (a, b) that join what the pairs of ``similarity`` or more within each family join.

    ``members``: (family, id, size, s0.., shingles).  Families are dealt twice into small chunks and compared inside them,
    which joins large groups of near copies at linear cost.  Families of one chunk are then done.  Of the others the texts
    outside the largest component so far are compared with all texts, over pairs of larger chunks and leaving out pairs
    that are joined.  No table of pairs is stored, and no pair is left unchecked.
    """
    size = F.octet_length("shingles").cast("long")
    sizes = cut(members.groupBy("family").agg(F.count(F.lit(1)).alias("n"), F.sum(size).alias("bytes")), "families")
    names = ["family", "i", "j", "own", "root", "id", "size", *_longs(), "shingles"]

    def checked(rows: DataFrame) -> DataFrame:
        rows = rows.select(*names).repartition("family", "i", "j").sortWithinPartitions("family", "i", "j", "own", "id")
        return cut(rows.mapInArrow(_check_task(similarity), "a long, b long"), "checked")

    dealt = members.join(sizes.withColumn("c", _chunks(FIRST_CHUNK)), "family")
    dealt = dealt.withColumn("deal", F.explode(F.expr("if(c = 1, array(0L), array(0L, 1L))")))
    own = F.pmod(F.xxhash64("id", "deal"), "c") * 2 + F.col("deal")
    first = checked(dealt.withColumn("own", own).withColumns({"i": F.col("own"), "j": F.col("own"), "root": F.col("id")}))

    large = sizes.where(_chunks(FIRST_CHUNK) > 1).select("family")
    if large.isEmpty():
        return first
    roots = components(first).select(F.col("node").alias("id"), "root")
    placed = members.join(large, "family").join(roots, "id", "left").withColumn("root", F.coalesce("root", "id"))
    parts = placed.groupBy("family", "root").agg(F.count(F.lit(1)).alias("n"), F.sum(size).alias("bytes"))
    parts = parts.groupBy("family").agg(
        F.max_by("root", F.struct("n", -F.col("root"))).alias("main"), F.max("n").alias("n"), F.sum("n").alias("all_n"),
        F.max_by("bytes", F.struct("n", -F.col("root"))).alias("bytes"), F.sum("bytes").alias("all_bytes"),
    )
    parts = parts.where("all_n > n").withColumns({"rest_n": F.expr("all_n - n"), "rest_bytes": F.expr("all_bytes - bytes")})
    parts = cut(parts.select("family", "main", _chunks(FULL_CHUNK).alias("mains"), _chunks(FULL_CHUNK, "rest_n", "rest_bytes").alias("rests")), "parts")
    left = placed.join(parts, "family").withColumn("rest", F.col("root") != F.col("main"))
    hashed = F.xxhash64("id")
    left = left.withColumn("own", F.when(F.col("rest"), F.pmod(hashed, "rests")).otherwise(F.col("rests") + F.pmod(hashed, "mains")))
    left = left.withColumn("x", F.explode(F.expr("sequence(0L, rests + if(rest, mains, 0L) - 1)")))
    return first.union(checked(left.withColumns({"i": F.least("x", "own"), "j": F.greatest("x", "own")})))


def keep_first(docs: DataFrame, width: int = 5, similarity: float = 0.8) -> DataFrame:
    """Rows of ``docs``, columns unchanged, but of each group of similar texts only the one with the smallest doc_id.

    Groups are connected by pairs whose distinct shingles of ``width`` words have a Jaccard similarity of ``similarity``
    or more (checked exactly); texts without words are similar to each other only.
    """
    prints = cut(_prints(docs, width), "prints")
    held = ["size", "loose", "strict"]
    groups = prints.groupBy(*_longs()).agg(F.min(F.struct("id", *held)).alias("x")).select("x.*", *_longs())
    groups = cut(groups, "groups")
    families = components(candidates(groups)).select(F.col("node").alias("id"), F.col("root").alias("family"))
    sets = prints.join(families, "id").groupBy("id", "family").agg(*[F.first(c).alias(c) for c in ["size", *_longs(), "shingles"]])
    later = components(similar_links(cut(sets, "sets"), similarity)).where("node != root").select(F.col("node").alias("id"))
    first = groups.select("id").join(later, "id", "left_anti")
    names = [f"`{c}`" for c in docs.columns]
    keyed = docs.withColumn("_sh_id", _keys(docs))
    kept = keyed.join(first.select(F.col("id").alias("_sh_id")), "_sh_id", "left_semi")
    return kept.groupBy("_sh_id").agg(F.first(F.struct(*names)).alias("_sh_row")).select("_sh_row.*")
