"""Arrays of whole numbers in compact forms: compressed byte planes, and Elias-Fano sequences with successor search."""

from __future__ import annotations

import struct

import numpy as np
import zstandard

U1 = np.uint64(1)


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays as compressed byte planes; a rising uint64 array should come as its differences."""
    out = []
    for a in arrays:
        planes = a.view(np.uint8).reshape(len(a), -1).T.tobytes() if len(a) else b""
        body = zstandard.compress(planes, 1)
        out.append(struct.pack("<cQQ", a.dtype.char.encode(), len(a), len(body)) + body)
    return b"".join(out)


def unpack(body: bytes) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(body):
        kind, n, size = struct.unpack_from("<cQQ", body, at)
        at += 17
        dtype = np.dtype(kind.decode())
        planes = np.frombuffer(zstandard.decompress(body[at : at + size]) if n else b"", np.uint8)
        out.append(np.ascontiguousarray(planes.reshape(dtype.itemsize, n).T).view(dtype).reshape(n))
        at += size
    return out


def spread(x: np.ndarray) -> np.ndarray:
    """A one-to-one mix of all bits."""
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def rises(a: np.ndarray) -> np.ndarray:
    """Differences of a rising array, from 0."""
    return np.diff(a, prepend=a.dtype.type(0))


#: Bit place of the k-th one (from 1) of each byte: nine entries for a byte.
_NTH = np.zeros((256, 9), np.uint8)
for _byte in range(256):
    _NTH[_byte, 1 : 1 + _byte.bit_count()] = [k for k in range(8) if _byte >> k & 1]
_NTH = _NTH.ravel()
#: Rounds of a search that guess the place from the keys; later ones halve the range.
GUESSES = 8


class EliasFano:
    """Rising 64-bit numbers, equal ones allowed: high parts as a bit vector (a zero ends each value of the high part, a one
    stands for each number), low parts packed.  ``value`` reads a place; ``find`` gives a number's place, where the zeros'
    ranks bound its range; ``successor`` searches ranges that the caller knows."""

    def __init__(self, n: int, low_bits: int, upper: np.ndarray, lower: np.ndarray, ones: np.ndarray):
        self.n, self.low_bits, self.lower, self.ones = n, low_bits, lower, ones
        self.rows = upper.view(np.uint32)  # one for each rank in ``ones``
        self._zeros: np.ndarray | None = None

    @property
    def zeros(self) -> np.ndarray:
        """Zeros before each row; held only for levels that ``find`` is asked of."""
        if self._zeros is None:
            self._zeros = 32 * np.arange(len(self.ones)) - self.ones
        return self._zeros

    @staticmethod
    def arrays(values: np.ndarray) -> list[np.ndarray]:
        """[(n, low bits), upper words, lower words, ones before each 32 bits of the upper] of rising uint64 numbers."""
        n, most = len(values), int(values[-1]) if len(values) else 0
        low = max(0, most.bit_length() - max(1, n.bit_length()))
        high = (values >> np.uint64(low)).astype(np.int64)
        bits = np.zeros(-(-(n + (most >> low) + 2) // 64) * 64, np.uint8)
        bits[high + np.arange(n)] = 1
        upper = np.packbits(bits, bitorder="little").view(np.uint64)
        lower = np.zeros(n * low // 64 + 2, np.uint64)
        if low:
            at = np.arange(n, dtype=np.uint64) * np.uint64(low)
            word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
            part = values & ((U1 << np.uint64(low)) - U1)
            np.bitwise_or.at(lower, word, part << shift)
            over = shift + np.uint64(low) > 64
            np.bitwise_or.at(lower, word[over] + 1, part[over] >> (np.uint64(64) - shift[over]))
        ranks = np.concatenate([[0], np.cumsum(np.bitwise_count(upper.view(np.uint32)), dtype=np.int64)])
        return [np.array([n, low], np.int64), upper, lower, ranks.astype(np.uint32 if n < 1 << 32 else np.int64)]

    @staticmethod
    def of(arrays: list[np.ndarray]) -> EliasFano:
        return EliasFano(int(arrays[0][0]), int(arrays[0][1]), *arrays[1:4])

    def low_of(self, i: np.ndarray) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(len(i), np.uint64)
        low = np.uint64(self.low_bits)
        at = i.astype(np.uint64) * low
        word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
        first = self.lower[word] >> shift
        more = np.where(shift > 0, self.lower[word + 1] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
        return (first | more) & ((U1 << low) - U1)

    @staticmethod
    def _nth(rows: np.ndarray, k: np.ndarray) -> np.ndarray:
        """Bit place of the k-th one (from 1) of each 32 bits."""
        upto = np.bitwise_count(rows.view(np.uint8)).view(np.uint32) * np.uint32(0x01010101)  # byte j: ones up to it
        ends = upto.view(np.uint8).reshape(-1, 4)
        shift = ((ends[:, 0] < k).astype(np.uint32) + (ends[:, 1] < k) + (ends[:, 2] < k)) << np.uint32(3)
        before = ((upto << np.uint32(8)) >> shift) & np.uint32(255)
        byte = (rows >> shift) & np.uint32(255)
        return shift + _NTH[byte * 9 + (k - before)].astype(np.int64)

    def after_zeros(self, k: np.ndarray) -> np.ndarray:
        """Bit position just after the k-th zero (0 for k = 0)."""
        row = np.maximum(np.searchsorted(self.zeros, k, side="left") - 1, 0)
        return np.where(k > 0, row * 32 + self._nth(~self.rows[row], np.maximum(k - self.zeros[row], 1)) + 1, 0)

    def value(self, i: np.ndarray) -> np.ndarray:
        """The number at each place."""
        row = np.searchsorted(self.ones, i.astype(self.ones.dtype), side="right") - 1
        high = row * 32 + self._nth(self.rows[row], i + 1 - self.ones[row].astype(np.int64)) - i
        return (high.astype(np.uint64) << np.uint64(self.low_bits)) | self.low_of(i)

    def find(self, values: np.ndarray) -> np.ndarray:
        """Place of each value, -1 where it is absent (numbers must be distinct)."""
        out = np.full(len(values), -1, np.int64)
        high = (values >> np.uint64(self.low_bits)).astype(np.int64)
        known = np.flatnonzero(high < self.zeros[-1]) if self.n else np.zeros(0, np.int64)
        high, want = high[known], values[known] & ((U1 << np.uint64(self.low_bits)) - U1)
        lo, hi = self.after_zeros(high) - high, self.after_zeros(high + 1) - high - 1
        live = np.flatnonzero(lo < hi)
        while len(live):
            mid = (lo[live] + hi[live]) >> 1
            low = self.low_of(mid)
            out[known[live[low == want[live]]]] = mid[low == want[live]]
            less = low < want[live]
            lo[live] = np.where(less, mid + 1, lo[live])
            hi[live] = np.where(less, hi[live], mid)
            live = live[lo[live] < hi[live]]
        return out

    def successor(self, lo: np.ndarray, hi: np.ndarray, want: np.ndarray, bits: int = 64) -> np.ndarray:
        """Place of each wanted number inside [lo, hi), -1 where it is absent.  The numbers of a range share all but their
        last ``bits``, which are hashes: a place is guessed between the nearest numbers known on both sides."""
        out = np.full(len(want), -1, np.int64)
        live = np.flatnonzero(lo < hi)
        lo, hi, want = lo[live], hi[live], want[live]
        rest = np.uint64((1 << bits) - 1)
        below, above = want & ~rest, want | rest
        rounds = 0
        while len(live):
            if rounds < GUESSES:
                share = (want - below) / np.maximum(above - below, U1).astype(np.float64)
                mid = np.minimum(lo + (share * (hi - lo)).astype(np.int64), hi - 1)
            else:
                mid = (lo + hi) >> 1
            rounds += 1
            got = self.value(mid)
            hit, less = got == want, got < want
            out[live[hit]] = mid[hit]
            lo, below = np.where(less, mid + 1, lo), np.where(less, got, below)
            hi, above = np.where(less, hi, mid), np.where(less, above, got)
            on = np.flatnonzero((lo < hi) & ~hit)
            live, lo, hi, want, below, above = (x[on] for x in (live, lo, hi, want, below, above))
        return out
