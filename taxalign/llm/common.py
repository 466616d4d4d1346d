"""Shared parts of the text operators: blocks of bytes, word and window hashes, groups of rows.

Texts are handled as UTF-8 bytes of an Arrow buffer, block by block, so the memory of a
task follows the block, not the batch. Hashes join two polynomials of different kinds, one
modulo 2**64 and one modulo the prime 2**31 - 1: texts made to collide in the first (as the
parity sequence and its complement do for every base) differ in the second.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text handled at once by one task; a longer text is a block of its own.
BLOCK = 1 << 20

_BASE = 0x9E3779B97F4A7C15 | 1
_INV = pow(_BASE, -1, 1 << 64)
_TABLE = np.random.default_rng(20_101).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS: dict[int, np.ndarray] = {}
_PRIME = np.uint64((1 << 31) - 1)
_LOW = np.uint64((1 << 32) - 1)
_FIELD = 1_234_567_891 % int(_PRIME)
_UNFIELD = pow(_FIELD, -1, int(_PRIME))
#: Powers kept for the next block; those of longer texts are made anew.
HELD = 2 << 20


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 16), base, np.uint64)
        have[0] = 1
        have = np.cumprod(have, dtype=np.uint64)
        if n <= HELD:
            _POWERS[base] = have
    return have[:n]


def _folded(x: np.ndarray) -> np.ndarray:
    """A number under 2**31 + 1 that equals x modulo the prime, for x under 2**63."""
    for _ in range(2):
        high = x >> np.uint64(31)
        x = x & _PRIME
        x += high
    return x


def field_powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo the prime, each doubling made from the last."""
    have = _POWERS.get(-base)
    if have is None or len(have) < n:
        have, size = np.ones(max(n, 1 << 16), np.uint64), 1
        while size < len(have):
            take = min(size, len(have) - size)
            have[size : size + take] = _folded(have[:take] * np.uint64(pow(base, size, int(_PRIME))))
            size += take
        if n <= HELD:
            _POWERS[-base] = have
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """Finisher that spreads every input bit over the 64 output bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Sums:
    """Running polynomial sums of both kinds, one longer than the values."""

    def __init__(self, values: np.ndarray):
        n = len(values)
        self.ring = np.zeros(n + 1, np.uint64)
        np.cumsum(values * powers(_BASE, n), dtype=np.uint64, out=self.ring[1:])
        self.field = np.zeros(n + 1, np.uint64)
        small = _folded((values ^ (values >> np.uint64(32))) & _LOW)
        np.cumsum(_folded(small * field_powers(_FIELD, n)), dtype=np.uint64, out=self.field[1:])

    def __len__(self) -> int:
        return len(self.ring)


def prefix(values: np.ndarray) -> Sums:
    return Sums(values)


def ring_ranges(sums: Sums, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of values[start:end] by the first polynomial alone: for routing, where a collision is harmless."""
    return mix((sums.ring[end] - sums.ring[start]) * powers(_INV, len(sums))[start] + (end - start).astype(np.uint64))


def ranges(sums: Sums, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of values[start:end] for every pair, equal for equal contents at any place."""
    ring = (sums.ring[end] - sums.ring[start]) * powers(_INV, len(sums))[start]
    field = _folded(_folded(sums.field[end] - sums.field[start]) * field_powers(_UNFIELD, len(sums))[start])
    field[field >= _PRIME] -= _PRIME
    return mix(ring + mix(field + ((end - start).astype(np.uint64) << np.uint64(31))))


def byte_values(data: np.ndarray) -> np.ndarray:
    return _TABLE[data]


def large_text(column: pa.Array | pa.ChunkedArray) -> pa.Array:
    """The column as non-null large strings."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    return column.fill_null("") if column.null_count else column


def blocks(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = BLOCK):
    """(slice of the batch, bytes of its texts, n+1 offsets); null texts are empty."""
    for batch in batches:
        if not batch.num_rows:
            continue
        texts = large_text(batch.column(batch.schema.get_field_index(column)))
        off = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
        raw = texts.buffers()[2]
        data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
        at = 0
        while at < len(texts):
            to = max(at + 1, int(np.searchsorted(off, off[at] + limit, "right")) - 1)
            yield batch.slice(at, to - at), data[off[at] : off[to]], off[at : to + 1] - off[at]
            at = to


def lookup_table(keep: Callable[[int], bool], lower: bool) -> np.ndarray:
    """Byte to byte: 0 outside words, A-Z lowered where asked."""
    return np.array([(b + 32 if lower and 65 <= b <= 90 else b) if keep(b) else 0 for b in range(256)], np.uint8)


#: Letters and digits; every byte of a character beyond ASCII counts as a letter.
ALNUM = lookup_table(lambda b: 48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122 or b >= 128, True)
#: All but white space, as written.
SOLID = lookup_table(lambda b: b != 32 and not 9 <= b <= 13 and b != 0, False)
SOLID_LOWER = lookup_table(lambda b: b != 32 and not 9 <= b <= 13 and b != 0, True)


#: Bytes of a block hashed at once: sums of both kinds take more than fifty times the bytes they are of.
HASHED = 256 << 10


def _word_hashes(low: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """:func:`ranges` of the bytes of ascending words, piece by piece: a hash does not depend on its place."""
    out = np.empty(len(start), np.uint64)
    k = 0
    while k < len(start):
        at = start[k]
        to = max(k + 1, int(np.searchsorted(end, at + HASHED, "right")))
        out[k:to] = ranges(prefix(byte_values(low[at : end[to - 1]])), start[k:to] - at, end[k:to] - at)
        k = to
    return out


class Words:
    """Words of a block: byte start and end, document, hash, and first word of each document."""

    def __init__(self, data: np.ndarray, off: np.ndarray, table: np.ndarray = ALNUM, hashed: bool = True):
        n = len(off) - 1
        low = table[data]
        inside = low != 0
        if table is SOLID or table is SOLID_LOWER:
            inside = inside | (data == 0)  # NUL is no white space
        begins = inside.copy()
        if len(data):
            begins[1:] &= ~inside[:-1]
            first = off[:-1][np.diff(off) > 0]
            begins[first] = inside[first]
        stops = inside.copy()
        if len(data):
            stops[:-1] &= ~inside[1:]
            last = off[1:][np.diff(off) > 0] - 1
            stops[last] = inside[last]
        self.start = np.flatnonzero(begins)
        self.end = np.flatnonzero(stops) + 1
        # words begin and end at the same borders: a document border splits a run on both sides
        self.first = np.searchsorted(self.start, off).astype(np.int64)
        self.count = np.diff(self.first)
        self.doc = np.repeat(np.arange(n), self.count)
        self.inside, self.low = inside, low
        if hashed:
            self.hash = _word_hashes(low, self.start, self.end)

    def windows(self, width: int) -> tuple[np.ndarray, np.ndarray]:
        """(first word, hash) of every window of ``width`` words of one document."""
        n = len(self.start)
        at = np.flatnonzero(np.arange(n) + width <= self.first[1:][self.doc]) if n else np.zeros(0, np.int64)
        return at, ranges(prefix(self.hash), at, at + width)


def covered(length: int, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Boolean mask of the places inside any [start, end)."""
    marks = np.zeros(length + 1, np.int64)
    np.add.at(marks, start, 1)
    np.add.at(marks, end, -1)
    return np.cumsum(marks[:-1]) > 0


def per_doc(mask: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of ``mask`` between consecutive ``first``."""
    sums = np.concatenate([[0], np.cumsum(mask, dtype=np.int64)])
    return sums[first[1:]] - sums[first[:-1]]


def groups(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Runs of rows with equal keys, from batches sorted by them; only one run is held."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        cols = [np.asarray(batch.column(batch.schema.get_field_index(k)).to_numpy(zero_copy_only=False)) for k in keys]
        change = np.zeros(n, bool)
        for c in cols:
            change[1:] |= c[1:] != c[:-1]
        head = tuple(c[0] for c in cols)
        change[0] = last is not None and head != last
        starts = np.union1d([0], np.flatnonzero(change)).tolist()
        for a, b in zip(starts, [*starts[1:], n], strict=True):
            if change[a] and held:
                yield pa.Table.from_batches(held)
                held = []
            held.append(batch.slice(a, b - a))
        last = tuple(c[-1] for c in cols)
    if held:
        yield pa.Table.from_batches(held)
