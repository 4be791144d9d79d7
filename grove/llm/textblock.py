"""Vectorised text kernels shared by the corpus operators.

A *block* is a run of whole texts held as one UTF-8 buffer.  Everything here is
NumPy over that buffer, so a batch of thousands of texts costs a few array passes
and never a Python loop over words.  A null text counts as an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
MIX_A, MIX_B = U64(0xFF51AFD7ED558CCD), U64(0xC4CEB9FE1A85EC53)
BYTE_BASE, WORD_BASE, PAIR_BASE = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F
BLOCK_BYTES = 3_000_000
MAX = U64(0xFFFFFFFFFFFFFFFF)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection on 64-bit values that spreads every bit."""
    h = h ^ (h >> U64(33))
    h *= MIX_A
    h ^= h >> U64(33)
    h *= MIX_B
    h ^= h >> U64(33)
    return h


_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n (base is odd, so it has an inverse)."""
    have = _powers.get(base)
    if have is None or len(have[0]) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length())
        inverse = pow(base, -1, 1 << 64)
        tables = []
        for b in (base, inverse):
            p = np.ones(size, U64)
            p[1:] = U64(b)
            tables.append(np.multiply.accumulate(p))
        have = tables[0], tables[1]
        if size <= 1 << 23:
            _powers[base] = have
    return have[0][:n], have[1][:n]


class Rolling:
    """Polynomial (Rabin-Karp) hashes modulo 2**64 of any slices of a sequence, from one prefix sum."""

    def __init__(self, values: np.ndarray, base: int):
        up, self.down = powers(base, len(values) + 1)
        self.prefix = np.empty(len(values) + 1, U64)
        self.prefix[0] = 0
        np.cumsum(values * up[:-1], out=self.prefix[1:])

    def slices(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.prefix[end] - self.prefix[start]) * self.down[start]

    def windows(self, k: int) -> np.ndarray:
        """Hash of every window of k neighbours; empty if there are fewer."""
        n = len(self.prefix) - k
        return (self.prefix[k:] - self.prefix[:n]) * self.down[:n] if n > 0 else np.empty(0, U64)


#: A random-looking number for every byte.
BYTE_VALUES = mix(np.arange(1, 257, dtype=U64) * U64(BYTE_BASE))


class Block:
    """Texts number 0..n-1 in one buffer; text i is buf[starts[i]:starts[i+1]]."""

    def __init__(self, buf: np.ndarray, starts: np.ndarray):
        self.buf, self.starts, self.n = buf, starts, len(starts) - 1
        self.lengths = np.diff(starts)

    @classmethod
    def of(cls, column: pa.Array) -> "Block":
        if isinstance(column, pa.ChunkedArray):
            column = column.combine_chunks()
        if column.type not in (pa.string(), pa.large_string(), pa.binary(), pa.large_binary()):
            column = column.cast(pa.string())
        if column.null_count:
            column = column.fill_null("" if "string" in str(column.type) else b"")
        wide = np.int64 if "large" in str(column.type) else np.int32
        offsets = np.frombuffer(column.buffers()[1], wide)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, wide)
        offsets = offsets.astype(np.int64)
        data = column.buffers()[2]
        buf = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None and offsets[-1] > offsets[0] else np.empty(0, np.uint8)
        return cls(buf, offsets - offsets[0])

    def text_of(self, positions: np.ndarray) -> np.ndarray:
        """Which text holds each byte position."""
        return np.searchsorted(self.starts[1:], positions, side="right")

    def space(self) -> np.ndarray:
        b = self.buf
        return (b == 32) | ((b - np.uint8(9)) < 5)

    def edges(self) -> np.ndarray:
        """True at the first byte of every text, and one past the last."""
        e = np.zeros(len(self.buf) + 1, bool)
        e[self.starts] = True
        return e

    def words(self) -> "Words":
        return Words(self)


class Words:
    """Maximal runs of bytes outside space and 0x09-0x0D, cut at text borders."""

    def __init__(self, block: Block):
        self.block = block
        inside, edge = ~block.space(), block.edges()
        first, last = inside.copy(), inside.copy()
        if len(inside):
            first[1:] &= ~inside[:-1] | edge[1:-1]
            last[:-1] &= ~inside[1:] | edge[1:-1]
        self.inside = inside
        self.start = np.flatnonzero(first)
        self.end = np.flatnonzero(last) + 1
        self.text = block.text_of(self.start)
        self.count = np.bincount(self.text, minlength=block.n)
        self.first = np.concatenate([[0], np.cumsum(self.count)])

    def hashes(self, lower: bool = False) -> np.ndarray:
        b = self.block.buf
        if lower:
            b = b + ((b - np.uint8(65)) < 26) * np.uint8(32)
        return mix(Rolling(b.astype(U64) + U64(1), BYTE_BASE).slices(self.start, self.end))


def grams(hashes: np.ndarray, n: int, base: int = WORD_BASE) -> np.ndarray:
    """Hash of every n neighbours (crossing text borders too; mask with whole())."""
    return mix(Rolling(hashes, base).windows(n))


def whole(first: np.ndarray, n: int, k: int) -> np.ndarray:
    """Starts of the windows of k items that stay inside one text; first: item offsets of the texts, n items in all."""
    ok = np.zeros(max(0, n - k + 1), bool)
    if len(ok):
        step = np.zeros(len(ok) + 1, np.int32)
        lo, hi = first[:-1], first[1:] - k + 1
        use = hi > lo
        np.add.at(step, lo[use], 1)
        np.add.at(step, hi[use], -1)
        ok = np.cumsum(step[:-1]) > 0
    return ok


def sliding_min(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w neighbours, by doubling."""
    if len(h) < w:
        return np.empty(0, h.dtype)
    have, out = 1, h
    while have * 2 <= w:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    rest = w - have
    return np.minimum(out[: len(out) - rest], out[rest:]) if rest else out


def covered(starts: np.ndarray, ends: np.ndarray, n: int) -> np.ndarray:
    """Mask of positions 0..n-1 inside any [start, end)."""
    step = np.bincount(starts, minlength=n + 1).astype(np.int64) - np.bincount(ends, minlength=n + 1)
    return np.cumsum(step[:n]) > 0


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indices start, start+1, ... of every slice, one slice after another."""
    total = int(lengths.sum())
    out = np.ones(total, np.int64)
    use = lengths > 0
    s, n = starts[use], lengths[use]
    if not len(s):
        return np.empty(0, np.int64)
    at = np.cumsum(n) - n
    out[at[0]] = s[0]
    out[at[1:]] = s[1:] - (s[:-1] + n[:-1] - 1)
    return np.cumsum(out)


def pieces(batches: Iterator[pa.RecordBatch], column: str, size: int = BLOCK_BYTES) -> Iterator[tuple[pa.RecordBatch, Block]]:
    """Cuts Arrow batches into runs of rows of about size bytes of text; a longer text comes alone."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        whole_block = Block.of(batch.column(column))
        ends, at = whole_block.starts[1:], 0
        while at < n:
            base = whole_block.starts[at]
            to = max(at + 1, int(np.searchsorted(ends, base + size, side="right")))
            cut = Block(whole_block.buf[base : whole_block.starts[to]], whole_block.starts[at : to + 1] - base)
            yield batch.slice(at, to - at), cut
            at = to


CLASSES = np.full(256, 3, np.uint8)
CLASSES[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz")] = 1
CLASSES[128:] = 1
CLASSES[list(b"0123456789")] = 2
CLASSES[[32, 9, 10, 11, 12, 13]] = 0


def class_tokens(block: Block) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the maximal runs of letters, of digits and of symbols (so '***' is a token), and token offsets of the texts."""
    kind = CLASSES[block.buf]
    n = len(kind)
    if not n:
        return np.empty(0, U64), np.zeros(block.n + 1, np.int64)
    edge = block.edges()
    change = np.ones(n + 1, bool)
    change[1:n] = (kind[1:] != kind[:-1]) | edge[1:-1]
    cut = np.flatnonzero(change)
    start, end = cut[:-1], cut[1:]
    use = kind[start] > 0
    start, end = start[use], end[use]
    hashes = mix(Rolling(block.buf.astype(U64) + U64(1), BYTE_BASE).slices(start, end))
    return hashes, np.searchsorted(start, block.starts)


def token_grams(block: Block, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all token unigrams and bigrams, with the text of each."""
    h, first = class_tokens(block)
    text = np.repeat(np.arange(block.n), np.diff(first))
    ok = whole(first, len(h), 2)
    return (np.concatenate([h, grams(h, 2)[ok]]) >> U64(64 - bits)).astype(np.int64), np.concatenate([text, text[:-1][ok] if len(text) else text])
