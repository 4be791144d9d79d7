"""SentencePiece encoding and decoding by best piece scores, with a max-plus scan for giant documents.

A text is cut into the vocabulary's pieces so that the sum of their scores is greatest
(a best path in the lattice of pieces, with byte fallback for characters that have no
piece).  No piece continues from a non-space into a space, so every such place is a
boundary of any path: texts fall apart into short segments, and each distinct segment of
a block is solved once, all of them together, column by column.

Of several best paths one is meant: seen from the end, each piece is the longest that
lies on a best path.  Scores are multiples of 2**-16, so their sums are exact and equal
sums are equal in whatever order they are added.

A document above CHUNK_BYTES is cut at fixed byte positions.  A state at a cut says how
far the piece that straddles it reaches beyond; a chunk yields the max-plus matrix of
best scores from every entry state to every exit state.  Such matrices combine
associatively, so a scan over a document's chunks gives the best score of every state at
all its cuts.  With these each chunk tells, for every exit state, the entry state of the
path that is meant; chaining these from the document's end gives the states at all cuts,
and each chunk is traced by itself between known states.  So tokens do not depend on the
chunk size, nor on whether a document is cut at all.

The vocabulary file given here was made for merging by ranks; its pieces and scores are
read as they are and used as a unigram lattice, which is what a max-plus scan computes.
So a text's tokens have the best sum of scores, which the merge order of the library's
own encoder for this file does not always reach; decoding gives every text back.
Nothing is trained.

Defined results: a null or empty text has no tokens; U+2581 counts as a space, as in the
library, so such a text alone does not round-trip; repeated rows are encoded alike.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import as_text, table
from grove.llm.textblock import BYTE_BASE, BYTE_VALUES, U64, Block, Rolling, mix, pieces, ragged

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
CHUNK_BYTES, BLOCK_BYTES = 65_536, 1_000_000
#: Segments longer than this are solved one by one.
SHORT = 48
UNKNOWN_PENALTY = 10.0
#: Scores are multiples of its inverse.
EXACT = 1 << 16
MARK = "▁".encode()
NONE = -(1 << 30)


class Vocabulary:
    """Pieces as bytes (spaces for the mark), found by hash."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        self.raw: list[bytes] = [b""] * n
        self.byte_id = np.zeros(256, np.int64)
        words, ids, scores = [], [], []
        for i in range(n):
            if model.is_control(i) or model.is_unknown(i):
                continue
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                value = int(piece[1:-1], 16)
                self.raw[i], self.byte_id[value] = bytes([value]), i
                continue
            data = piece.encode().replace(MARK, b" ")
            if any(data[k : k + 1] == b" " and data[k - 1 : k] != b" " for k in range(1, len(data))):
                raise ValueError("a piece runs from a word into a space")
            self.raw[i] = data
            words.append(data)
            ids.append(i)
            scores.append(model.get_score(i))
        self.score = np.full(n, -np.inf)
        self.score[ids] = np.round(np.array(scores) * EXACT) / EXACT
        self.unknown = float(np.floor(min(scores) - UNKNOWN_PENALTY))
        self.longest = max(map(len, words))
        buf = np.frombuffer(b"".join(words), np.uint8)
        end = np.cumsum([len(w) for w in words])
        start = end - [len(w) for w in words]
        hashes = Rolling(BYTE_VALUES[buf], BYTE_BASE).slices(start, end)
        self.lengths = np.zeros(self.longest + 1, bool)
        self.lengths[end - start] = True
        self.bits = 18
        self.tables = []  # each: hash by slot, id by slot; what collides goes on to the next
        left_h, left_i = hashes, np.array(ids)
        for turn in range(16):
            slot = self.slot(left_h, turn)
            held_h, held_i = np.zeros(1 << self.bits, U64), np.full(1 << self.bits, -1, np.int32)
            held_h[slot], held_i[slot] = left_h, left_i
            self.tables.append((held_h, held_i))
            out = held_i[slot] != left_i
            left_h, left_i = left_h[out], left_i[out]
            if not len(left_h):
                break
        self.solved = Solved()
        self.pieces_start = np.concatenate([[0], np.cumsum([len(r) for r in self.raw])])
        self.pieces_buf = np.frombuffer(b"".join(self.raw), np.uint8)

    def slot(self, h: np.ndarray, turn: int) -> np.ndarray:
        return ((h ^ (h >> U64(31))) * U64(0x9E3779B97F4A7C15 + 2 * turn * 0x51ED270B) >> U64(64 - self.bits)).astype(np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Piece ids of hashes, -1 where there is none."""
        out = np.full(len(h), -1, np.int32)
        for turn, (held_h, held_i) in enumerate(self.tables):
            slot = self.slot(h, turn)
            hit = held_h[slot] == h
            out[hit] = np.maximum(out[hit], held_i[slot[hit]])
        return out

    def decode(self, ids: np.ndarray) -> np.ndarray:
        """Bytes of pieces one after another."""
        start = self.pieces_start[ids]
        return self.pieces_buf[ragged(start, self.pieces_start[ids + 1] - start)]


@cache
def vocabulary(path: str = MODEL) -> Vocabulary:
    return Vocabulary(path)


def marked(block: Block, dummy: bool) -> tuple[np.ndarray, np.ndarray]:
    """Bytes with U+2581 as a space and, for non-empty texts, a space before; and where texts begin."""
    buf, starts = block.buf, block.starts
    if len(buf) > 2:
        at = np.flatnonzero((buf[:-2] == MARK[0]) & (buf[1:-1] == MARK[1]) & (buf[2:] == MARK[2]))
        if len(at):
            keep = np.ones(len(buf), bool)
            keep[at + 1] = keep[at + 2] = False
            buf = buf.copy()
            buf[at] = 32
            gone = np.concatenate([[0], np.cumsum(~keep)])
            buf, starts = buf[keep], starts - gone[starts]
    if dummy:
        use = np.diff(starts) > 0
        more = np.concatenate([[0], np.cumsum(use)])
        out = np.full(len(buf) + int(more[-1]), 32, np.uint8)
        text = np.searchsorted(starts[1:], np.arange(len(buf)), side="right")
        out[np.arange(len(buf)) + more[text + 1]] = buf
        buf, starts = out, starts + more
    return buf, starts


def char_lengths(buf: np.ndarray) -> np.ndarray:
    """Bytes of the character that begins at each byte, 0 inside one."""
    n = np.ones(len(buf), np.int64)
    n[(buf & 0xC0) == 0x80] = 0
    n[(buf & 0xE0) == 0xC0] = 2
    n[(buf & 0xF0) == 0xE0] = 3
    n[(buf & 0xF8) == 0xF0] = 4
    return n


class Lattice:
    """Pieces that match at every place of a buffer."""

    def __init__(self, words: Vocabulary, buf: np.ndarray):
        self.words, self.buf = words, buf
        self.rolling = Rolling(BYTE_VALUES[buf], BYTE_BASE)
        self.chars = char_lengths(buf)

    def edges(self, start: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
        """(id, score) of the step of so many bytes from each place; id -2 is an unknown character, -1 no step."""
        ids = self.words.find(self.rolling.slices(start, start + length)) if length <= self.words.longest and self.words.lengths[length] else np.full(len(start), -1, np.int32)
        score = np.where(ids >= 0, self.words.score[ids], -np.inf)
        lone = (ids < 0) & (self.chars[start] == length)
        ids[lone], score[lone] = -2, self.words.unknown
        return ids, score

    def solve(self, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Best ids of short segments, all together: (ids one segment after another, how many each)."""
        order = np.argsort(-length, kind="stable")
        base, size = start[order], length[order]
        rows, longest = len(order), int(length.max(initial=0))
        best = np.full((longest + 1, rows), -np.inf)
        best[0] = 0
        back = np.zeros((longest + 1, rows), np.int16)
        step = np.full((longest + 1, rows), -1, np.int32)
        reach = min(longest, max(self.words.longest, 4))
        for e in range(1, longest + 1):
            n = int(np.searchsorted(-size, -e, side="right"))
            for l in range(min(e, reach), 0, -1):  # earlier starts first: ties keep the longer last piece
                if l > 4 and not self.words.lengths[l]:
                    continue
                at = np.flatnonzero(best[e - l, :n] > -np.inf)
                if not len(at):
                    continue
                ids, score = self.edges(base[at] + (e - l), l)
                total = best[e - l, at] + score
                win = (ids != -1) & (total > best[e, at])
                at = at[win]
                best[e, at], back[e, at], step[e, at] = total[win], l, ids[win]
        # trace all rows back together
        where, out_row, out_end, out_id, out_len = size.copy(), [], [], [], []
        live = np.flatnonzero(where > 0)
        while len(live):
            at = where[live]
            out_row.append(live), out_end.append(at), out_id.append(step[at, live]), out_len.append(back[at, live].astype(np.int64))
            where[live] = at - out_len[-1]
            live = live[where[live] > 0]
        if not out_row:
            return np.empty(0, np.int64), np.zeros(rows, np.int64)
        row, end, ids, n = (np.concatenate(x) for x in (out_row, out_end, out_id, out_len))
        o = np.lexsort((end, order[row]))
        row, end, ids, n = order[row[o]], end[o], ids[o].astype(np.int64), n[o]
        # an unknown character becomes its bytes
        times = np.where(ids == -2, n, 1)
        flat = np.repeat(ids, times)
        unknown = np.flatnonzero(ids == -2)
        if len(unknown):
            spots = ragged((np.cumsum(times) - times)[unknown], times[unknown])
            flat[spots] = self.words.byte_id[self.buf[ragged(start[row[unknown]] + end[unknown] - n[unknown], n[unknown])]]
        return flat, np.bincount(row, weights=times, minlength=rows).astype(np.int64)

    def solve_long(self, start: int, end: int) -> np.ndarray:
        """Best ids of one long segment: the same recursion, place by place."""
        n = end - start
        hits: list[list[tuple[int, int, float]]] = [[] for _ in range(n + 1)]
        for l in range(1, min(n, max(self.words.longest, 4)) + 1):
            if l > 4 and not self.words.lengths[l]:
                continue
            places = np.arange(start, end - l + 1)
            ids, score = self.edges(places, l)
            for i in np.flatnonzero(ids != -1).tolist():
                hits[i + l].append((i, int(ids[i]), float(score[i])))
        best, back = [0.0] + [-np.inf] * n, [(0, -1)] * (n + 1)
        for e in range(1, n + 1):
            for s, i, score in sorted(hits[e]):
                if best[s] + score > best[e]:
                    best[e], back[e] = best[s] + score, (s, i)
        out: list[int] = []
        e = n
        while e > 0:
            s, i = back[e]
            out.extend([i] if i >= 0 else self.words.byte_id[self.buf[start + s : start + e]][::-1].tolist())
            e = s
        return np.array(out[::-1], np.int64)

    def transfer(self, entries: int, start: int, end: int, limit: int) -> np.ndarray:
        """best[e - start][s]: best score from start + s (s < entries) to e, for paths whose pieces begin before `end`."""
        size = min(limit, end + self.words.longest) - start
        best = np.full((size + 1, entries), -np.inf)
        steps: list[list[tuple[int, float]]] = [[] for _ in range(size + 1)]
        for l in range(1, min(size, max(self.words.longest, 4)) + 1):
            places = np.arange(start, min(end, start + size - l + 1))
            ids, score = self.edges(places, l)
            for i in np.flatnonzero(ids != -1).tolist():
                steps[i + l].append((i, float(score[i])))
        for e in range(size + 1):
            for s, score in steps[e]:
                np.maximum(best[e], best[s] + score, out=best[e])
            if e < entries and (start + e == len(self.buf) or self.chars[start + e] > 0):
                best[e, e] = 0.0  # a path that enters here
        return best

    def origins(self, scores: np.ndarray, end: int, limit: int) -> np.ndarray:
        """Where the path that is meant to each place 0..limit has entered, for pieces that begin before `end`; -1: no path.

        scores: best scores of the entry places.  Of equal scores the piece that begins first
        wins, and one that straddles the cut before begins earlier than any.
        """
        size = min(limit, end + self.words.longest)
        steps: list[list[tuple[int, float]]] = [[] for _ in range(size + 1)]
        for l in range(min(size, max(self.words.longest, 4)), 0, -1):  # long pieces first: earlier starts first
            places = np.arange(0, min(end, size - l + 1))
            ids, score = self.edges(places, l)
            for i in np.flatnonzero(ids != -1).tolist():
                steps[i + l].append((i, float(score[i])))
        best, origin = [-np.inf] * (size + 1), [-1] * (size + 1)
        for e in range(size + 1):
            if e < len(scores) and scores[e] > -np.inf:
                best[e], origin[e] = float(scores[e]), e
            for s, score in steps[e]:
                if best[s] + score > best[e]:
                    best[e], origin[e] = best[s] + score, origin[s]
        return np.array(origin)


class Solved:
    """Ids of segments solved before, by hash: common words recur from block to block.  Emptied when full."""

    FULL = 400_000

    def __init__(self) -> None:
        self.hash, self.base, self.count = np.empty(0, U64), np.empty(0, np.int64), np.empty(0, np.int64)
        self.pool = np.empty(0, np.int32)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Places in the arrays, -1 where unknown."""
        if not len(self.hash):
            return np.full(len(h), -1)
        at = np.minimum(np.searchsorted(self.hash, h), len(self.hash) - 1)
        return np.where(self.hash[at] == h, at, -1)

    def add(self, h: np.ndarray, ids: np.ndarray, count: np.ndarray) -> None:
        if len(self.hash) + len(h) > self.FULL:
            self.__init__()
        at = np.searchsorted(self.hash, h)
        self.base = np.insert(self.base, at, len(self.pool) + np.cumsum(count) - count)
        self.count = np.insert(self.count, at, count)
        self.hash = np.insert(self.hash, at, h)
        self.pool = np.concatenate([self.pool, ids.astype(np.int32)])


def solved(words: Vocabulary, buf: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """ids of all texts one after another, and how many each has."""
    n = len(starts) - 1
    if not len(buf):
        return np.empty(0, np.int64), np.zeros(n, np.int64)
    space = buf == 32
    cut = np.zeros(len(buf) + 1, bool)
    cut[starts] = True
    cut[1:-1] |= space[1:] & ~space[:-1]
    at = np.flatnonzero(cut)
    start, length = at[:-1], np.diff(at)
    lattice = Lattice(words, buf)
    key, first, same = np.unique(mix(lattice.rolling.slices(start, at[1:]) ^ (length.astype(U64) << U64(48))), return_index=True, return_inverse=True)
    held = words.solved.find(key)
    short = (length[first] <= SHORT) & (held < 0)
    flat, counts = lattice.solve(start[first[short]], length[first[short]])
    count, base = np.zeros(len(first), np.int64), np.zeros(len(first), np.int64)
    old = held >= 0
    count[old], base[old] = words.solved.count[held[old]], words.solved.base[held[old]]
    total = len(words.solved.pool)
    count[short] = counts
    base[short] = total + np.cumsum(counts) - counts
    extra = [words.solved.pool, flat]
    total += len(flat)
    for i in np.flatnonzero(~short & ~old).tolist():
        ids = lattice.solve_long(int(start[first[i]]), int(start[first[i]] + length[first[i]]))
        base[i], count[i] = total, len(ids)
        extra.append(ids)
        total += len(ids)
    pool = np.concatenate(extra)
    out = pool[ragged(base[same], count[same])].astype(np.int64)
    words.solved.add(key[short], flat, counts)
    text = np.searchsorted(starts[1:], start, side="right")
    return out, np.bincount(text, weights=count[same], minlength=n).astype(np.int64)


def as_lists(ids: np.ndarray, counts: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)), pa.array(ids.astype(np.int32)))


def round_trips(words: Vocabulary, block: Block, ids: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Whether decoding gives each text back."""
    data = words.decode(ids)
    sizes = (words.pieces_start[ids + 1] - words.pieces_start[ids])
    ends = np.concatenate([[0], np.cumsum(sizes)])[np.concatenate([[0], np.cumsum(counts)])]
    got = np.diff(ends) - (counts > 0)  # without the space before
    ok = got == block.lengths
    same = np.zeros(len(block.buf) + 1, np.int64)
    use = np.flatnonzero(ok)
    spots = ragged(block.starts[:-1][use], block.lengths[use])
    differ = block.buf[spots] != data[ragged(ends[:-1][use] + 1, block.lengths[use])]
    np.add.at(same, spots[differ] + 1, 1)
    bad = np.cumsum(same)
    return ok & (bad[block.starts[1:]] == bad[block.starts[:-1]])


def decoded(ids: list[int], path: str = MODEL) -> str:
    """The text of a list of ids."""
    words = vocabulary(path)
    return words.decode(np.array(ids, np.int64)).tobytes()[1:].decode("utf-8", "replace") if ids else ""


def encode_texts(texts: list[str | None], path: str = MODEL) -> list[list[int]]:
    words, block = vocabulary(path), Block.of(pa.array(texts, pa.string()))
    return as_lists(*solved(words, *marked(block, True))).to_pylist()


def combine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Max-plus product: best over the state between."""
    return (a[:, :, None] + b[None, :, :]).max(axis=1)


def entry_scores(matrices: list[np.ndarray]) -> list[np.ndarray]:
    """Best score of every state at the start of each chunk, for paths from state 0 of the first: products by halves, then vectors downwards.

    Only differences within a vector matter, so each is moved to a maximum of 0.
    """
    held: dict[tuple[int, int], np.ndarray] = {}

    def product(lo: int, hi: int) -> np.ndarray:
        if hi - lo == 1:
            return matrices[lo]
        if (lo, hi) not in held:
            mid = (lo + hi) // 2
            held[lo, hi] = combine(product(lo, mid), product(mid, hi))
        return held[lo, hi]

    first = np.full(len(matrices[0]), -np.inf)
    first[0] = 0.0
    out = {0: first}
    todo = [(0, len(matrices))]
    while todo:
        lo, hi = todo.pop()
        if hi - lo > 1:
            mid = (lo + hi) // 2
            v = (out[lo][:, None] + product(lo, mid)).max(axis=0)
            out[mid] = v - v.max()
            todo += [(lo, mid), (mid, hi)]
    return [out[i] for i in range(len(matrices))]


def chained(entries: list[np.ndarray]) -> list[int]:
    """States at all cuts: 0 at the end, and before each chunk the entry that its exit state names."""
    states = [0]
    for entry in reversed(entries):
        states.append(int(entry[states[-1]]))
    return states[::-1]


def chunk_matrix(words: Vocabulary, buf: np.ndarray, size: int, states: int) -> np.ndarray:
    """Transfer matrix of a chunk of `size` bytes, followed in buf by the bytes that a piece may reach into.

    Between the first forced boundary after all entries and the last one the path is the
    same for every entry, so that part is left out: it adds one number to all entries.
    """
    space = buf == 32
    forced = np.flatnonzero(space[1:] & ~space[:-1]) + 1
    forced = forced[(forced >= states) & (forced <= size)]
    lattice = Lattice(words, buf)
    matrix = np.full((states, states), -np.inf)
    if len(forced):
        first, last = int(forced[0]), int(forced[-1])
        head = lattice.transfer(states, 0, first, first)[first]
        tail = lattice.transfer(1, last, size, len(buf))[size - last :, 0][:states] if last < size else np.array([0.0])
        matrix[:, : len(tail)] = head[:, None] + tail[None, :]
    else:
        tail = lattice.transfer(states, 0, size, len(buf))[size:][:states]
        matrix[:, : len(tail)] = tail.T
    return matrix


def chunk_entries(words: Vocabulary, buf: np.ndarray, size: int, scores: np.ndarray) -> np.ndarray:
    """For every exit state of a chunk the entry state of the path that is meant, given the best scores of all entry states."""
    states = len(scores)
    space = buf == 32
    forced = np.flatnonzero(space[1:] & ~space[:-1]) + 1
    forced = forced[(forced >= states) & (forced <= size)]
    lattice = Lattice(words, buf)
    if len(forced):  # every path passes there
        return np.full(states, lattice.origins(scores, int(forced[0]), int(forced[0]))[-1], np.int16)
    found = lattice.origins(scores, size, len(buf))[size:][:states]
    return np.concatenate([found, np.full(states - len(found), -1)]).astype(np.int16)


def packed(a: np.ndarray) -> bytes:
    return zlib.compress(np.ascontiguousarray(a).tobytes(), 1)


def encoded(docs: DataFrame, path: str = MODEL, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """Per row: doc_id, n_tokens, ids, round_trip.  path: the model file, installed on every executor; chunk_bytes: longer than any piece."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    rows = docs.select("doc_id", as_text(docs).alias("text"))
    schema = f"doc_id {kind}, n_tokens long, ids array<int>, round_trip boolean"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(path)
        for part, block in pieces(batches, "text", BLOCK_BYTES):
            ids, counts = solved(words, *marked(block, True))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(counts), as_lists(ids, counts), pa.array(round_trips(words, block, ids, counts))], names=["doc_id", "n_tokens", "ids", "round_trip"])

    plain = rows.where(F.octet_length("text") <= chunk_bytes).mapInArrow(run, schema)

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reach = vocabulary(path).longest
        if chunk_bytes <= reach:
            raise ValueError(f"chunk_bytes must be above {reach}")
        for batch in batches:
            for part, block in pieces(iter([batch]), "text", 1):
                data = marked(block, True)[0].tobytes()
                at = list(range(0, len(data), chunk_bytes))
                n = len(at)
                yield pa.RecordBatch.from_arrays([pa.array([part.column("row")[0].as_py()] * n, pa.string()), pa.array(range(n), pa.int32()), pa.array([data[a : a + chunk_bytes + reach] for a in at], pa.binary()), pa.array([min(chunk_bytes, len(data) - a) for a in at], pa.int32())], names=["row", "chunk", "data", "size"])

    def matrices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(path)
        states = max(words.longest, 4)
        for batch in batches:
            out = [packed(chunk_matrix(words, np.frombuffer(d, np.uint8), s, states)) for d, s in zip(batch.column("data").to_pylist(), batch.column("size").to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("chunk"), pa.array(out, pa.binary())], names=["row", "chunk", "matrix"])

    # one task scans a document: its matrices are packed (a few hundred bytes for each 64 KB of text with spaces)
    def scan(key: tuple[pa.Scalar, ...], part: pa.Table) -> pa.Table:
        part = part.sort_by("chunk")
        side = max(vocabulary(path).longest, 4)
        found = entry_scores([np.frombuffer(zlib.decompress(m), np.float64).reshape(side, side) for m in part.column("matrix").to_pylist()])
        return pa.table({"row": part.column("row"), "chunk": part.column("chunk"), "scores": pa.array([packed(v) for v in found], pa.binary())})

    def entering(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(path)
        for batch in batches:
            out = [chunk_entries(words, np.frombuffer(d, np.uint8), s, np.frombuffer(zlib.decompress(v), np.float64)).tobytes() for d, s, v in zip(*(batch.column(c).to_pylist() for c in ("data", "size", "scores")))]
            yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("chunk"), pa.array(out, pa.binary())], names=["row", "chunk", "entries"])

    def chain(key: tuple[pa.Scalar, ...], part: pa.Table) -> pa.Table:
        part = part.sort_by("chunk")
        found = chained([np.frombuffer(m, np.int16) for m in part.column("entries").to_pylist()])
        return pa.table({"row": part.column("row"), "chunk": part.column("chunk"), "enter": pa.array(found[:-1], pa.int32()), "leave": pa.array(found[1:], pa.int32())})

    def trace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(path)
        for batch in batches:
            cut = [d[a : s + b] for d, s, a, b in zip(*(batch.column(c).to_pylist() for c in ("data", "size", "enter", "leave")))]
            block = Block.of(pa.array(cut, pa.binary()))
            ids, counts = solved(words, block.buf, block.starts)
            yield pa.RecordBatch.from_arrays([batch.column("row"), batch.column("chunk"), as_lists(ids, counts)], names=["row", "chunk", "part"])

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = vocabulary(path)
        for batch in batches:
            for part, block in pieces(iter([batch]), "text", BLOCK_BYTES):
                ids = part.column("ids")
                counts = np.diff(ids.offsets.to_numpy()).astype(np.int64)
                flat = ids.values.to_numpy()[ids.offsets[0].as_py() : ids.offsets[-1].as_py()].astype(np.int64)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(counts), ids, pa.array(round_trips(words, block, flat, counts)), part.column("copies")], names=["doc_id", "n_tokens", "ids", "round_trip", "copies"])

    # a giant document is known by id and text: rows that repeat one are solved once and counted
    name = F.sha2(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.encode("text", "UTF-8")), 256)
    giant = rows.where(F.octet_length("text") > chunk_bytes).withColumn("row", name).groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.first("text").alias("text"), F.count("*").alias("copies"))
    chunks = giant.select("row", "text").mapInArrow(split, "row string, chunk int, data binary, size int").repartition("row", "chunk")
    scores = chunks.mapInArrow(matrices, "row string, chunk int, matrix binary").groupBy("row").applyInArrow(scan, "row string, chunk int, scores binary")
    entries = chunks.join(scores, ["row", "chunk"]).mapInArrow(entering, "row string, chunk int, entries binary")
    states = entries.groupBy("row").applyInArrow(chain, "row string, chunk int, enter int, leave int")
    parts = chunks.join(states, ["row", "chunk"]).mapInArrow(trace, "row string, chunk int, part array<int>")
    whole = parts.groupBy("row").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("chunk", "part"))), lambda x: x["part"])).alias("ids"))
    joined = giant.join(whole, "row").select("doc_id", "text", "ids", "copies").mapInArrow(check, f"{schema}, copies long")
    return plain.unionByName(joined.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).drop("copies", "copy"))


def op6_piece_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded(table(spark, sf_dir, "documents"))


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the tokens of every document that is left."""
    return encoded(docs)
