"""Text passages of a fixed width that repeat across documents, found without shuffling every window.

Both deduplicators (words by rolling hashes, bytes by suffix arrays) share one plan:

1. *Anchors.*  Every window of `width` items holds width-k+1 shorter k-grams; the least
   of their hashes is the window's anchor.  Equal windows have equal anchors, and
   neighbouring windows mostly share one, so only about one position in (width-k)/2
   is asked about.  Anchors go to buckets by value; a bucket answers which of its
   anchors occur in two documents or more.  An anchor that two documents of one batch
   hold is known to repeat: its holders' groups are told at once, past the bucket, which
   gets two entries a batch however many documents hold the anchor.
2. *Runs.*  Documents (dealt out in groups of bounded bytes) get their answers by a
   co-group; a maximal run of windows with one repeated anchor is sent, with all its
   window hashes or bytes, to the bucket of that anchor.  Runs that are the same as a
   run of a smaller document in the group are decided there and not sent, so a passage
   held by a third of all documents costs one run for each group, not for each document.
   Above FAN_IN groups, the runs of a bucket meet in parts of FAN_IN groups first, where
   all but the least holder of a content are decided in the same way.
3. *Verdicts.*  A bucket compares all windows of its runs exactly and answers with the
   window ranges that a smaller document also holds.
4. *Spans.*  A second co-group over the same exchange of documents (reused) merges the
   ranges to maximal spans.

The filter of step 1 only ever lets too many windows pass; step 3 decides.  Group and
bucket counts follow the bytes of text, so every task stays of one size.  Messages are
packed arrays, not rows for each window.  Nothing is capped or sampled.

Defined results: a null text is empty; a null doc_id never matches and loses nothing;
rows that repeat a doc_id are judged each by itself and never against each other.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.llm.common import as_text, text_bytes
from grove.llm.suffixes import maximal_repeats
from grove.llm.textblock import BYTE_BASE, BYTE_VALUES, PAIR_BASE, U64, Block, Rolling, Words, covered, mix, pieces, ragged, sliding_min

#: Bytes of text in a group of documents, and for each bucket of anchors and of runs.
GROUP_BYTES, ANCHOR_BYTES, RUN_BYTES = 5_000_000, 10_000_000, 2_500_000
#: Bytes of text whose anchors are packed into one set of messages.
FLUSH_BYTES = 12_000_000
CACHE_BYTES = 300_000
RUN_WINDOWS = 64
#: Groups whose runs meet in one part of a bucket.
FAN_IN = 4_096

#: to: bucket or group that reads it; src: group or bucket that sent it; the rest packed arrays.
MESSAGE = "to long, kind int, src long, ids binary, docs binary, idx binary, vals binary, pos binary, len binary, data binary"
SCHEMA = pa.schema([("to", pa.int64()), ("kind", pa.int32()), ("src", pa.int64()), *((c, pa.binary()) for c in ("ids", "docs", "idx", "vals", "pos", "len", "data"))])
ASK, KNOWN, RUN, SPAN = 0, 1, 2, 3


def planes(values: np.ndarray, width: int = 4) -> bytes:
    """Numbers as bytes, all first bytes before all second ones: high bytes then compress well."""
    return np.ascontiguousarray(values.astype(f"<i8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def unplanes(data: bytes, width: int = 4) -> np.ndarray:
    out = np.zeros((len(data) // width, 8), np.uint8)
    out[:, :width] = np.frombuffer(data, np.uint8).reshape(width, -1).T
    return out.view("<i8").ravel()


def packed_ids(ids: np.ndarray) -> bytes:
    return planes(np.diff(ids, prepend=ids.dtype.type(0)), 8)


def unpacked_ids(data: bytes) -> np.ndarray:
    return np.cumsum(unplanes(data, 8))


@dataclass(frozen=True)
class Unit:
    """What a window counts: words or bytes; k: items of the inner grams."""

    name: str
    width: int
    k: int

    def items(self, block: Block) -> tuple[np.ndarray, np.ndarray, Words | None]:
        if self.name == "word":
            words = block.words()
            return words.hashes(), words.first, words
        return BYTE_VALUES[block.buf], block.starts, None


class Pack:
    """Gathers message rows into an Arrow batch."""

    def __init__(self) -> None:
        self.rows: list[tuple] = []

    def add(self, to: int, kind: int, src: int = 0, ids: bytes = b"", docs: bytes = b"", idx: bytes = b"", vals: bytes = b"", pos: bytes = b"", length: bytes = b"", data: bytes = b"") -> None:
        self.rows.append((int(to), kind, int(src), ids, docs, idx, vals, pos, length, data))

    def batch(self) -> pa.RecordBatch:
        columns = zip(*self.rows) if self.rows else [[] for _ in SCHEMA.names]
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, SCHEMA)], schema=SCHEMA)

    def table(self) -> pa.Table:
        return pa.Table.from_batches([self.batch()])


def cuts(sorted_values: np.ndarray) -> list[tuple[int, int]]:
    """Bounds of the runs of equal neighbours."""
    if not len(sorted_values):
        return []
    edge = np.flatnonzero(np.concatenate([[True], sorted_values[1:] != sorted_values[:-1], [True]])).tolist()
    return list(zip(edge[:-1], edge[1:]))


def anchors(unit: Unit, items: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, Rolling]:
    """(start, windows, anchor) of the maximal runs of windows with one anchor, texts in order; and the rolling hash."""
    rolling = Rolling(items, PAIR_BASE)
    least = sliding_min(rolling.windows(unit.k), unit.width - unit.k + 1)
    lo, hi = first[:-1], first[1:] - unit.width + 1
    use = hi > lo
    lo, hi = lo[use], hi[use]
    if not len(lo):
        return lo, lo, np.empty(0, U64), rolling
    flag = np.zeros(len(least) + 1, bool)
    np.not_equal(least[1:], least[:-1], out=flag[1:-1])
    flag[lo] = True
    flag[hi] = True
    cut = np.flatnonzero(flag)
    cut = cut if cut[-1] == len(least) else np.append(cut, len(least))
    begin, count = cut[:-1], np.diff(cut)
    text = np.searchsorted(hi, begin, side="right")
    inside = (text < len(lo)) & (begin >= lo[np.minimum(text, len(lo) - 1)])
    begin, count = begin[inside], count[inside]
    return begin, count, mix(least[begin] ^ U64(0x5851F42D4C957F2D)), rolling


def bucket_of(anchor: np.ndarray, buckets: int) -> np.ndarray:
    """By the high bits; the 32 low bits tell anchors of a bucket apart (a bucket holds about a million at every scale)."""
    return (((anchor >> U64(32)) * U64(buckets)) >> U64(32)).astype(np.int64)


def low_of(anchor: np.ndarray) -> np.ndarray:
    return (anchor & U64(0xFFFFFFFF)).astype(np.int64)


def numbers(column: pa.Array, missing: int = 0) -> np.ndarray:
    return column.fill_null(missing).to_numpy(zero_copy_only=False).astype(np.int64)


def valid(column: pa.Array) -> np.ndarray:
    return column.is_valid().to_numpy(zero_copy_only=False)


def asking(unit: Unit, buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Step 1, map side: the anchors of whole texts, packed by bucket.

    An anchor that two documents of the batch hold is known to repeat: all its holders go
    to their groups as such (numbered from `buckets` up), and only its least and greatest
    document are asked about.
    """

    def flush(docs: list, found: list, owners: list) -> pa.RecordBatch:
        pack = Pack()
        ids, gs = (np.concatenate([d[i] for d in docs]) for i in range(2))
        anchor, owner = np.concatenate(found), np.concatenate(owners)
        by_id = np.argsort(ids, kind="stable")  # number documents by id
        rank = np.empty(len(ids), np.int64)
        rank[by_id] = np.arange(len(ids))
        ids, gs, owner = ids[by_id], gs[by_id], rank[owner]
        o = np.lexsort((owner, anchor))
        anchor, owner = anchor[o], owner[o]
        new = np.ones(len(anchor), bool)
        new[1:] = anchor[1:] != anchor[:-1]
        fresh = new.copy()
        fresh[1:] |= owner[1:] != owner[:-1]
        anchor, owner, new = anchor[fresh], owner[fresh], new[fresh]
        lo = np.flatnonzero(new)
        hi = np.append(lo[1:], len(anchor)) - 1
        many = ids[owner[lo]] != ids[owner[hi]]
        known = np.repeat(many, hi - lo + 1)
        ask = ~known
        ask[lo] = True
        ask[hi] = True
        bucket = bucket_of(anchor, buckets)
        at = np.flatnonzero(ask)
        for a, b in cuts(bucket[at]):
            part = at[a:b]
            docs_here, idx = np.unique(owner[part], return_inverse=True)
            pack.add(bucket[part[0]], ASK, ids=packed_ids(ids[docs_here]), docs=planes(gs[docs_here]), idx=planes(idx, 2 if len(docs_here) < 65536 else 4), vals=planes(low_of(anchor[part])))
        at = np.flatnonzero(known)
        at = at[np.argsort(gs[owner[at]], kind="stable")]
        for a, b in cuts(gs[owner[at]]):
            part = at[a:b]
            docs_here, idx = np.unique(owner[part], return_inverse=True)
            pack.add(buckets + gs[owner[part[0]]], KNOWN, ids=packed_ids(ids[docs_here]), idx=planes(idx, 2 if len(docs_here) < 65536 else 4), vals=planes(low_of(anchor[part])), data=planes(bucket[part]))
        return pack.batch()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        docs, found, owners, size, base = [], [], [], 0, 0
        for rows, block in pieces(batches, "text", CACHE_BYTES):
            items, first, _ = unit.items(block)
            start, _, anchor, _ = anchors(unit, items, first)
            text = np.searchsorted(first[1:], start, side="right")
            usable = valid(rows.column("doc_id"))[text]
            docs.append((numbers(rows.column("doc_id")), numbers(rows.column("g"))))
            found.append(anchor[usable])
            owners.append((text + base)[usable])
            size, base = size + len(block.buf), base + block.n
            if size >= FLUSH_BYTES:
                yield flush(docs, found, owners)
                docs, found, owners, size, base = [], [], [], 0, 0
        if docs:
            yield flush(docs, found, owners)

    return run


def indices(row: dict, n: int) -> np.ndarray:
    return unplanes(row["idx"], 2 if n < 65536 else 4)


def answering(buckets: int) -> Callable[[tuple[pa.Scalar, ...], pa.Table], pa.Table]:
    """Step 1, bucket side: documents of the anchors that two or more documents hold, dealt to their groups."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        pack, to = Pack(), key[0].as_py()
        if to >= buckets:  # what a group is told past the buckets
            for row in rows.select(["ids", "idx", "vals", "data"]).to_pylist():
                pack.add(to - buckets, KNOWN, **row)
            return pack.table()
        asked = []
        for row in rows.select(["ids", "docs", "idx", "vals"]).to_pylist():
            ids = unpacked_ids(row["ids"])
            idx = indices(row, len(ids))
            asked.append((ids[idx], unplanes(row["docs"])[idx], unplanes(row["vals"])))
        ids, gs, low = (np.concatenate(x) for x in zip(*asked))
        o = np.argsort(low, kind="stable")
        lo = np.flatnonzero(np.concatenate([[True], low[o][1:] != low[o][:-1]]))
        many = np.minimum.reduceat(ids[o], lo) < np.maximum.reduceat(ids[o], lo) if len(lo) else np.zeros(0, bool)
        o = o[np.repeat(many, np.diff(np.append(lo, len(o))))]
        ids, gs, low = ids[o], gs[o], low[o]
        o = np.lexsort((low, ids, gs))
        ids, gs, low = ids[o], gs[o], low[o]
        for a, b in cuts(gs):
            table, idx = np.unique(ids[a:b], return_inverse=True)
            pack.add(gs[a], ASK, to, ids=packed_ids(table), idx=planes(idx, 2 if len(table) < 65536 else 4), vals=planes(low[a:b]))
        return pack.table()

    return run


def pair_hash(ids: np.ndarray, bucket: np.ndarray | int, low: np.ndarray) -> np.ndarray:
    code = (np.asarray(bucket).astype(U64) << U64(32)) | low.astype(U64)
    return mix(mix(ids.view(U64) ^ U64(0x2545F4914F6CDD1D)) ^ code)


def in_order(docs: pa.Table) -> pa.Table:
    """Rows of a group by id and hash of the text: their numbers are then the same in both co-groups."""
    return docs.sort_by([("doc_id", "ascending"), ("key", "ascending")]).combine_chunks()


def sending(unit: Unit, anchor_buckets: int, run_buckets: int, local: bool) -> Callable:
    """Step 2: runs of windows with a repeated anchor, to the bucket of the anchor.

    local: runs that a smaller document of the group holds too are decided here.
    """

    def run(key: tuple[pa.Scalar, ...], docs: pa.Table, answers: pa.Table) -> pa.Table:
        pack = Pack()
        wanted = []
        for row in answers.to_pylist():
            ids = unpacked_ids(row["ids"])
            bucket = unplanes(row["data"]) if row["kind"] == KNOWN else row["src"]
            wanted.append(pair_hash(ids[indices(row, len(ids))], bucket, unplanes(row["vals"])))
        if not wanted or not docs.num_rows:
            return pack.table()
        wanted = np.unique(np.concatenate(wanted))
        group = docs.column("g")[0].as_py()
        got, payload, sizes, base = [], [], [], 0
        for rows, block in pieces(in_order(docs).to_batches(), "text", CACHE_BYTES):
            base, before = base + block.n, base
            items, first, words = unit.items(block)
            start, count, anchor, rolling = anchors(unit, items, first)
            if not len(start):
                continue
            text = np.searchsorted(first[1:], start, side="right")
            ids = numbers(rows.column("doc_id"))[text]
            h = pair_hash(ids, bucket_of(anchor, anchor_buckets), low_of(anchor))
            hit = wanted[np.minimum(np.searchsorted(wanted, h), len(wanted) - 1)] == h
            hit &= valid(rows.column("doc_id"))[text]
            if not hit.any():
                continue
            # a periodic text keeps one anchor for long: cut such runs, so that a segment's length is bounded
            parts = -(-count[hit] // RUN_WINDOWS)
            hit = np.repeat(np.flatnonzero(hit), parts)
            skip = RUN_WINDOWS * ragged(np.zeros(len(parts), np.int64), parts)
            start, count, text, ids, anchor = start[hit] + skip, np.minimum(count[hit] - skip, RUN_WINDOWS), text[hit], ids[hit], anchor[hit]
            content = mix(rolling.slices(start, start + count + unit.width - 1) ^ count.astype(U64))
            got.append((ids, text + before, anchor, start - first[text], count, content))
            if words is None:
                length = count + unit.width - 1
                payload.append(block.buf[ragged(start, length)])
                sizes.append(length)
            else:
                payload.append(mix(rolling.windows(unit.width))[ragged(start, count)].view(np.uint8))
                sizes.append(count * 8)
        if not got:
            return pack.table()
        ids, doc, anchor, pos, count, content = (np.concatenate(x) for x in zip(*got))
        data, sizes = np.concatenate(payload), np.concatenate(sizes)
        at = np.cumsum(sizes) - sizes
        send = np.ones(len(ids), bool)
        if local:
            o = np.lexsort((ids, content, anchor))
            new = np.ones(len(o), bool)
            new[1:] = (anchor[o][1:] != anchor[o][:-1]) | (content[o][1:] != content[o][:-1])
            lo = np.flatnonzero(new)
            send[o] = ids[o] == np.repeat(ids[o][lo], np.diff(np.append(lo, len(o))))
            gone = ~send
            if gone.any():
                pack.add(group % run_buckets, SPAN, group, docs=planes(doc[gone]), pos=planes(pos[gone]), length=planes(count[gone]))
        bucket = bucket_of(anchor, run_buckets)
        o = np.flatnonzero(send)
        o = o[np.argsort(bucket[o], kind="stable")]
        for a, b in cuts(bucket[o]):
            use = o[a:b]
            table, where, idx = np.unique(doc[use], return_index=True, return_inverse=True)
            pack.add(bucket[use[0]], RUN, group, ids=packed_ids(ids[use][where]), docs=planes(table), idx=planes(idx, 2 if len(table) < 65536 else 4), pos=planes(pos[use]), length=planes(count[use], 1), data=data[ragged(at[use], sizes[use])].tobytes())
        return pack.table()

    return run


class Runs:
    """All runs of one bucket: document id, group and number in it, first window, number of windows, payload."""

    def __init__(self, rows: pa.Table, pack: Pack):
        part, data = [], []
        for row in rows.to_pylist():
            if row["kind"] == SPAN:  # decided before; on to its group
                pack.add(row["src"], SPAN, docs=row["docs"], pos=row["pos"], length=row["len"])
                continue
            ids, docs = unpacked_ids(row["ids"]), unplanes(row["docs"])
            idx = indices(row, len(ids))
            part.append((ids[idx], np.full(len(idx), row["src"]), docs[idx], unplanes(row["pos"]), unplanes(row["len"], 1)))
            data.append(np.frombuffer(row["data"], np.uint8))
        empty = np.empty(0, np.int64)
        self.ids, self.gs, self.doc, self.pos, self.count = (np.concatenate(x) for x in zip(*part)) if part else (empty,) * 5
        self.data = np.concatenate(data) if data else np.empty(0, np.uint8)

    def answer(self, pack: Pack, run: np.ndarray, offset: np.ndarray, windows: np.ndarray) -> None:
        """Window ranges to remove, dealt to the groups of their documents."""
        o = np.argsort(self.gs[run], kind="stable")
        run, offset, windows = run[o], offset[o], windows[o]
        for a, b in cuts(self.gs[run]):
            pack.add(self.gs[run[a]], SPAN, docs=planes(self.doc[run[a:b]]), pos=planes(self.pos[run[a:b]] + offset[a:b]), length=planes(windows[a:b]))


def combining(unit: Unit) -> Callable:
    """Between steps 2 and 3: of the runs of a part of a bucket with one content only the least holder's goes on."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        pack = Pack()
        to = key[0].as_py()
        spans = rows.filter(pc.equal(rows.column("kind"), SPAN))
        for row in spans.to_pylist():  # decided before: passed on as they are
            pack.add(to, SPAN, row["src"], docs=row["docs"], pos=row["pos"], length=row["len"])
        runs = Runs(rows.filter(pc.equal(rows.column("kind"), RUN)), pack)
        if not len(runs.ids):
            return pack.table()
        sizes = runs.count * 8 if unit.name == "word" else runs.count + unit.width - 1
        at = np.cumsum(sizes) - sizes
        content = mix(Rolling(BYTE_VALUES[runs.data], BYTE_BASE).slices(at, at + sizes) ^ sizes.astype(U64))
        o = np.lexsort((runs.ids, content))
        lo = np.flatnonzero(np.concatenate([[True], content[o][1:] != content[o][:-1]]))
        least = np.empty(len(o), np.int64)
        least[o] = np.repeat(runs.ids[o][lo], np.diff(np.append(lo, len(o))))
        gone = runs.ids > least
        for mask, kind in ((gone, SPAN), (~gone, RUN)):
            use = np.flatnonzero(mask)
            use = use[np.argsort(runs.gs[use], kind="stable")]
            for a, b in cuts(runs.gs[use]):
                part = use[a:b]
                group = runs.gs[part[0]]
                if kind == SPAN:
                    pack.add(to, SPAN, group, docs=planes(runs.doc[part]), pos=planes(runs.pos[part]), length=planes(runs.count[part]))
                    continue
                names, where, idx = np.unique(runs.doc[part], return_index=True, return_inverse=True)
                pack.add(to, RUN, group, ids=packed_ids(runs.ids[part][where]), docs=planes(names), idx=planes(idx, 2 if len(names) < 65536 else 4), pos=planes(runs.pos[part]), length=planes(runs.count[part], 1), data=runs.data[ragged(at[part], sizes[part])].tobytes())
        return pack.table()

    return run


def merged(doc: np.ndarray, pos: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Joins neighbouring or overlapping ranges of a document: (doc, start, end)."""
    o = np.lexsort((pos, doc))
    doc, pos, end = doc[o], pos[o], (pos + length)[o]
    if not len(doc):
        return doc, pos, end
    big = int(end.max()) + 1  # shift documents apart, so that one running maximum serves all
    top = np.maximum.accumulate(end + doc * big) - doc * big
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (pos[1:] > top[:-1])
    lo = np.flatnonzero(new)
    return doc[lo], pos[lo], top[np.append(lo[1:], len(doc)) - 1]


def counting(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
    """Step 3 for words: window hashes are counted; a window loses if a smaller document holds its hash."""
    pack = Pack()
    runs = Runs(rows, pack)
    if len(runs.ids):
        h = runs.data.view(U64)
        run = np.repeat(np.arange(len(runs.ids)), runs.count)
        o = np.argsort(h, kind="stable")
        lo = np.flatnonzero(np.concatenate([[True], h[o][1:] != h[o][:-1]]))
        least = np.empty(len(o), np.int64)
        least[o] = np.repeat(np.minimum.reduceat(runs.ids[run[o]], lo), np.diff(np.append(lo, len(o))))
        runs.answer(pack, *stretches(runs.ids[run] > least, runs.count))
    return pack.table()


def stretches(mask: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of True within consecutive slices of the given lengths: (slice, offset in it, length)."""
    first, last = mask.copy(), mask.copy()
    begin = np.concatenate([[0], np.cumsum(lengths)])
    edge = np.zeros(len(mask) + 1, bool)
    edge[begin] = True
    first[1:] &= ~mask[:-1] | edge[1:-1]
    last[:-1] &= ~mask[1:] | edge[1:-1]
    lo, hi = np.flatnonzero(first), np.flatnonzero(last) + 1
    which = np.searchsorted(begin, lo, side="right") - 1
    return which, lo - begin[which], hi - lo


class Segments:
    """Distinct runs of bytes as one padded text, and the suffixes that begin a whole window."""

    def __init__(self, runs: Runs, width: int):
        length = runs.count + width - 1
        at = np.concatenate([[0], np.cumsum(length)[:-1]])
        content = mix(Rolling(BYTE_VALUES[runs.data], BYTE_BASE).slices(at, at + length) ^ length.astype(U64))
        _, first, self.same = np.unique(content, return_index=True, return_inverse=True)
        self.length = length[first]
        self.text = np.concatenate([runs.data[ragged(at[first], self.length)], np.zeros(8, np.uint8)])
        self.base = np.concatenate([[0], np.cumsum(self.length)[:-1]])
        windows = self.length - width + 1
        self.start = ragged(self.base, windows)
        self.owner = np.repeat(np.arange(len(first)), windows)
        self.end = (self.base + self.length)[self.owner]
        self.prefix = Rolling(BYTE_VALUES[self.text], PAIR_BASE).slices(self.start, self.start + width)
        self.before = self.text[self.start - 1].astype(np.int16)
        self.before[np.concatenate([[0], np.cumsum(windows)[:-1]])] = -1
        # holders of segment s are runs order[lo[s]:lo[s + 1]]
        self.order = np.argsort(self.same, kind="stable")
        self.lo = np.concatenate([[0], np.cumsum(np.bincount(self.same))])

    def repeats(self, width: int) -> tuple[np.ndarray, np.ndarray]:
        return maximal_repeats(self.text, self.start, self.end, self.before, width, self.prefix)


def sorting(width: int) -> Callable:
    """Step 3 for bytes: enhanced suffix array over the distinct runs, maximal repeats from its interval tree."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        pack = Pack()
        runs = Runs(rows, pack)
        if len(runs.ids):
            s = Segments(runs, width)
            least = np.minimum.reduceat(runs.ids[s.order], s.lo[:-1])
            # the least holder of a segment loses what a repeat shares with a smaller document
            order, nodes = s.repeats(width)
            size = nodes[:, 1] - nodes[:, 0]
            member = order[ragged(nodes[:, 0], size)]
            mine = least[s.owner[member]]
            low = np.repeat(np.minimum.reduceat(mine, np.concatenate([[0], np.cumsum(size)[:-1]])), size) if len(size) else mine
            lose = low < mine
            begin = s.start[member[lose]]
            mask = covered(begin, begin + np.repeat(nodes[:, 2], size)[lose], len(s.text) - 8)
            seg, offset, length = stretches(mask, s.length)
            times = np.diff(s.lo)[seg]
            each = s.order[ragged(s.lo[seg], times)]
            first = runs.ids[each] == np.repeat(least[seg], times)
            each, offset, length = each[first], np.repeat(offset, times)[first], np.repeat(length, times)[first]
            # every other holder loses all of it
            rest = np.flatnonzero(runs.ids > least[s.same])
            each, offset, length = np.concatenate([each, rest]), np.concatenate([offset, np.zeros(len(rest), np.int64)]), np.concatenate([length, s.length[s.same[rest]]])
            runs.answer(pack, each, offset, length - width + 1)
        return pack.table()

    return run


def grouping(width: int) -> Callable:
    """Maximal repeats of a bucket with all their occurrences."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        runs = Runs(rows, Pack())
        out: dict[str, list] = {"length": [], "n_docs": [], "occurrences": []}
        if len(runs.ids):
            s = Segments(runs, width)
            order, nodes = s.repeats(width)
            groups = [(d, [(s.owner[m], s.start[m] - s.base[s.owner[m]]) for m in order[a:b]]) for a, b, d in nodes.tolist()]
            inside = {(x, o, d) for d, found in groups for x, o in found}
            groups += [(int(s.length[x]), [(x, 0)]) for x in np.flatnonzero(np.diff(s.lo) > 1).tolist() if (x, 0, int(s.length[x])) not in inside]
            for d, found in groups:
                spots = sorted({(int(runs.ids[r]), int(runs.pos[r] + o)) for x, o in found for r in s.order[s.lo[x] : s.lo[x + 1]]})
                docs = len({i for i, _ in spots})
                if docs > 1:
                    out["length"].append(int(d)), out["n_docs"].append(docs)
                    out["occurrences"].append([{"doc_id": i, "start": p} for i, p in spots])
        return pa.table(out, schema=pa.schema([("length", pa.int64()), ("n_docs", pa.int64()), ("occurrences", pa.list_(pa.struct([("doc_id", pa.int64()), ("start", pa.int64())])))]))

    return run


def item_spans(rows: pa.Table, width: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Item ranges [start, end) to remove, by number of the document in its group."""
    part = [(unplanes(r["docs"]), unplanes(r["pos"]), unplanes(r["len"])) for r in rows.to_pylist()]
    if not part:
        return {}
    doc, pos, windows = (np.concatenate(x) for x in zip(*part))
    doc, start, end = merged(doc, pos, windows + width - 1)
    return {int(doc[a]): (start[a:b], end[a:b]) for a, b in cuts(doc)}


class Plan:
    """The shared steps for one table of documents."""

    def __init__(self, docs: DataFrame, unit: Unit, id_column: str = "doc_id", text_column: str = "text", carry: bool = False):
        """carry: take all other columns along as the fields of a struct column `carry`."""
        self.unit = unit
        others = [docs[c] for c in docs.columns if c != text_column]
        size = text_bytes(docs, text_column)
        self.groups, self.anchor_buckets, self.run_buckets = (max(1, math.ceil(size / each)) for each in (GROUP_BYTES, ANCHOR_BYTES, RUN_BYTES))
        rows = docs.select(docs[id_column].cast("long").alias("doc_id"), as_text(docs, text_column).alias("text"), *([F.struct(*others).alias("carry")] if carry else [])).withColumn("key", F.xxhash64("text"))
        # by id and text: an id that very many rows repeat fills many groups
        self.docs = rows.withColumn("g", F.pmod(F.xxhash64("doc_id", "key"), F.lit(self.groups)))

    def runs(self, local: bool) -> DataFrame:
        asked = self.docs.select("doc_id", "text", "g").mapInArrow(asking(self.unit, self.anchor_buckets), MESSAGE)
        answers = asked.groupBy("to").applyInArrow(answering(self.anchor_buckets), MESSAGE)
        sent = self.docs.groupBy("g").cogroup(answers.groupBy("to")).applyInArrow(sending(self.unit, self.anchor_buckets, self.run_buckets, local), MESSAGE)
        if local and self.groups > FAN_IN:
            sent = sent.groupBy("to", F.floor(F.col("src") / FAN_IN)).applyInArrow(combining(self.unit), MESSAGE)
        return sent

    def spans(self) -> DataFrame:
        decide = counting if self.unit.name == "word" else sorting(self.unit.width)
        return self.runs(local=True).groupBy("to").applyInArrow(decide, MESSAGE)

    def apply(self, finish: Callable[[Block, pa.RecordBatch, list], pa.RecordBatch], schema: str) -> DataFrame:
        """finish(block, rows, spans of each row or None) for pieces of every group."""
        width = self.unit.width

        def run(key: tuple[pa.Scalar, ...], docs: pa.Table, found: pa.Table) -> pa.Table:
            spans, out, base = item_spans(found, width), [], 0
            for rows, block in pieces(in_order(docs).to_batches(), "text", CACHE_BYTES):
                out.append(finish(block, rows, [spans.get(i) for i in range(base, base + block.n)]))
                base += block.n
            if not out:
                empty = in_order(docs).schema.empty_table().combine_chunks()
                rows = pa.RecordBatch.from_arrays([pa.array([], f.type) for f in empty.schema], schema=empty.schema)
                out = [finish(Block.of(rows.column("text")), rows, [])]
            return pa.Table.from_batches(out)

        return self.docs.groupBy("g").cogroup(self.spans().groupBy("to")).applyInArrow(run, schema)


def removal_mask(spans: list, first: np.ndarray) -> np.ndarray:
    """Items of a block that fall into removal spans."""
    held = [(s[0] + first[i], s[1] + first[i]) for i, s in enumerate(spans) if s is not None]
    n = int(first[-1])
    return covered(np.concatenate([a for a, _ in held]), np.concatenate([b for _, b in held]), n) if held else np.zeros(n, bool)
