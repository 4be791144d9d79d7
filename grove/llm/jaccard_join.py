"""N-gram Jaccard join by parity sketches: documents whose word-shingle sets overlap by `percent` or more.

Every shingle of a set is thrown by its hash into one of m + 1 parts, and a part's
sketch is the XOR of its shingles' hashes.  Two sets that link differ in at most m
shingles, so one part at least holds none of these and its sketches are equal (the
pigeonhole principle).  m follows the size: sizes are cut into bands of ratio 100/percent, and
a set is sketched for its own band and for the one below, so that linked sets of
neighbouring bands meet too.  A second sketch, one bit flipped for each shingle, bounds
the symmetric difference from below by its Hamming distance.

1. Sketch keys are packed to buckets.  Of the documents of one batch that share a key
   only the least goes to the key's bucket, the others are noted beside it; so a key of
   a third of all documents costs its bucket one entry a batch, not one a document.
2. Identical sets link by a group-by.  Every other document is verified against the
   least document of its batch or bucket that it shares a key with, and components are formed.
3. Keys that still hold several components give their cross pairs, the largest component
   against the rest and the rest among themselves, in cells of bounded size; the Hamming
   bound discards most, the others are verified.  So every pair that shares a key is verified,
   or bounded away, or joined already: no link between different components is lost.
4. Every link lies inside a component.  Documents of equal sets form a class; the classes
   of a component are compared each with each, in cells of bounded size, which gives every
   link between different texts and the number of links of each document.

Verification compares whole shingle sets (64-bit hashes) of whole texts.

Defined results: a null, empty or blank text has no shingle and links with nothing; a null doc_id
neither; rows that repeat a doc_id are one document with the links of all its texts.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import as_text, looked_up, small, stored, table, text_bytes
from grove.llm.components import least_reachable
from grove.llm.repeats import bucket_of, cuts, indices, low_of, numbers, packed_ids, planes, unpacked_ids, unplanes
from grove.llm.textblock import U64, Block, grams, mix, pieces, ragged, whole

SHINGLE, PERCENT = 3, 90
#: What the pipeline's stage asks for: word shingles of five, four fifths shared.
STAGE_SHINGLE, STAGE_PERCENT = 5, 80
CACHE_BYTES, FLUSH_BYTES, BUCKET_BYTES = 300_000, 12_000_000, 6_000_000
#: Rows of one cell when a key's documents are compared with each other.
CELL = 1_000
#: Documents of a key that is compared together with others, and rows of such a set of keys.
FEW, HOME_ROWS = 64, 4_000
#: Pairs of one document that are verified in one part.
FAN = 500
#: Shingles of one block of a component, and of one bucket of small components.
CELL_SHINGLES = 400_000
#: Numbers of one matrix when texts are compared.
MATRIX = 4_000_000


def band_edges(percent: int, top: int = 1 << 33) -> np.ndarray:
    """Least size of every band."""
    edges = [1]
    while edges[-1] < top:
        edges.append(max(edges[-1] + 1, -(-edges[-1] * 100 // percent)))
    return np.array(edges, np.int64)


def parts_of(edges: np.ndarray, band: np.ndarray, percent: int) -> np.ndarray:
    """m + 1: linked sets, the smaller one in this band, differ in at most m shingles."""
    # with a <= b <= a / t the difference is at most (a + b)(1 - t)/(1 + t) <= a (1 - t)/t
    return (edges[band + 1] - 1) * (100 - percent) // percent + 1


def shingles(block: Block, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the distinct shingles, sorted within each text, and the text of each."""
    words = block.words()
    h = words.hashes(lower=True)
    ok = np.flatnonzero(whole(words.first, len(h), size))
    parts, texts = [grams(h, size)[ok]], [words.text[ok]]
    for n in range(1, size):  # shorter texts are one shingle each
        at = np.flatnonzero(words.count == n)
        if len(at):
            parts.append(mix(grams(h, n)[words.first[at]] ^ U64(n)))
            texts.append(at)
    hashes, text = np.concatenate(parts), np.concatenate(texts)
    o = np.argsort(hashes, kind="stable")
    o = o[np.argsort(text[o].astype(np.uint16 if block.n < 65536 else np.int64), kind="stable")]
    hashes, text = hashes[o], text[o]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (text[1:] != text[:-1])
    return hashes[new], text[new]


def sketched(block: Block, hashes: np.ndarray, text: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Sketch keys and the text of each."""
    edges = band_edges(percent)
    n = np.bincount(text, minlength=block.n)
    band = np.searchsorted(edges, np.maximum(n, 1), side="right") - 1
    keys, owners = [], []
    spot = mix(hashes ^ U64(0x1B873593CC9E2D51)) >> U64(32)
    for below in (0, 1):
        at = band - below
        parts = np.where((n > 0) & (at >= 0), parts_of(edges, np.maximum(at, 0), percent), 0)
        parts[parts == 1] = 0  # only identical sets would do, and these link elsewhere
        base = np.concatenate([[0], np.cumsum(parts)])
        use = parts[text] > 0
        slot = base[text[use]] + ((spot[use] * parts[text[use]].astype(U64)) >> U64(32)).astype(np.int64)
        held = np.zeros(base[-1], U64)
        np.bitwise_xor.at(held, slot, hashes[use])
        owner = np.repeat(np.arange(block.n), parts)
        number = np.arange(base[-1]) - base[owner]
        keys.append(mix(held ^ mix((at[owner].astype(U64) << U64(40)) + number.astype(U64) + U64(1))))
        owners.append(owner)
    return np.concatenate(keys), np.concatenate(owners)


def parity_bits(block: Block, hashes: np.ndarray, text: np.ndarray) -> list[bytes]:
    """One bit flipped for each shingle; the width is the power of two from twice the set's size up, 64 at least."""
    n = np.bincount(text, minlength=block.n)
    width = 64 << np.maximum(0, np.ceil(np.log2(np.maximum(1, 2 * n / 64))).astype(np.int64))
    base = np.concatenate([[0], np.cumsum(width // 8)])
    bit = (mix(hashes ^ U64(0x85EBCA77C2B2AE63)) % width[text].astype(U64)).astype(np.int64)
    held = np.zeros(base[-1], np.uint8)
    np.bitwise_xor.at(held, base[text] + bit // 8, np.left_shift(1, bit % 8).astype(np.uint8))
    raw = held.tobytes()
    return [raw[a:b] for a, b in zip(base[:-1], base[1:])]


OUT = "kind int, doc_id long, n long, h1 long, h2 long, bits binary, to long, ids binary, idx binary, vals binary"
OUT_SCHEMA = pa.schema([("kind", pa.int32()), *((c, pa.int64()) for c in ("doc_id", "n", "h1", "h2")), ("bits", pa.binary()), ("to", pa.int64()), *((c, pa.binary()) for c in ("ids", "idx", "vals"))])


def sketching(buckets: int, percent: int, shingle: int = SHINGLE):
    """Kind 0: one row for each document; kind 1: sketch keys packed by bucket; kind 2: documents of a batch that share a key."""

    def packed(docs: np.ndarray, low: np.ndarray) -> tuple[bytes, bytes, bytes]:
        names, idx = np.unique(docs, return_inverse=True)
        return packed_ids(names), planes(idx, 2 if len(names) < 65536 else 4), planes(low)

    def flush(ids: list, keys: list, owners: list) -> Iterator[pa.RecordBatch]:
        if not keys:
            return
        ids, key, owner = np.concatenate(ids), np.concatenate(keys), np.concatenate(owners)
        key = (bucket_of(key, buckets) << 32) | low_of(key)
        doc = ids[owner]
        o = np.lexsort((doc, key))
        key, doc = key[o], doc[o]
        fresh = np.ones(len(key), bool)
        fresh[1:] = (key[1:] != key[:-1]) | (doc[1:] != doc[:-1])
        key, doc = key[fresh], doc[fresh]
        first = np.concatenate([[True], key[1:] != key[:-1]])
        lo = np.flatnonzero(first)
        size = np.diff(np.append(lo, len(key)))
        rows = [(1, int(key[lo[a]] >> 32), packed(doc[lo[a:b]], key[lo[a:b]] & 0xFFFFFFFF)) for a, b in cuts(key[lo] >> 32)]
        # all documents of a key that several of this batch hold, with the least as representative
        many = np.repeat(size > 1, size)
        if many.any():
            rep = np.repeat(doc[lo], size)
            rows.append((2, 0, (planes(doc[many], 8), planes(rep[many], 8), planes(key[many], 8))))
        if rows:
            kind, to, parts = zip(*rows)
            n = len(rows)
            none = pa.nulls(n, pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(kind, pa.int32()), none, none, none, none, pa.nulls(n, pa.binary()), pa.array(to, pa.int64()), *(pa.array(c, pa.binary()) for c in zip(*parts))], schema=OUT_SCHEMA)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, keys, owners, size, base, seen = [], [], [], 0, 0, {}
        for rows, block in pieces(batches, "text", CACHE_BYTES):
            hashes, text = shingles(block, shingle)
            n = np.bincount(text, minlength=block.n)
            c = np.concatenate([[0], np.cumsum(n)])
            one = np.concatenate([[U64(0)], np.cumsum(hashes)])
            two = np.concatenate([[U64(0)], np.cumsum(mix(hashes ^ U64(0x94D049BB133111EB)))])
            h1, h2 = (one[c[1:]] - one[c[:-1]]).view(np.int64), (two[c[1:]] - two[c[:-1]]).view(np.int64)
            none = pa.nulls(block.n, pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(block.n, np.int32)), rows.column("doc_id"), pa.array(n, pa.int64()), pa.array(h1), pa.array(h2), pa.array(parity_bits(block, hashes, text), pa.binary()), pa.nulls(block.n, pa.int64()), none, none, none], schema=OUT_SCHEMA)
            # of identical sets in this batch one is enough, under the least id; a null id meets nothing
            usable = rows.column("doc_id").is_valid().to_numpy(zero_copy_only=False)
            own = numbers(rows.column("doc_id")).copy()
            ids.append(own)
            for i in np.flatnonzero(usable & (n > 0)).tolist():
                held, at = seen.setdefault((h1[i], h2[i]), (own, i))
                usable[i] = held is own and at == i
                held[at] = min(held[at], own[i])
            key, owner = sketched(block, hashes, text, percent)
            keep = usable[owner]
            keys.append(key[keep])
            owners.append(owner[keep] + base)
            size, base = size + len(block.buf), base + block.n
            if size >= FLUSH_BYTES:
                yield from flush(ids, keys, owners)
                ids, keys, owners, size, base, seen = [], [], [], 0, 0, {}
        yield from flush(ids, keys, owners)

    return run


def meeting(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
    """Documents that share a sketch key with another: key, doc, and the least document of the key."""
    ids, low = [], []
    for row in rows.select(["ids", "idx", "vals"]).to_pylist():
        table_ = unpacked_ids(row["ids"])
        ids.append(table_[indices(row, len(table_))])
        low.append(unplanes(row["vals"]))
    ids, low = np.concatenate(ids), np.concatenate(low)
    o = np.lexsort((ids, low))
    ids, low = ids[o], low[o]
    fresh = np.ones(len(ids), bool)
    fresh[1:] = (ids[1:] != ids[:-1]) | (low[1:] != low[:-1])
    ids, low = ids[fresh], low[fresh]
    lo = np.flatnonzero(np.concatenate([[True], low[1:] != low[:-1]]))
    size = np.diff(np.append(lo, len(low)))
    many = np.repeat(size > 1, size)
    return pa.table({"key": pa.array((low + (key[0].as_py() << 32))[many]), "doc": pa.array(ids[many]), "rep": pa.array(np.repeat(ids[lo], size)[many])})


def met_nearby(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of kind 2 as key, doc, rep."""
    for batch in batches:
        for i in range(batch.num_rows):
            doc, rep, key = (unplanes(batch.column(c)[i].as_py(), 8) for c in ("ids", "idx", "vals"))
            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(doc), pa.array(rep)], names=["key", "doc", "rep"])


def hamming_bound(a: bytes, b: bytes) -> int:
    """Hamming distance of two parity sketches, the wider folded to the narrower."""
    x, y = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
    return int(np.bitwise_count(folded(x, len(y)) ^ folded(y, len(x))).sum())


def folded(x: np.ndarray, words: int) -> np.ndarray:
    while x.shape[-1] > words:
        half = x.shape[-1] // 2
        x = x[..., :half] ^ x[..., half:]
    return x


def crossing(percent: int):
    """Pairs of one cell in different components whose sizes and Hamming bound allow a link."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        doc, comp, n, side = (rows.column(c).to_numpy() for c in ("doc", "component", "n", "side"))
        bits = rows.column("bits").to_pylist()
        first, second = [], []
        words = min((len(b) for b in bits), default=8) // 8
        narrow = np.array([folded(np.frombuffer(b, np.uint64), words) for b in bits]) if bits else np.empty((0, 1), np.uint64)
        same_block = key[1].as_py() == key[2].as_py()
        for i in range(len(doc)):
            if not same_block and side[i] != 0:
                continue
            other = comp != comp[i]
            other &= (doc > doc[i]) if same_block else (side == 1)
            small_, large = np.minimum(n, n[i]), np.maximum(n, n[i])
            other &= 100 * small_ >= percent * large
            at = np.flatnonzero(other)
            if len(at):
                # t |A u B| <= |A n B| means |A d B| <= (1 - t)/(1 + t) (|A| + |B|)
                far = np.bitwise_count(narrow[at] ^ narrow[i]).sum(axis=1)
                at = at[(100 + percent) * far <= (100 - percent) * (n[at] + n[i])]
                first.append(np.full(len(at), doc[i]))
                second.append(doc[at])
        a, b = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (first, second))
        return pa.table({"a": pa.array(np.minimum(a, b), pa.int64()), "b": pa.array(np.maximum(a, b), pa.int64())})

    return run


def crossing_small(percent: int):
    """The same for many keys of at most FEW documents each, all their pairs at once."""

    def run(home: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        key, doc, comp, n = (rows.column(c).to_numpy() for c in ("key", "doc", "component", "n"))
        bits = rows.column("bits").to_pylist()
        o = np.lexsort((doc, key))
        key, doc, comp, n = key[o], doc[o], comp[o], n[o]
        end = np.searchsorted(key, key, side="right")
        later = end - np.arange(len(key)) - 1
        first, second = np.repeat(np.arange(len(key)), later), ragged(np.arange(len(key)) + 1, later)
        use = (comp[first] != comp[second]) & (100 * np.minimum(n[first], n[second]) >= percent * np.maximum(n[first], n[second]))
        first, second = first[use], second[use]
        width = np.array([len(bits[i]) // 8 for i in o], np.int64)
        words = np.minimum(width[first], width[second])
        keep = np.zeros(len(first), bool)
        for w in np.unique(words).tolist():
            at = np.flatnonzero(words == w)
            held, spot = np.unique(np.concatenate([first[at], second[at]]), return_inverse=True)
            flat = np.array([folded(np.frombuffer(bits[o[i]], np.uint64), w) for i in held])
            for a in range(0, len(at), MATRIX // w):  # blocks of bounded size
                part = at[a : a + MATRIX // w]
                x, y = spot[a : a + len(part)], spot[len(at) + a : len(at) + a + len(part)]
                far = np.bitwise_count(flat[x] ^ flat[y]).sum(axis=1, dtype=np.int64)
                keep[part] = (100 + percent) * far <= (100 - percent) * (n[first[part]] + n[second[part]])
        pair = np.unique(np.stack([doc[first[keep]], doc[second[keep]]]), axis=1)
        return pa.table({"a": pa.array(pair[0], pa.int64()), "b": pa.array(pair[1], pa.int64())})

    return run


def verified(pairs: DataFrame, texts: DataFrame, percent: int, size: int = SHINGLE) -> DataFrame:
    """The pairs (a, b) whose shingle sets link; texts: doc_id, text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, block in pieces(iter([batch]), "text_a", CACHE_BYTES):
                sides = []
                for b in (block, Block.of(rows.column("text_b"))):
                    h, text = shingles(b, size)
                    sides.append((np.bincount(text, minlength=b.n), mix(h ^ mix(text.astype(U64)))))
                (n_a, a), (n_b, b) = sides
                shared = np.isin(a, b, assume_unique=True)
                both = np.bincount(np.repeat(np.arange(block.n), n_a)[shared], minlength=block.n)
                link = (both > 0) & (100 * both >= percent * (n_a + n_b - both))
                yield pa.RecordBatch.from_arrays([rows.column("a").filter(pa.array(link)), rows.column("b").filter(pa.array(link))], names=["a", "b"])

    ids = small(pairs.select(F.col("a").alias("doc_id")).unionAll(pairs.select(F.col("b").alias("doc_id"))).distinct())
    held = texts.join(ids, "doc_id", "left_semi")
    # a document of many pairs meets them in parts of FAN, with its text once for each
    fans = stored(pairs.groupBy("a").agg(F.count("*").alias("rows")).where(F.col("rows") > FAN).withColumn("parts", F.ceil(F.col("rows") / FAN).cast("int")))
    part = F.pmod(F.xxhash64("b"), F.coalesce("parts", F.lit(1))).cast("int")
    right = held.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b"))
    dealt = looked_up(pairs, fans, ["a"], "left").withColumn("part", part).drop("parts").join(right, "b")
    left = looked_up(held.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a")), fans, ["a"], "left").withColumn("part", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1))).drop("parts")
    return dealt.join(left, ["a", "part"]).select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long").distinct()


def shared(code_a: np.ndarray, text_a: np.ndarray, n_a: int, code_b: np.ndarray, text_b: np.ndarray, n_b: int) -> np.ndarray:
    """Shingles that every text of a has in common with every text of b; codes are 0, 1, ..."""
    top = int(max(code_a.max(initial=-1), code_b.max(initial=-1))) + 1
    # a shingle on one side only is in no intersection
    both = (np.bincount(code_a, minlength=top) > 0) & (np.bincount(code_b, minlength=top) > 0)
    rank = np.cumsum(both) - 1
    out, width, top = np.zeros((n_a, n_b)), max(1, MATRIX // max(n_a, n_b, 1)), int(both.sum())
    sides = []
    for code, text in ((code_a, text_a), (code_b, text_b)):
        code, text = rank[code[both[code]]], text[both[code]]
        o = np.argsort(code, kind="stable")
        sides.append((code[o], text[o]))
    for lo in range(0, top, width):
        w = min(width, top - lo)
        x = []
        for (code, text), n in zip(sides, (n_a, n_b)):
            a, b = np.searchsorted(code, [lo, lo + w])
            m = np.zeros((n, w), np.float32)
            m[text[a:b], code[a:b] - lo] = 1
            x.append(m)
        out += x[0] @ x[1].T
    return out.astype(np.int64)


def class_links(percent: int, size: int, pairs: bool):
    """One cell: all links between classes of a component, as pairs a, b or as each class's number of linked documents.

    A class may have several texts (a doc_id that repeats); it links if one of them does.
    """

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        rows = rows.sort_by([("component", "ascending"), ("side", "ascending"), ("class", "ascending")]).combine_chunks()
        comp, side, name, members = (rows.column(c).to_numpy() for c in ("component", "side", "class", "members"))
        halves = key[1].as_py() != key[2].as_py()
        block = Block.of(rows.column("text").combine_chunks())
        h, text = shingles(block, size)
        count = np.bincount(text, minlength=block.n)
        base = np.concatenate([[0], np.cumsum(count)])
        first, second = [], []
        starts = np.flatnonzero(np.concatenate([[True], comp[1:] != comp[:-1]]))
        for lo, hi in zip(starts, np.append(starts[1:], len(comp))):
            mid = lo + int((side[lo:hi] == 0).sum()) if halves else lo
            if halves and mid in (lo, hi):
                continue
            code = np.unique(h[base[lo] : base[hi]], return_inverse=True)[1]
            spans = ((lo, mid), (mid, hi)) if halves else ((lo, hi), (lo, hi))
            (a, na), (b, nb) = ((slice(base[x] - base[lo], base[y] - base[lo]), (x, y)) for x, y in spans)
            both = shared(code[a], text[base[na[0]] : base[na[1]]] - na[0], na[1] - na[0], code[b], text[base[nb[0]] : base[nb[1]]] - nb[0], nb[1] - nb[0])
            link = (both > 0) & (100 * both >= percent * (count[slice(*na), None] + count[None, slice(*nb)] - both))
            at = [x + np.flatnonzero(np.concatenate([[True], name[x + 1 : y] != name[x : y - 1]])) for x, y in (na, nb)]
            link = np.logical_or.reduceat(np.logical_or.reduceat(link, at[0] - na[0], axis=0), at[1] - nb[0], axis=1)
            if not halves:
                np.fill_diagonal(link, False)
            if pairs:
                i, j = np.nonzero(link if halves else np.triu(link))
                x, y = name[at[0]][i], name[at[1]][j]
                first.append(np.minimum(x, y))
                second.append(np.maximum(x, y))
            else:
                first.append(name[at[0]])
                second.append(link @ members[at[1]])
                if halves:
                    first.append(name[at[1]])
                    second.append(link.T @ members[at[0]])
        x, y = (np.concatenate(c) if c else np.empty(0, np.int64) for c in (first, second))
        return pa.table({"a": pa.array(x, pa.int64()), "b": pa.array(y, pa.int64())})

    return run


def classes(sets: DataFrame, components: DataFrame) -> DataFrame:
    """doc_id, class (least document of the same set), members, n, component; a document of several sets is a class alone."""
    known = sets.where("n > 0 and doc_id is not null").select("doc_id", "n", "h1", "h2").distinct()
    own = known.groupBy("doc_id").agg(F.count("*").alias("sets"), F.sum("n").alias("n"), F.min("h1").alias("h1"), F.min("h2").alias("h2"))
    plain = own.where("sets = 1").select("doc_id", "n", "h1", "h2")
    alike = stored(plain.groupBy("n", "h1", "h2").agg(F.min("doc_id").alias("class"), F.count("*").alias("members")).where("members > 1"))
    several = own.where("sets > 1").select("doc_id", F.col("doc_id").alias("class"), F.lit(1).cast("long").alias("members"), "n")
    shared_ = looked_up(plain, alike.withColumn("rows", F.col("members")), ["n", "h1", "h2"], "left")
    named = shared_.select("doc_id", F.coalesce("class", "doc_id").alias("class"), F.coalesce("members", F.lit(1).cast("long")).alias("members"), "n").unionAll(several)
    return named.join(components.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))


def compared(named: DataFrame, texts: DataFrame) -> DataFrame:
    """The texts of classes that share their component with another class, dealt to cells (home, x, y)."""
    reps = named.where("doc_id = class").select("class", "members", "n", "component")
    groups = reps.groupBy("component").agg(F.count("*").alias("size"), F.sum("n").alias("shingles")).where("size > 1")
    groups = groups.withColumn("blocks", F.ceil(F.greatest(F.col("size") / CELL, F.col("shingles") / CELL_SHINGLES)).cast("int"))
    many = stored(reps.join(groups, "component").select("class", "members", "component", "blocks", "n"))
    buckets = max(1, math.ceil((many.where("blocks = 1").agg(F.sum("n")).first()[0] or 0) / CELL_SHINGLES))
    alone = F.col("blocks") == 1
    own = F.pmod(F.xxhash64("class"), F.col("blocks")).cast("int")
    dealt = many.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    home = F.when(alone, F.pmod(F.xxhash64("component"), F.lit(buckets))).otherwise(F.col("component")).alias("home")
    x, y = (F.when(alone, -1).otherwise(f("own", "other")).alias(c) for c, f in (("x", F.least), ("y", F.greatest)))
    cells = dealt.select("class", "members", "component", home, x, y, F.when(F.col("own") <= F.col("other"), 0).otherwise(1).alias("side"))
    held = texts.join(small(many.select(F.col("class").alias("doc_id"))), "doc_id", "left_semi").withColumnRenamed("doc_id", "class")
    return held.join(cells, "class").select("home", "x", "y", "component", "side", "class", "members", "text")


def joined(docs: DataFrame, percent: int, id_column: str, text_column: str, size: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(texts: doc_id, text; sets: doc_id, n, h1, h2 and bits of every row; components: node, component of all linked documents)."""
    texts = docs.select(docs[id_column].cast("long").alias("doc_id"), as_text(docs, text_column).alias("text"))
    buckets = max(1, math.ceil(text_bytes(texts) / BUCKET_BYTES))
    out = stored(texts.mapInArrow(sketching(buckets, percent, size), OUT))
    sets = out.where("kind = 0").select("doc_id", "n", "h1", "h2", "bits")
    known = sets.where("n > 0 and doc_id is not null")
    # only sets that several documents have are looked up, so that copies of a third of all rows fill no single task
    same = stored(known.groupBy("n", "h1", "h2").agg(F.min("doc_id").alias("a"), F.count("*").alias("rows")).where("rows > 1"))
    exact = looked_up(known.select("doc_id", "n", "h1", "h2"), same, ["n", "h1", "h2"]).where("doc_id <> a").select("a", F.col("doc_id").alias("b")).distinct()
    # a copy has its class's component; only ids of several texts, which may lie in several classes, join the graph for it
    several = stored(known.select("doc_id", "n", "h1", "h2").distinct().groupBy("doc_id").agg(F.count("*").alias("sets")).where("sets > 1").select(F.col("doc_id").alias("b")))
    exact = stored(exact)
    bridges = exact.join(small(several), "b", "left_semi").select("a", "b")
    copies = exact.join(small(several), "b", "left_anti").select("a", "b")
    met = stored(out.where("kind = 1").select("to", "ids", "idx", "vals").groupBy("to").applyInArrow(meeting, "key long, doc long, rep long"))
    # the least of a batch has the least of all batches as representative, and so have the others of its batch
    near = out.where("kind = 2").select("ids", "idx", "vals").mapInArrow(met_nearby, "key long, doc long, rep long")
    over = met.select("key", F.col("doc").alias("rep"), F.col("rep").alias("top"))
    near = near.join(over, ["key", "rep"], "left").where("top is null or doc <> rep").select("key", "doc", F.coalesce("top", "rep").alias("rep"))
    # a copy shares every key of its class's least document, which stands for it
    met = stored(near.unionAll(met.select("key", "doc", "rep")).join(small(copies.select(F.col("b").alias("doc"))), "doc", "left_anti").select("key", "doc", "rep"))
    stars = stored(met.where("doc <> rep").groupBy("doc").agg(F.min("rep").alias("a")).select("a", F.col("doc").alias("b")))
    links = stored(bridges.unionAll(verified(stars, texts, percent, size)))
    parts = least_reachable(links)
    # keys that hold more than one component
    labelled = met.select("key", "doc").join(parts.withColumnRenamed("node", "doc"), "doc", "left").withColumn("component", F.coalesce("component", "doc"))
    sizes = labelled.groupBy("key", "component").agg(F.count("*").alias("size"), F.sum(F.xxhash64("doc").cast("decimal(38,0)")).alias("x"), F.sum(F.xxhash64("doc", F.lit(1)).cast("decimal(38,0)")).alias("y"))
    split = sizes.groupBy("key").agg(F.count("*").alias("components"), F.sum("size").alias("size"), F.max(F.struct("size", "component")).alias("top"), F.sum("x").alias("x"), F.sum("y").alias("y")).where("components > 1")
    # documents that are alike share many keys: of keys with the same documents (two sums of 64-bit hashes) one is enough
    split = split.groupBy("size", "x", "y").agg(F.min("key").alias("key"), F.max("top").alias("top"))
    split = stored(split.select("key", F.col("top.component").alias("main"), F.ceil(F.col("top.size") / CELL).cast("int").alias("blocks"), F.ceil((F.col("size") - F.col("top.size")) / CELL).cast("int").alias("rest"), "size", F.col("size").alias("rows")))
    open_ = stored(looked_up(labelled, split, ["key"]).dropDuplicates(["key", "doc"]))
    # of a doc_id that repeats, every different text is compared
    info = sets.groupBy("doc_id", "h1", "h2").agg(F.first("n").alias("n"), F.first("bits").alias("bits")).drop("h1", "h2").withColumnRenamed("doc_id", "doc")
    in_main = F.col("component") == F.col("main")
    open_ = open_.join(info, "doc")
    homes = max(1, math.ceil((split.where(F.col("size") <= FEW).agg(F.sum("size")).first()[0] or 0) / HOME_ROWS))
    few = open_.where(F.col("size") <= FEW).groupBy(F.pmod(F.xxhash64("key"), F.lit(homes))).applyInArrow(crossing_small(percent), "a long, b long")
    own = open_.where(F.col("size") > FEW).withColumn("own", F.pmod(F.xxhash64("doc"), F.when(in_main, F.col("blocks")).otherwise(F.col("rest"))).cast("int"))
    # blocks of the largest component have negative numbers and meet those of the rest only
    spots = F.when(in_main, F.transform(F.sequence(F.lit(0), F.col("rest") - 1), lambda i: F.struct((-1 - F.col("own")).alias("x"), i.alias("y"), F.lit(0).alias("side"))))
    spots = spots.otherwise(F.concat(F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda i: F.struct((-1 - i).alias("x"), F.col("own").alias("y"), F.lit(1).alias("side"))), F.transform(F.sequence(F.lit(0), F.col("rest") - 1), lambda i: F.struct(F.least("own", i).alias("x"), F.greatest("own", i).alias("y"), F.when(F.col("own") <= i, 0).otherwise(1).alias("side")))))
    cells = own.withColumn("spot", F.explode(spots)).select("key", "spot.x", "spot.y", "doc", "component", "n", "bits", "spot.side")
    cross = stored(cells.groupBy("key", "x", "y").applyInArrow(crossing(percent), "a long, b long").unionAll(few).distinct())
    late = verified(cross, texts, percent, size)
    found = least_reachable(stored(links.unionAll(late)))
    # classes with copies, by their least document
    heads = copies.groupBy("a").agg(F.count("*").alias("rows")).join(found.withColumnRenamed("node", "a"), "a", "left").select("a", "rows", F.coalesce("component", "a").alias("component"))
    of_copies = looked_up(copies, stored(heads), ["a"]).select(F.col("b").alias("node"), "component")
    return texts, sets, found.select("node", "component").unionAll(of_copies)


def linked(docs: DataFrame, percent: int = PERCENT, id_column: str = "doc_id", text_column: str = "text", size: int = SHINGLE) -> tuple[DataFrame, DataFrame]:
    """(documents: doc_id, n_shingles, component_id, n_links; links a, b: all between classes, and of each copy to its class)."""
    texts, sets, components = joined(docs, percent, id_column, text_column, size)
    named = stored(classes(sets, components))
    cells = compared(named, texts).groupBy("home", "x", "y")
    counts = cells.applyInArrow(class_links(percent, size, False), "a long, b long").groupBy(F.col("a").alias("class")).agg(F.sum("b").alias("others"))
    # a class of very many copies is looked up apart
    sized = stored(counts.join(named.where("doc_id = class").select("class", F.col("members").alias("rows")), "class"))
    degree = looked_up(named, sized, ["class"], "left").select("doc_id", "component", (F.col("members") - 1 + F.coalesce("others", F.lit(0))).alias("n_links"))
    found = sets.join(degree, "doc_id", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))
    copies = named.where("doc_id <> class").select(F.col("class").alias("a"), F.col("doc_id").alias("b"))
    return found, cells.applyInArrow(class_links(percent, size, True), "a long, b long").unionAll(copies)


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id, and n_links, the number of all documents that it links with."""
    return linked(table(spark, sf_dir, "documents"))[0]


ORACLE_SQL = f"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, md5(g) AS h FROM (SELECT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {SHINGLE} THEN [array_to_string(w, ' ')] ELSE [array_to_string(w[i:i + {SHINGLE - 1}], ' ') FOR i IN range(1, len(w) - {SHINGLE - 2})] END) AS g FROM d)),
c AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM s a JOIN s b ON a.h = b.h AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM p JOIN c cx ON cx.doc_id = x JOIN c cy ON cy.doc_id = y WHERE 100 * k >= {PERCENT} * (cx.n + cy.n - k)),
e AS MATERIALIZED (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r(doc, other) AS (SELECT x, y FROM e UNION SELECT r.doc, e.y FROM r JOIN e ON r.other = e.x)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_shingles, least(doc_id, coalesce(root, doc_id))::BIGINT AS component_id, coalesce(links, 0)::BIGINT AS n_links
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN (SELECT doc AS doc_id, min(other) AS root FROM r GROUP BY doc) USING (doc_id) LEFT JOIN (SELECT x AS doc_id, count(*) AS links FROM e GROUP BY x) USING (doc_id)
"""


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each component, by five-word shingles, the document with the least id stays."""
    components = joined(docs, STAGE_PERCENT, "doc_id", "text", STAGE_SHINGLE)[2]
    drop = components.where("node <> component").select(F.col("node").alias("doc_id"))
    return docs.join(small(drop), "doc_id", "left_anti").select(*docs.columns)
