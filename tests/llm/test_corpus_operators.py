"""Every operator against brute force on a table with nulls, empty and long texts, ties, repeated rows and clashing names."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from grove.llm import jaccard_join, media, mixing, piece_encoding, quality_classifier, quality_rules, substring_dedup, suffix_dedup, suffixes, token_counts, url_filters
from grove.llm.common import table
from grove.llm.components import least_reachable
from grove.llm.textblock import Block, pieces, sliding_min

SF = "/root/testdata/sf0.01"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key string, g int, row string, n long, score double, n_words int"


def texts() -> list[tuple]:
    rng = random.Random(5)
    vocabulary = ["alpha", "Béta", "gam", "δέλτα", "eps", "日本", "zeta,", "eta.", "theta", "io!", "x", "***"]
    say = lambda n: " ".join(rng.choice(vocabulary) + str(rng.randrange(40)) for _ in range(n))
    shared, lead = say(70), say(120)
    rows = [say(rng.randrange(1, 200)) for _ in range(25)]
    rows += [f"{say(9)} {shared}\n{say(12)}" for _ in range(6)]
    rows += [lead, lead, lead + " tail", "Tail " + lead.upper(), lead.replace(" ", "\t\n")]
    near = say(300).split(" ")
    for i in range(6):
        other = near[:]
        other[7 * i + 1] = f"edit{i}"
        rows.append(" ".join(other))
    rows += [None, "", " \n\t ", "one", "one", "two words", "Two WORDS", "ab " * 400, "x" * 700, "é" * 200, "\n".join(["same line here"] * 40), say(6000), "a\x00b\x00\x00", "tail zero\x00"]
    return [(i, t, [None, "en", "fr"][i % 3], [None, "src1", "src2", "src7"][i % 4], None, "k", 7, "r", 1, 0.5, 3) for i, t in enumerate(rows)]


@pytest.fixture(scope="module")
def rows():
    return texts()


@pytest.fixture(scope="module")
def docs(spark, rows):
    # repeated rows and a null id
    more = [rows[3], rows[3], (None, rows[0][1], "en", "src1", 1, "k", 7, "r", 1, 0.5, 3), (None, None, None, None, None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows + more, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(frame) -> dict:
    return {r["doc_id"]: r for r in frame.collect() if r["doc_id"] is not None}


def windows_held(items: dict[int, list], width: int) -> dict[int, list[bool]]:
    """Brute force: which items a window of a smaller document covers."""
    first: dict = {}
    for i in sorted(items):
        for p in range(len(items[i]) - width + 1):
            first.setdefault(tuple(items[i][p : p + width]), i)
    out = {}
    for i, x in items.items():
        gone = [False] * len(x)
        for p in range(len(x) - width + 1):
            if first[tuple(x[p : p + width])] < i:
                gone[p : p + width] = [True] * width
        out[i] = gone
    return out


def test_words_and_sliding_minimum():
    sample = [t[1] or "" for t in texts()]
    block = Block.of(pa.array(sample))
    words = block.words()
    assert words.count.tolist() == [len(WORD.findall(t)) for t in sample]
    buf = block.buf.tobytes()
    assert [buf[a:b].decode() for a, b in zip(words.start, words.end)] == [w for t in sample for w in WORD.findall(t)]
    h = np.random.default_rng(0).integers(0, 99, 200).astype(np.uint64)
    for w in (1, 2, 3, 7, 64, 200, 201):
        assert sliding_min(h, w).tolist() == [int(h[i : i + w].min()) for i in range(len(h) - w + 1)]
    cut = list(pieces(iter([pa.RecordBatch.from_pydict({"text": sample})]), "text", 100))
    assert sum(b.n for _, b in cut) == len(sample)


def test_suffix_array_and_interval_tree():
    rng = random.Random(1)
    for _ in range(60):
        parts = ["".join(rng.choice("ab" if rng.random() < 0.5 else "abcd") for _ in range(rng.randrange(1, 50))).encode() for _ in range(rng.randrange(1, 6))]
        data, start, end, before = b"".join(parts), [], [], []
        at = 0
        for p in parts:
            start += range(at, at + len(p))
            end += [at + len(p)] * len(p)
            before += [-1, *p[:-1]]
            at += len(p)
        text, s, e = np.frombuffer(data + bytes(8), np.uint8), np.array(start), np.array(end)
        order, lcp = suffixes.suffix_array(text, s, e)
        found = [data[a:b] for a, b in zip(s[order], e[order])]
        for i in range(1, len(found)):
            n = next((k for k, (x, y) in enumerate(zip(found[i - 1], found[i])) if x != y), min(len(found[i - 1]), len(found[i])))
            assert lcp[i] == n
        brute = {(lo, hi, int(lcp[lo + 1 : hi].min())) for lo in range(len(lcp)) for hi in range(lo + 2, len(lcp) + 1) if (m := lcp[lo + 1 : hi].min()) >= 3 and (lo == 0 or lcp[lo] < m) and (hi == len(lcp) or lcp[hi] < m)}
        assert {tuple(x) for x in suffixes.intervals(lcp, 3).tolist()} == brute
        _, nodes = suffixes.maximal_repeats(text, s, e, np.array(before), 3)
        keep = set()
        for lo, hi, d in brute:
            left = [before[k] for k in order[lo:hi]]
            if -1 in left or len(set(left)) > 1:
                keep.add((lo, hi, d))
        assert {tuple(x) for x in nodes.tolist()} == keep


def test_word_windows(spark, docs, rows, empty):
    found = by_id(substring_dedup.word_removals(docs))
    items = {r[0]: WORD.findall(r[1] or "") for r in rows}
    gone = windows_held(items, 50)
    assert any(map(any, gone.values()))
    for i, w in items.items():
        kept = " ".join(x for x, g in zip(w, gone[i]) if not g)
        assert (found[i]["n_words"], found[i]["n_removed"], found[i]["kept_text"]) == (len(w), sum(gone[i]), kept)
        covered = [s for s in range(len(w)) if any(a["start"] <= s < a["end"] for a in found[i]["spans"])]
        assert covered == [p for p, g in enumerate(gone[i]) if g]
    assert substring_dedup.word_removals(docs).where("doc_id is null and n_removed = 0").count() == 2
    assert substring_dedup.word_removals(empty).count() == 0
    narrow = by_id(substring_dedup.word_removals(docs, width=3))
    gone = windows_held(items, 3)
    assert {i: r["n_removed"] for i, r in narrow.items()} == {i: sum(g) for i, g in gone.items()}


def test_byte_windows(spark, docs, rows, empty):
    found = by_id(suffix_dedup.byte_removals(docs))
    items = {r[0]: list((r[1] or "").encode()) for r in rows}
    gone = windows_held(items, 50)
    for i, b in items.items():
        kept = bytes(x for x, g in zip(b, gone[i]) if not g)
        spans = sum(g and (p == 0 or not gone[i][p - 1]) for p, g in enumerate(gone[i]))
        r = found[i]
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"]), r["kept_sha256"]) == (len(b), sum(gone[i]), spans, kept, hashlib.sha256(kept).hexdigest())
    assert suffix_dedup.byte_removals(docs).count() == docs.count()
    assert suffix_dedup.byte_removals(empty).count() == 0
    stage = suffix_dedup.suffix_stage(spark, docs, SF)
    assert stage.columns == docs.columns and stage.count() == docs.count()
    assert stage.where("key <> 'k' or g <> 7 or row <> 'r'").count() == 0


def test_repeat_groups_have_all_occurrences(spark, docs, rows):
    data = {r[0]: (r[1] or "").encode() for r in rows}
    groups = suffix_dedup.repeat_groups(docs.where("doc_id is not null").dropDuplicates(["doc_id"])).collect()
    assert groups
    cover = collections.defaultdict(set)
    for g in groups:
        strings = {data[o["doc_id"]][o["start"] : o["start"] + g["length"]] for o in g["occurrences"]}
        assert len(strings) == 1 and g["length"] >= 50 and len({o["doc_id"] for o in g["occurrences"]}) == g["n_docs"] > 1
        for o in g["occurrences"]:
            cover[o["doc_id"]].update(range(o["start"], o["start"] + g["length"]))
    held = collections.defaultdict(set)
    for i, b in data.items():
        for p in range(len(b) - 49):
            held[b[p : p + 50]].add(i)
    for i, b in data.items():
        want = {q for p in range(len(b) - 49) if len(held[b[p : p + 50]]) > 1 for q in range(p, p + 50)}
        assert want == cover[i]


def test_media_round_trip(spark, docs, rows):
    base = docs.select("doc_id", "text")
    payload = media.payload_of
    from pyspark.sql import functions as F

    from grove.llm.common import as_text

    frame = base.select("doc_id", payload(as_text(base)).alias("payload"), F.octet_length(as_text(base)).cast("long").alias("n_bytes")).withColumn("digest", F.sha2("payload", 256))
    got = {r["digest"]: r for r in media.read_back(media.stored_media(frame)).collect()}
    for i, text, *_ in rows:
        raw = (text or "").encode()
        want = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
        r = got[hashlib.sha256(want).hexdigest()]
        assert (r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(want), hashlib.sha256(want).hexdigest(), zlib.crc32(want[-64:]))
        assert r["media_bytes"] == len(want) + 44 and r["media_sha256"] == hashlib.sha256(media.wav(want)).hexdigest()
    assert media.samples(media.wav(b"abc")) == b"abc"
    with pytest.raises(ValueError):
        media.samples(b"nothing")


def test_html_sequences_keep_order_and_captions(spark):
    digest = hashlib.sha256(b"p").hexdigest()
    html = f'<html><head><title>T</title><script>var x="<p>no</p>"</script></head><body><p>One &amp; <b>two</b></p><figure><img src="sha256:{digest}" alt="a"><figcaption>Cap <i>tion</i></figcaption></figure>three<br>four<img data-src="u.png" title="t"><audio src="s.wav"></audio></body></html>'
    items = media.sequence_of(html)
    assert [(x["kind"], x["text"], x["ref"], x["caption"]) for x in items] == [("text", "T", None, None), ("text", "One & two", None, None), ("image", None, f"sha256:{digest}", "Cap tion"), ("text", "three", None, None), ("text", "four", None, None), ("image", None, "u.png", "t"), ("audio", None, "s.wav", None)]
    assert [x["position"] for x in items] == list(range(7)) and items[2]["digest"] == digest
    pages = spark.createDataFrame([(1, html), (2, None), (3, "<p"), (4, "<img>")], "page_id long, html string")
    got = {r["page_id"]: r["items"] for r in media.sequences(pages).collect()}
    assert got[2] == [] and len(got[1]) == 7 and len(got[4]) == 1
    store = spark.createDataFrame([(digest, 1), (digest, 1)], "digest string, n_bytes long")
    found = media.resolved(media.sequences(pages), store, "page_id").collect()
    assert sorted((r["page_id"], r["position"], r["n_bytes"]) for r in found if r["digest"] == digest) == [(1, 2, 1)] and len(found) == 4
    assert media.sequences(table(spark, SF, "pages")).count() == 250


def test_surface_counts(spark, docs, rows, empty):
    ratio = np.zeros(1 << quality_rules.BITS)
    found = by_id(quality_rules.judged(docs.select("doc_id", "text"), ratio))
    for i, text, *_ in rows:
        text = text or ""
        w, lines = WORD.findall(text), [x for x in text.split("\n") if WORD.search(x)]
        grams = collections.Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        again = {p for k in range(len(w) - 2) if grams[tuple(w[k : k + 3])] > 1 for p in (k, k + 1, k + 2)}
        r = found[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(again))
        assert r["base_failed"] == (len(w) < 50 or 100 * len(again) > 50 * len(w)) and r["kept"] == (not r["base_failed"])
    assert quality_rules.judged(empty, ratio).count() == 0
    stage = quality_rules.quality_stage(spark, docs, SF)
    assert stage.columns == docs.columns and stage.where("n_words <> 3 or key <> 'k'").count() == 0
    assert quality_rules.quality_stage(spark, empty, SF).count() == 0


def test_ratio_by_hand(spark):
    frame = spark.createDataFrame([(1, "good good word"), (2, "bad bad"), (3, None)], "doc_id long, text string")
    trusted = spark.createDataFrame([(1,), (1,), (None,)], "doc_id long")
    ratio = quality_rules.log_ratio(frame, trusted)
    got = by_id(quality_rules.judged(frame, ratio))
    size = 1 << quality_rules.BITS
    # tokens: good 2, word 1, pairs good-good and good-word; the corpus also has bad 2 and bad-bad
    p = lambda n, total: math.log((n + 1) / (total + size))
    want = (2 * (p(2, 5) - p(2, 8)) + 3 * (p(1, 5) - p(1, 8))) / 5
    assert got[1]["llr"] == pytest.approx(want, rel=1e-9) and got[2]["llr"] < got[1]["llr"] and got[3]["llr"] == 0
    assert not quality_rules.log_ratio(frame, trusted.limit(0)).any()


def test_clean_documents_stay_and_junk_goes(spark):
    judged = quality_rules.op4_quality_rules(spark, SF).join(table(spark, SF, "labels"), "doc_id").where("not base_failed")
    good, bad = judged.where("quality = 1"), judged.where("quality = 0")
    assert good.where("not kept").count() == 0 and bad.where("kept").count() <= 0.1 * bad.count()


def test_classifier_on_held_out(spark, docs, empty):
    r = quality_classifier.op5_quality_classifier(spark, SF).join(table(spark, SF, "labels"), "doc_id").where("held_out").toPandas()
    assert (r["predicted"] == r["quality"]).mean() > 0.93
    good, bad = r[r["quality"] == 1]["score"].to_numpy(), r[r["quality"] == 0]["score"].to_numpy()
    assert (good[:, None] > bad[None, :]).mean() > 0.95
    weights = np.zeros((1 << quality_classifier.BITS) + 1)
    plain = quality_classifier.scored(docs.select("doc_id", "text"), weights)
    assert plain.count() == docs.count() and plain.where("score <> 0.5 or predicted <> 1").count() == 0
    assert quality_classifier.scored(empty, weights).count() == 0
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert not quality_classifier.train(docs.select("doc_id", "text"), none).any()


def test_best_paths_by_plain_recursion():
    words = piece_encoding.vocabulary()
    known = {r: words.score[i] for i, r in enumerate(words.raw) if words.score[i] > -np.inf}
    rng = random.Random(3)
    samples = ["", "a", "  a  b ", "Hello world.\nNext\tline", "日本語 𝔘 é", "x" * 90, "the " * 30, "<s> </s> <unk> <0x0A>", "ab" * 120, "\x00"] + ["".join(rng.choice("ab e thén日 ,") for _ in range(80)) for _ in range(30)]
    for text, ids in zip(samples, piece_encoding.encode_texts(samples)):
        assert piece_encoding.decoded(ids) == text
        if not text:
            assert ids == []
            continue
        data = b" " + text.encode()
        best = [0.0] + [-math.inf] * len(data)
        starts = [k for k in range(len(data)) if data[k] & 0xC0 != 0x80] + [len(data)]
        for a, b in zip(starts, starts[1:]):
            for e in range(a + 1, min(len(data), a + words.longest) + 1):
                if data[a:e] in known:
                    best[e] = max(best[e], best[a] + known[data[a:e]])
            if data[a:b] not in known:
                best[b] = max(best[b], best[a] + words.unknown)
        got, k = 0.0, 0
        while k < len(ids):
            if words.score[ids[k]] > -np.inf:
                got, k = got + words.score[ids[k]], k + 1
            else:  # the bytes of one unknown character
                lead = words.raw[ids[k]][0]
                got, k = got + words.unknown, k + (1 if lead < 0x80 else 2 if lead < 0xE0 else 3 if lead < 0xF0 else 4)
        assert got == pytest.approx(best[-1])


def test_giant_documents_by_the_scan(spark, docs, rows, empty):
    whole = by_id(piece_encoding.encoded(docs, chunk_bytes=1 << 30))
    cut = by_id(piece_encoding.encoded(docs, chunk_bytes=97))
    words = piece_encoding.vocabulary()
    worth = lambda ids: sum(max(words.score[i], words.unknown) for i in ids)
    for i, text, *_ in rows:
        assert whole[i]["round_trip"] and cut[i]["round_trip"] and whole[i]["n_tokens"] == len(whole[i]["ids"])
        assert worth(whole[i]["ids"]) == pytest.approx(worth(cut[i]["ids"])) and piece_encoding.decoded(cut[i]["ids"]) == (text or "")
    assert piece_encoding.encoded(docs, chunk_bytes=97).count() == docs.count()
    assert piece_encoding.encoded(empty).count() == 0


def test_max_plus_product():
    rng = np.random.default_rng(2)
    mats = [rng.integers(-9, 9, (4, 4)).astype(float) for _ in range(7)]
    found = piece_encoding.entry_scores(mats)
    total = np.array([0.0, -np.inf, -np.inf, -np.inf])
    for m, v in zip(mats, found):
        assert (v - v.max()).tolist() == (total - total.max()).tolist()
        total = (total[:, None] + m).max(axis=0)
    assert piece_encoding.chained([np.array([1, 0]), np.array([1, 1]), np.array([0, 1])]) == [0, 1, 0, 0]


@pytest.mark.parametrize("chunk", [97, 128, 512, 4096])
def test_tokens_do_not_depend_on_the_chunk_size(spark, docs, chunk):
    rng = random.Random(chunk)
    odd = ["ab" * 900, "a" * 1500, "aab" * 700, "日本日本" * 200, "".join(rng.choice("ab") for _ in range(2500)), "".join(rng.choice("the en") for _ in range(4000)), "  " * 500 + "x", "é" * 97 * 3]
    real = table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text")
    frame = real.unionAll(spark.createDataFrame([(10**6 + i, t) for i, t in enumerate(odd * 2)], "doc_id long, text string")).unionAll(docs.select("doc_id", "text"))
    whole = sorted((str(r["doc_id"]), r["ids"]) for r in piece_encoding.encoded(frame, chunk_bytes=1 << 30).collect())
    cut = sorted((str(r["doc_id"]), r["ids"]) for r in piece_encoding.encoded(frame, chunk_bytes=chunk).collect())
    assert cut == whole


def shingle_sets(rows) -> dict[int, frozenset]:
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    out = {}
    for i, text, *_ in rows:
        w = WORD.findall((text or "").translate(lower))
        out[i] = frozenset(tuple(w[k : k + 3]) for k in range(max(1, len(w) - 2))) if w else frozenset()
    return out


@pytest.mark.parametrize("cell", [jaccard_join.CELL, 3])
def test_jaccard_components(spark, docs, rows, empty, monkeypatch, cell):
    monkeypatch.setattr(jaccard_join, "CELL", cell)
    monkeypatch.setattr(jaccard_join, "FEW", 64 if cell > 3 else 1)  # with and without cells
    rng = random.Random(9)
    more = list(rows)
    for base in range(4):  # chains: neighbours link, ends may not
        words = [f"w{base}_{k}" for k in range(150)]
        for step in range(8):
            words[rng.randrange(150)] = f"s{base}_{step}"
            more.append((1000 + 100 * base + step, " ".join(words)))
    sets = shingle_sets(more)
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 90 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    extra = spark.createDataFrame([(r[0], r[1]) for r in more[len(rows) :]], "doc_id long, text string")
    found, links = jaccard_join.linked(docs.select("doc_id", "text").unionAll(extra))
    got = by_id(found)
    for i in ids:
        assert (got[i]["n_shingles"], got[i]["component_id"]) == (len(sets[i]), find(i)), i
    for r in links.collect():
        both = len(sets[r["a"]] & sets[r["b"]])
        assert 100 * both >= 90 * len(sets[r["a"]] | sets[r["b"]])
    assert jaccard_join.linked(empty)[0].count() == 0


def test_sketch_bounds():
    rng = random.Random(4)
    for _ in range(20):
        words = [f"w{k}" for k in range(rng.randrange(20, 300))]
        other = words[:]
        for _ in range(rng.randrange(1, 4)):
            other[rng.randrange(len(other))] = "z"
        block = Block.of(pa.array([" ".join(words), " ".join(other)]))
        h, t = jaccard_join.shingles(block)
        a, b = set(h[t == 0].tolist()), set(h[t == 1].tolist())
        bits = jaccard_join.parity_bits(block, h, t)
        assert jaccard_join.hamming_bound(*bits) <= len(a ^ b)
        keys, owner = jaccard_join.sketched(block, h, t, 90)
        if 100 * len(a & b) >= 90 * len(a | b) and a != b:
            assert set(keys[owner == 0].tolist()) & set(keys[owner == 1].tolist())


def test_components_of_a_long_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(500, 501), (501, 500), (7, 7)], "a long, b long")
    got = {r["node"]: r["component"] for r in least_reachable(links).collect()}
    assert got == {i: 0 for i in range(201)} | {500: 500, 501: 500}


def test_rollups(spark, docs, rows):
    counts = token_counts.counted(docs)
    got = {r["doc_id"]: r for r in counts.collect() if r["doc_id"] is not None}
    encode = token_counts.byte_pair_encoder(token_counts.RANKS).encode_ordinary
    for i, text, *_ in rows:
        assert (got[i]["n_words"], got[i]["n_bytes"], got[i]["n_pairs"]) == (len(WORD.findall(text or "")), len((text or "").encode()), len(encode(text or "")))
    ledger = token_counts.Rollup(spark, token_counts.scratch(spark))
    assert ledger.totals().count() == 0
    few = counts.where("doc_id < 10")
    assert ledger.commit("b1", token_counts.inserts(few, "v1", "n_words"))
    before = sorted(map(tuple, ledger.totals().collect()))
    assert not ledger.commit("b1", token_counts.inserts(counts, "v1", "n_words"))
    assert sorted(map(tuple, ledger.totals().collect())) == before
    ledger.commit("b2", token_counts.revisions(few, "v1", "n_words", "n_pairs"))
    ledger.commit("b3", token_counts.deletes(few.where("doc_id < 5"), "v1", "n_pairs"))
    want = collections.Counter()
    for r in got.values():
        if 5 <= r["doc_id"] < 10:
            want[r["source"], r["lang"]] += r["n_pairs"]
    assert {(r["source"], r["lang"]): r["n_tokens"] for r in ledger.totals().collect() if r["n_docs"]} == dict(want)
    assert ledger.batches() == ["b1", "b2", "b3"]


def test_rollup_query_by_brute_force(spark):
    docs = table(spark, SF, "documents").collect()
    encode = token_counts.byte_pair_encoder(token_counts.RANKS).encode_ordinary
    want = collections.defaultdict(lambda: [0, 0])
    for r in docs:
        for version, n in (("words-1", len(WORD.findall(r["text"]))), ("byte-bpe-50k", len(encode(r["text"])))):
            cell = want[r["source"], r["lang"], version]
            cell[0] += 1
            cell[1] += n
    got = {(r["source"], r["lang"], r["version"]): [r["n_docs"], r["n_tokens"]] for r in token_counts.op8_token_counts(spark, SF).collect()}
    assert got == dict(want)


URLS = ["http://a.com/en/1", "https://COM/en/", "x://example.com/en/77?q#f", "http://b.example.com/EN/7", "http://notcom/en/1", "http://xcom/en/", "ftp://a.net/de/x", "http://example.net/de/8", "http://example.net/de/9", "http://o.org/es/#", "http://o.org?/es/", "//no/scheme", "", None, "http://", "http://foo.org/x.com/en/1", "a://b://c.com/en/", "http://ä.com/en/é", "http://com:80/en/", "http://z.com/en" + "/y" * 3000]


def test_url_rules(spark, empty):
    pages = spark.createDataFrame([(i, u, "extra") for i, u in enumerate(URLS)] + [(0, URLS[0], "again")], "page_id long, url string, rule string")
    got = url_filters.filtered(pages).collect()
    assert len(got) == len(URLS) + 1
    for r in got:
        u = URLS[r["page_id"]] or ""
        m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", u)
        host, path = ("".join(c.lower() if "A" <= c <= "Z" else c for c in m[1]), m[2]) if m else ("", "")
        fits = [x for x in url_filters.RULES if (host == x.host or host.endswith("." + x.host)) and path.startswith(x.path)]
        best = max(fits, key=lambda x: len(x.name), default=None)
        assert (r["host"], r["path"], r["rule"], r["verdict"]) == (host, path, best and best.name, best.verdict if best else "allow"), u
    assert url_filters.filtered(pages.limit(0)).count() == 0


def test_many_globs_over_several_words():
    rules = [url_filters.Rule("block", f"h{i}.org", f"/a{i}/*/b?") for i in range(30)] + [url_filters.Rule("allow", "w*.net", "/")]
    machine = url_filters.Automaton(rules)
    assert machine.words > 3
    urls = ["h3.org/a3/x/b1", "q.h29.org/a29/long/b!/more", "h3.org/a3/x/y/b1", "h3.org/a4/x/b1", "wild.net/", "s.wild.net/p", "net/", ""]
    best = machine.best(Block.of(pa.array(urls)))
    names = [machine.rules[b].host if b >= 0 else None for b in best]
    assert names == ["h3.org", "h29.org", None, None, "w*.net", "w*.net", None, None]


def test_budgets_go_to_siblings_first(spark):
    leaves = spark.createDataFrame([("d0", "en", "a", 10), ("d0", "fr", "b", 1000), ("d1", "en", "c", 1000), ("d1", "xx", "d", 0), ("d2", "en", "e", 5)], "domain string, lang string, source string, tokens long")
    got = {r["source"]: r["budget"] for r in mixing.leaf_budgets(leaves, 50, 1).collect()}
    total = 2015 * 50 // 100
    assert sum(got.values()) == total
    # d2 (weight 2 of 9) holds 5 only: d0 and d1 share the rest 4 : 3; en of d0 holds 10, so fr gets the rest of d0's share
    assert got["e"] == 5 and got["a"] == 10 and got["d"] == 0
    assert abs((got["a"] + got["b"]) / got["c"] - 4 / 3) < 0.01
    assert {r["budget"] for r in mixing.leaf_budgets(leaves, 500, 1).collect()} == {10, 1000, 0, 5}


def test_prefixes_fill_the_budget(spark, docs, rows, empty):
    got = mixing.mixed(docs).collect()
    assert len(got) == docs.count()
    total = sum(r["n_tokens"] for r in got)
    assert sum(r["take_tokens"] for r in got) == min(total * mixing.BUDGET_PERCENT // 100, total * mixing.MAX_EPOCHS)
    for r in got:
        assert r["take_tokens"] == r["full_epochs"] * r["n_tokens"] + r["partial_tokens"] and 0 <= r["partial_tokens"] <= r["n_tokens"]
    again = mixing.mixed(docs.repartition(7)).collect()
    assert sorted(map(str, again)) == sorted(map(str, got))
    assert mixing.mixed(empty).count() == 0
    stage = mixing.mixing_stage(spark, docs, SF)
    assert stage.columns == docs.columns and 0 < stage.count() <= docs.count()


def test_pipeline_on_awkward_rows(spark, docs, empty):
    import corpus_pipeline
    from grove.llm.common import stored

    for start in (docs, empty):
        kept = start
        for name, stage in corpus_pipeline.STAGES:
            before = kept
            kept = stored(stage(spark, kept, SF))
            if name != corpus_pipeline.STAGES[-1][0]:
                assert kept.columns == before.columns and kept.count() <= before.count()
        assert kept.where("not round_trip").count() == 0


def test_pipeline_stages_by_brute_force(spark):
    """Each stage judged on its own input: what the quality rules and the join let through at sf0.001."""
    import corpus_pipeline
    from grove.llm.common import stored

    sf = "/root/testdata/sf0.001"
    docs = table(spark, sf, "documents")
    ok = stored(corpus_pipeline.STAGES[0][1](spark, docs, sf))
    labels = {r["doc_id"]: r["quality"] for r in table(spark, sf, "labels").collect()}
    kept = {r["doc_id"]: r["text"] for r in ok.collect()}
    assert all(len(WORD.findall(t)) >= 50 for t in kept.values())
    long_good = [r["doc_id"] for r in docs.collect() if labels.get(r["doc_id"]) == 1 and len(WORD.findall(r["text"])) >= 50]
    assert sum(i not in kept for i in long_good) <= 0.02 * len(long_good)
    unique = corpus_pipeline.STAGES[1][1](spark, ok, sf)
    sets = shingle_sets_of(sorted(kept.items()), 5)
    left = {r["doc_id"] for r in unique.collect()}
    linked = lambda a, b: sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])
    assert not any(linked(a, b) for a in left for b in left if a < b)
    assert all(any(linked(a, b) for b in sets if b != a) for a in sets if a not in left)


def shingle_sets_of(rows, size: int) -> dict[int, frozenset]:
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    words = {i: WORD.findall((text or "").translate(lower)) for i, text, *_ in rows}
    return {i: frozenset(tuple(w[k : k + size]) for k in range(max(1, len(w) - size + 1))) if w else frozenset() for i, w in words.items()}


def test_near_duplicate_stage_takes_five_word_shingles(spark):
    rng = random.Random(3)
    rows = []
    for base in range(6):  # copies with scattered substitutions: 0.77 to 0.97 by five words
        words = [f"b{base}w{rng.randrange(10**6)}" for _ in range(300)]
        rows.append((100 * base, " ".join(words)))
        for k, edits in enumerate((1, 5, 6, 7, 9), 1):
            other = words[:]
            for e in range(edits):
                other[11 + (280 // edits) * e] = f"edit{base}_{k}_{e}"
            rows.append((100 * base + k * (10 if base % 2 else 1), " ".join(other)))
    rows += [(900, "a b c"), (901, "A B C"), (902, "a b d"), (903, ""), (904, None)]
    sets = shingle_sets_of(rows, 5)
    near = lambda a, b: bool(sets[a]) and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])
    least = {i: i for i in sets}
    for _ in sets:
        least = {i: min(least[j] for j in sets if j == i or near(i, j)) for i in sets}
    kept = jaccard_join.near_duplicate_stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), SF)
    assert {r["doc_id"] for r in kept.collect()} == {i for i in sets if least[i] == i}
    assert near(0, 3)
    three = shingle_sets_of(rows, 3)
    assert 100 * len(three[0] & three[3]) < 90 * len(three[0] | three[3])  # the old rule kept this copy


def test_near_duplicate_stage_by_brute_force_of_five_words(spark):
    import corpus_pipeline
    from grove.llm.common import stored

    sf = "/root/testdata/sf0.001"
    ok = stored(corpus_pipeline.STAGES[0][1](spark, table(spark, sf, "documents"), sf))
    sets = shingle_sets_of([(r["doc_id"], r["text"]) for r in ok.collect()], 5)
    left = {r["doc_id"] for r in corpus_pipeline.STAGES[1][1](spark, ok, sf).collect()}
    near = lambda a, b: sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])
    assert not any(near(a, b) for a in left for b in left if a < b)
    assert all(any(near(a, b) for b in sets if b != a) for a in sets if a not in left)


@pytest.mark.parametrize("cell", [jaccard_join.CELL, 3])
def test_all_links_are_counted(spark, docs, rows, monkeypatch, cell):
    monkeypatch.setattr(jaccard_join, "CELL", cell)
    monkeypatch.setattr(jaccard_join, "FEW", 64 if cell > 3 else 1)
    rng = random.Random(12)
    more = []
    for base in range(3):  # near copies, all pairs link or not by chance; each may come several times
        words = [f"v{base}_{k}" for k in range(160)]
        for step in range(12):
            other = words[:]
            for e in range(rng.randrange(4)):
                other[rng.randrange(160)] = f"e{base}_{step}_{e}"
            more += [(2000 + 100 * base + 5 * step + c, " ".join(other)) for c in range(rng.randrange(1, 4))]
    every = [(r[0], r[1]) for r in rows] + more
    sets = shingle_sets_of(every, 3)
    near = {i: {j for j in sets if j != i and sets[i] & sets[j] and 100 * len(sets[i] & sets[j]) >= 90 * len(sets[i] | sets[j])} for i in sets}
    found, links = jaccard_join.linked(docs.select("doc_id", "text").unionAll(spark.createDataFrame(more, "doc_id long, text string")))
    assert {i: r["n_links"] for i, r in by_id(found).items()} == {i: len(near[i]) for i in sets}
    least = {i: min(j for j in sets if j == i or (sets[j] and sets[j] == sets[i])) for i in sets}
    want = {(i, j) for i in sets for j in near[i] if i < j and (least[i], least[j]) == (i, j)} | {(least[i], i) for i in sets if least[i] != i}
    got = [tuple(r) for r in links.collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert max(len(n) for n in near.values()) > 5


def test_rollup_covers_every_document(spark, tmp_path):
    import duckdb

    base = table(spark, SF, "documents").select("doc_id", "text", "lang", "source")
    odd = spark.createDataFrame([(10**6 + i, t, None, None) for i, t in enumerate([None, "", "", "one two", "one two", None])], base.schema)
    base.unionAll(odd).write.parquet(f"{tmp_path}/documents.parquet")
    docs = table(spark, str(tmp_path), "documents").collect()
    encode = token_counts.byte_pair_encoder(token_counts.RANKS).encode_ordinary
    want = collections.defaultdict(lambda: [0, 0])
    for r in docs:
        text = r["text"] or ""
        for version, n in (("words-1", len(WORD.findall(text))), ("byte-bpe-50k", len(encode(text)))):
            cell = want[r["source"] or "", r["lang"] or "", version]
            cell[0] += 1
            cell[1] += n
    got = {(r["source"], r["lang"], r["version"]): [r["n_docs"], r["n_tokens"]] for r in token_counts.op8_token_counts(spark, str(tmp_path)).collect()}
    assert got == dict(want)
    with duckdb.connect() as con:
        con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{tmp_path}/documents.parquet/*.parquet')")
        words = {r[:3]: list(r[3:]) for r in con.execute(token_counts.WORDS_SQL).fetchall()}
    assert words == {k: v for k, v in got.items() if k[2] == "words-1"}


def test_all_texts_of_a_repeated_id_link(spark):
    rng = random.Random(8)
    rows, near = [], collections.defaultdict(set)
    for k in range(4):  # one id with three texts of very different length, each near to another document's
        owner = 50 + k
        for part, n in enumerate((60, 200, 700)):
            words = [f"r{k}_{part}_{rng.randrange(10**6)}" for _ in range(n)]
            other = 10 * k + part
            rows += [(other, " ".join(words)), (owner, " ".join(words[:-1] + ["end"]))]
            near[owner].add(other)
            near[other].add(owner)
    rng.shuffle(rows)
    found, links = jaccard_join.linked(spark.createDataFrame(rows, "doc_id long, text string").repartition(3))
    for r in found.collect():
        assert (r["component_id"], r["n_links"]) == (10 * (r["doc_id"] - 50) if r["doc_id"] >= 50 else r["doc_id"] // 10 * 10, len(near[r["doc_id"]])), r
    assert {tuple(r) for r in links.collect()} == {(i, j) for i in near for j in near[i] if i < j}


def test_media_store_is_written_once_a_digest(spark, monkeypatch):
    written = []
    keep = media.stored if hasattr(media, "stored") else None
    monkeypatch.setattr(media, "stored", lambda frame: written.append(keep(frame)) or written[-1], raising=False)
    got = media.op3_media_columns(spark, SF).collect()
    docs = table(spark, SF, "documents").collect()
    assert len(written) == 1 and len(got) == len(docs)
    digests = [r["digest"] for r in written[0].select("digest").collect()]
    assert len(digests) == len(set(digests)) == len({r["text"] for r in docs}) < len(docs)
    text = {r["doc_id"]: r["text"].encode() for r in docs}
    for r in got:
        raw = text[r["doc_id"]]
        assert r["payload_sha256"] == hashlib.sha256(raw + bytes(-len(raw) % 64 or (0 if raw else 64))).hexdigest()


def plain_leader(examples: list[tuple[dict, int]], epochs: int) -> dict:
    """Follow-the-regularised-leader, one coordinate at a time in plain Python."""
    q = quality_classifier
    z, n = collections.defaultdict(float), collections.defaultdict(float)

    def weight(i):
        if abs(z[i]) <= q.L1:
            return 0.0
        return (math.copysign(q.L1, z[i]) - z[i]) / ((q.BETA + math.sqrt(n[i])) / q.ALPHA + q.L2)

    for _ in range(epochs):
        for x, y in examples:
            w = {i: weight(i) for i in x}
            p = 1 / (1 + math.exp(-sum(w[i] * v for i, v in x.items())))
            for i, v in x.items():
                g = (p - y) * v
                z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / q.ALPHA * w[i]
                n[i] += g * g
    return {i: weight(i) for i in list(z)}


def test_leader_by_a_plain_loop():
    rng = np.random.default_rng(6)
    examples = []
    for k in range(40):
        at = np.append(np.sort(rng.choice(60, 12, replace=False)), 1 << 6)
        examples.append((at, np.append(rng.random(12), 1.0), k % 2))
    found = quality_classifier.follow_leader(examples, bits=6, epochs=3)
    want = plain_leader([(dict(zip(at.tolist(), x.tolist())), y) for at, x, y in examples], 3)
    assert found == pytest.approx([want.get(i, 0.0) for i in range(65)]) and np.abs(found).max() > 0.01


def test_classifier_features_by_a_plain_count():
    """Every distinct n-gram of one to three words has one bucket, weighed by 1 + ln of its count, at unit length."""
    rng = random.Random(2)
    samples = ["", "one", "One one", "a b a b a b", " ".join(rng.choice("abc") + rng.choice("xyz") for _ in range(300))]
    block = Block.of(pa.array(samples))
    text, bucket, weight = quality_classifier.features(block, bits=40)
    lower = [[w.lower() for w in WORD.findall(t)] for t in samples]
    for i, w in enumerate(lower):
        count = collections.Counter(tuple(w[k : k + n]) for n in (1, 2, 3) for k in range(len(w) - n + 1))
        raw = sorted(1 + math.log(c) for c in count.values())
        length = math.sqrt(sum(v * v for v in raw))
        assert sorted(weight[text == i].tolist()) == pytest.approx([v / length for v in raw])
        assert len(set(bucket[text == i].tolist())) == len(count)


def test_classifier_ignores_clashing_columns(spark, docs):
    """Only doc_id and text are read: score, n and row of the input change nothing."""
    rng = np.random.default_rng(1)
    weights = rng.normal(size=(1 << quality_classifier.BITS) + 1)
    full = sorted((str(r["doc_id"]), r["score"]) for r in quality_classifier.scored(docs, weights).collect())
    assert full == sorted((str(r["doc_id"]), r["score"]) for r in quality_classifier.scored(docs.select("doc_id", "text"), weights).collect())
    labels = spark.createDataFrame([(1, 1, 9.0), (1, 0, 9.0), (2, None, 9.0), (None, 1, 9.0), (10**9, 1, 9.0)], "doc_id long, quality int, score double")
    assert quality_classifier.train(docs, labels).shape == ((1 << quality_classifier.BITS) + 1,)


def test_of_two_writers_of_a_batch_one_commits(spark):
    ledger = token_counts.Rollup(spark, token_counts.scratch(spark))
    rows = spark.createDataFrame([("s", "en", "v", 1, 5)], "source string, lang string, version string, n_docs long, n_tokens long")
    late = f"{ledger.path}/_staged-late"
    rows.write.parquet(late)
    assert ledger.commit("b", rows)
    assert not ledger._moved(ledger._at(late), ledger._at(f"{ledger.path}/batch=b"))
    assert [tuple(r) for r in ledger.totals().collect()] == [("s", "en", "v", 1, 5)] and ledger.batches() == ["b"]


@pytest.mark.parametrize("most", [10**6, 1])
def test_lookups_by_broadcast_and_by_weight_agree(spark, monkeypatch, most):
    from grove.llm import common

    monkeypatch.setattr(common, "HEAVY", 100)
    rows = spark.range(900).selectExpr("if(id < 600, 0, id % 5) k", "id d")
    found = spark.createDataFrame([(0, "zero", 660), (3, "three", 60), (9, "none", 0)], "k long, v string, rows long")
    got = common.looked_up(rows, found, ["k"], "left", most=most)
    assert got.columns == ["k", "d", "v"]
    assert got.count() == 900 and got.where("v is null").count() == 180 and got.where("(k = 0) <> (v = 'zero')").count() == 0
    assert common.looked_up(rows, found, ["k"], most=most).count() == 720


def test_components_beyond_a_broadcast(spark, monkeypatch):
    from grove.llm import common, components

    monkeypatch.setattr(components, "BROADCAST_ROWS", 3)
    monkeypatch.setattr(common.looked_up, "__defaults__", ("inner", "rows", 3))
    monkeypatch.setattr(common, "HEAVY", 5)
    links = spark.createDataFrame([(i, i + 1) for i in range(20)] + [(100, 100 + i) for i in range(1, 30)] + [(500, 501)], "a long, b long")
    got = {r["node"]: r["component"] for r in least_reachable(links).collect()}
    assert got == {i: 0 for i in range(21)} | {100 + i: 100 for i in range(30)} | {500: 500, 501: 500}


@pytest.mark.parametrize("fan_in", [1, 3])
def test_runs_that_meet_in_two_levels(spark, docs, rows, monkeypatch, fan_in):
    from grove.llm import repeats

    monkeypatch.setattr(repeats, "GROUP_BYTES", 4_000)
    monkeypatch.setattr(repeats, "RUN_BYTES", 20_000)
    monkeypatch.setattr(repeats, "FAN_IN", fan_in)
    more = [(5000 + i, rows[27][1] + f" own{i}") for i in range(30)]
    frame = docs.select("doc_id", "text").unionAll(spark.createDataFrame(more, "doc_id long, text string"))
    every = [(r[0], r[1]) for r in rows] + more
    found = by_id(suffix_dedup.byte_removals(frame))
    gone = windows_held({i: list((t or "").encode()) for i, t in every}, 50)
    assert {i: r["n_removed"] for i, r in found.items()} == {i: sum(g) for i, g in gone.items()}
    found = by_id(substring_dedup.word_removals(frame))
    gone = windows_held({i: WORD.findall(t or "") for i, t in every}, 50)
    assert {i: r["n_removed"] for i, r in found.items()} == {i: sum(g) for i, g in gone.items()}


def test_mixing_narrows_to_the_same_prefix(spark, docs, monkeypatch):
    assert [mixing.steps_for(n) for n in (0, 10**4, 10**6, 10**10)] == [1, 1, 2, 5]
    want = sorted(map(str, mixing.mixed(docs).collect()))
    for last in (1, 4):  # more narrowing steps
        monkeypatch.setattr(mixing, "LAST_ROWS", last)
        assert sorted(map(str, mixing.mixed(docs).collect())) == want


def test_mixing_stage_keeps_columns_that_clash(spark, docs):
    odd = docs.withColumnRenamed("key", "__row_key").withColumnRenamed("row", "n_tokens").withColumnRenamed("g", "domain")
    kept = mixing.mixing_stage(spark, odd, SF)
    assert kept.columns == odd.columns and kept.where("__row_key <> 'k' or n_tokens <> 'r' or domain <> 7").count() == 0


def test_an_id_that_many_rows_repeat_fills_many_groups(spark, rows, monkeypatch):
    from grove.llm import repeats

    monkeypatch.setattr(repeats, "GROUP_BYTES", 2_000)
    shared = rows[25][1]
    frame = spark.createDataFrame([(1, shared), *[(5, f"own{i} {shared} end{i}") for i in range(20)], (9, shared)], "doc_id long, text string").repartition(2)
    plan = repeats.Plan(frame, suffix_dedup.unit())
    assert plan.docs.where("doc_id = 5").select("g").distinct().count() > 3
    for r in suffix_dedup.byte_removals(frame).collect():
        lost = len(shared.encode()) if r["doc_id"] > 1 else 0
        assert lost <= r["n_removed"] <= lost + 2 * 20, r["doc_id"]


def test_media_query_by_brute_force(spark):
    sf = "/root/testdata/sf0.001"
    text = {r["doc_id"]: r["text"].encode() for r in table(spark, sf, "documents").collect()}
    for r in media.op3_media_columns(spark, sf).collect():
        raw = text[r["doc_id"]]
        want = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
        counts = collections.Counter(want)
        mode = min(counts, key=lambda v: (-counts[v], v))
        crossings = sum((a >= 128) != (b >= 128) for a, b in zip(want, want[1:]))
        assert r["feature"] == f"n={len(want)};sum={sum(want)};sumsq={sum(v * v for v in want)};crossings={crossings};mode={mode};distinct={len(counts)}"
        assert (r["n_bytes"], r["payload_bytes"], r["tail_crc32"], r["media_bytes"]) == (len(raw), len(want), zlib.crc32(want[-64:]), len(want) + 44)
        assert r["payload_sha256"] == hashlib.sha256(want).hexdigest() and r["media_sha256"] == hashlib.sha256(media.wav(want)).hexdigest()


def test_real_pages_keep_their_reading_order(spark):
    """Interleaved items of pages.html against a plain search for the texts in the source."""
    import html

    sf = "/root/testdata/sf0.001"
    source = {r["page_id"]: r["html"] for r in table(spark, sf, "pages").collect()}
    seen = 0
    for r in media.sequences(table(spark, sf, "pages")).collect():
        at, flat = 0, " ".join(html.unescape(re.sub(r"<[^>]*>", " ", source[r["page_id"]])).split())
        for k, item in enumerate(r["items"]):
            assert item["position"] == k
            if item["kind"] == "text":
                first = item["text"].split()[0]
                found = flat.find(first, at)
                assert found >= 0, (r["page_id"], item["text"][:60])
                at, seen = found, seen + 1
    assert seen > 100


def test_clashing_column_names_change_nothing(spark, docs):
    odd = docs.withColumnRenamed("key", "digest").withColumnRenamed("row", "payload").withColumnRenamed("score", "n_pairs").withColumnRenamed("n_words", "host")
    strip = lambda frame: sorted(map(str, frame.collect()))
    assert strip(token_counts.counted(odd)) == strip(token_counts.counted(docs))
    assert strip(piece_encoding.encoded(odd).select("doc_id", "n_tokens")) == strip(piece_encoding.encoded(docs).select("doc_id", "n_tokens"))
    pages = spark.createDataFrame([(1, "http://a.com/en/1", "x", "y", 3)], "page_id long, url string, host string, verdict string, path int")
    assert url_filters.filtered(pages).count() == 1
    html = spark.createDataFrame([(1, "<p>t</p>", "q")], "page_id long, html string, items string")
    assert media.sequences(html).columns == ["page_id", "items"]
