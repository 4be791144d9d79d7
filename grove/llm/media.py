"""Media columns: documents as ordered sequences of text and media, payloads joined by digest.

HTML is parsed to an array of structs in reading order; a media item keeps its
reference, digest, caption and position, so captions stay with their media whatever
is joined later.  Payloads live in a store keyed by SHA-256 digest, one row for each
distinct payload, as 8-bit mono WAV samples; references find them by an equi-join on
the digest.

Defined results: null HTML has no items and a null text is empty; a reference without a digest, or with one
that the store lacks, keeps its place with null features; repeated rows are kept.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import as_text, small, stored, table

UNIT, RATE = 64, 8000
MEDIA_TAGS = {"img": "image", "audio": "audio", "video": "video", "source": "source"}
SKIPPED = {"script", "style", "template", "noscript"}
BLOCKS = {"p", "div", "h1", "h2", "h3", "h4", "h5", "h6", "li", "ul", "ol", "table", "tr", "td", "th", "article", "section", "header", "footer", "nav", "main", "aside", "figure", "blockquote", "pre", "br", "hr", "title", "body", "head", "html"}
ITEM = "position int, kind string, text string, ref string, digest string, caption string"
ITEMS = pa.list_(pa.struct([("position", pa.int32()), *((c, pa.string()) for c in ("kind", "text", "ref", "digest", "caption"))]))


class Sequence(HTMLParser):
    """Collects text and media items in reading order."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.run: list[str] = []
        self.skip = 0
        self.figures: list[int] = []  # where the open figures begin
        self.caption: list[str] | None = None

    def flush(self) -> None:
        text = " ".join("".join(self.run).split())
        self.run = []
        if text:
            self.items.append({"kind": "text", "text": text, "ref": None, "digest": None, "caption": None})

    def handle_starttag(self, tag, attrs) -> None:
        if tag in SKIPPED:
            self.skip += 1
        elif tag in MEDIA_TAGS:
            self.flush()
            a = dict(attrs)
            ref = a.get("src") or a.get("data-src")
            if ref is not None or tag == "img":
                found = re.fullmatch(r"sha256:([0-9a-f]{64})", ref or "")
                self.items.append({"kind": MEDIA_TAGS[tag], "text": None, "ref": ref, "digest": found[1] if found else a.get("data-sha256"), "caption": a.get("alt") or a.get("title")})
        elif tag == "figcaption":
            self.flush()
            self.caption = []
        elif tag in BLOCKS:
            self.flush()
            if tag == "figure":
                self.figures.append(len(self.items))

    def handle_endtag(self, tag) -> None:
        if tag in SKIPPED:
            self.skip = max(0, self.skip - 1)
        elif tag == "figcaption" and self.caption is not None:
            text = " ".join("".join(self.caption).split())
            self.caption = None
            if text:  # a figure's caption belongs to every medium in it
                for item in self.items[self.figures[-1] if self.figures else len(self.items) :]:
                    if item["kind"] != "text":
                        item["caption"] = text
        elif tag in BLOCKS:
            self.flush()
            if tag == "figure" and self.figures:
                self.figures.pop()

    def handle_data(self, data) -> None:
        if not self.skip:
            (self.run if self.caption is None else self.caption).append(data)


def sequence_of(html: str | None) -> list[dict]:
    parser = Sequence()
    parser.feed(html or "")
    parser.close()
    parser.flush()
    return [{"position": i, **item} for i, item in enumerate(parser.items)]


def sequences(pages: DataFrame, id_column: str = "page_id", html_column: str = "html") -> DataFrame:
    """id and items, the ordered array of text and media structs."""
    kind = pages.schema[id_column].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array([sequence_of(h) for h in rows.column(1).to_pylist()], ITEMS)], names=[id_column, "items"])

    return pages.select(id_column, pages[html_column].cast("string")).mapInArrow(run, f"`{id_column}` {kind}, items array<struct<{ITEM.replace(' ', ':').replace(',:', ', ')}>>")


def wav(payload: bytes) -> bytes:
    """Mono 8-bit samples with the canonical 44-byte header."""
    n = len(payload)
    return struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + n, b"WAVE", b"fmt ", 16, 1, 1, RATE, RATE, 1, 8, b"data", n) + payload


def samples(media: bytes) -> bytes:
    """The payload of a WAV file, found by walking its chunks."""
    if media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a WAV file")
    at = 12
    while at + 8 <= len(media):
        name, n = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"data":
            return media[at + 8 : at + 8 + n]
        at += 8 + n + (n & 1)
    raise ValueError("no samples")


def feature_of(payload: bytes) -> str:
    """Mean, spread, sign changes around the middle and the loudest value, as exact numbers."""
    x = np.frombuffer(payload, np.uint8)
    counts = np.bincount(x, minlength=256)
    total, square = int(counts @ np.arange(256)), int(counts @ np.arange(256) ** 2)
    above = x >= 128
    return f"n={len(x)};sum={total};sumsq={square};crossings={int(np.count_nonzero(above[1:] != above[:-1]))};mode={int(counts.argmax())};distinct={int(np.count_nonzero(counts))}"


def payload_of(text: Column) -> Column:
    """UTF-8 bytes padded by zeros to a positive multiple of 64."""
    raw = F.encode(text, "UTF-8")
    size = F.octet_length(raw)
    return F.rpad(raw, F.greatest(F.lit(UNIT), F.ceil(size / UNIT) * UNIT).cast("int"), F.lit(b"\0"))


def stored_media(payloads: DataFrame) -> DataFrame:
    """digest, n_bytes, payload -> digest, n_bytes, media: the store's rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            for a in range(0, rows.num_rows, 256):
                part = rows.slice(a, 256)
                yield pa.RecordBatch.from_arrays([part.column("digest"), part.column("n_bytes"), pa.array([wav(p) for p in part.column("payload").to_pylist()], pa.binary())], names=["digest", "n_bytes", "media"])

    return payloads.select("digest", "n_bytes", "payload").mapInArrow(run, "digest string, n_bytes long, media binary")


def distinct_payloads(payloads: DataFrame) -> DataFrame:
    """One row for each digest; only payloads that come several times are shuffled."""
    several = small(payloads.groupBy("digest").count().where("count > 1").select("digest"))
    once = payloads.join(several, "digest", "left_anti").select("digest", "n_bytes", "payload")
    return once.unionAll(payloads.join(several, "digest", "left_semi").select("digest", "n_bytes", "payload").dropDuplicates(["digest"]))


def read_back(store: DataFrame) -> DataFrame:
    """Features of stored media, all computed from the stored bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            out: dict[str, list] = {c: [] for c in ("payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")}
            for media in rows.column("media"):
                media = media.as_py()
                payload = samples(media)
                out["payload_bytes"].append(len(payload))
                out["payload_sha256"].append(hashlib.sha256(payload).hexdigest())
                out["tail_crc32"].append(zlib.crc32(payload[-UNIT:]))
                out["media_bytes"].append(len(media))
                out["media_sha256"].append(hashlib.sha256(media).hexdigest())
                out["feature"].append(feature_of(payload))
            yield pa.RecordBatch.from_pydict({"digest": rows.column("digest"), "n_bytes": rows.column("n_bytes"), **out}, schema=pa.schema([("digest", pa.string()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]))

    return store.mapInArrow(run, "digest string, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def resolved(items: DataFrame, features: DataFrame, id_column: str) -> DataFrame:
    """Media references (one row each, with position and caption) joined to the store's features by digest."""
    media = items.select(id_column, F.explode("items").alias("item")).where("item.kind <> 'text'").select(id_column, "item.position", "item.kind", "item.ref", "item.digest", "item.caption")
    distinct = features.groupBy("digest").agg(*(F.first(c).alias(c) for c in features.columns if c != "digest"))
    return media.join(distinct, "digest", "left")


def op3_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document is a page with its text as a medium; its features come by digest from the store, read back."""
    docs = table(spark, sf_dir, "documents")
    base = docs.select("doc_id", payload_of(as_text(docs)).alias("payload"), F.octet_length(as_text(docs)).cast("long").alias("n_bytes"))
    # zeros that end a text look like padding: the digest that names a payload covers its length too
    keyed = base.withColumn("digest", F.sha2(F.concat(F.col("payload"), F.encode(F.concat(F.lit(":"), F.col("n_bytes").cast("string")), "UTF-8")), 256))
    html = keyed.select("doc_id", F.concat(F.lit("<article><p>Document "), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit('</p><figure><img src="sha256:'), F.col("digest"), F.lit('"><figcaption>'), F.col("n_bytes").cast("string"), F.lit(" bytes of text</figcaption></figure></article>")).alias("html"))
    found = resolved(sequences(html, "doc_id"), read_back(stored(stored_media(distinct_payloads(keyed)))), "doc_id")
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "position", "caption")


def _little(value: str, size: int) -> str:
    """Hexadecimal digits of a number, its lowest byte first."""
    return "printf('" + "%02x" * size + "', " + ", ".join(f"(({value}) >> {8 * k}) & 255" for k in range(size)) + ")"


#: One byte of a CRC-32 register (reversed polynomial, a fixed value) for every start; the register over 64 bytes; a WAV header.
ORACLE_SQL = f"""
WITH crc AS (SELECT list(list_reduce(list_prepend(v, range(8)), lambda c, k: CASE WHEN c & 1 = 1 THEN xor(3988292384, c >> 1) ELSE c >> 1 END) ORDER BY v) AS step FROM (SELECT unnest(range(256)) AS v)),
d AS (SELECT row_number() OVER () AS r, doc_id, octet_length(encode(coalesce(text, ''))) AS n, hex(encode(coalesce(text, ''))) AS h FROM documents),
p AS MATERIALIZED (SELECT r, doc_id, n, greatest({UNIT}, ((n + {UNIT - 1}) // {UNIT}) * {UNIT}) AS m, unhex(h || repeat('00', (greatest({UNIT}, ((n + {UNIT - 1}) // {UNIT}) * {UNIT}) - n)::INT)) AS b FROM d),
byte AS (SELECT r, i, ('0x' || hex(b[i:i]))::BIGINT AS v FROM p, LATERAL (SELECT unnest(range(1, m + 1)) AS i)),
tail AS (SELECT r, list(v ORDER BY i) AS t FROM byte JOIN p USING (r) WHERE i > m - {UNIT} GROUP BY r),
step AS (SELECT r, v, (v >= 128) <> lag(v >= 128) OVER (PARTITION BY r ORDER BY i) AS crossed FROM byte),
stat AS (SELECT r, sum(v) AS total, sum(v * v) AS square, count(*) FILTER (crossed) AS crossings, count(DISTINCT v) AS kinds FROM step GROUP BY r),
often AS (SELECT r, arg_min(v, (-k, v)) AS mode FROM (SELECT r, v, count(*) AS k FROM byte GROUP BY r, v) GROUP BY r),
w AS (SELECT p.*, '52494646' || {_little("36 + m", 4)} || '57415645666d7420' || {_little("16", 4)} || {_little("1", 2)} || {_little("1", 2)} || {_little(str(RATE), 4)} || {_little(str(RATE), 4)} || {_little("1", 2)} || {_little("8", 2)} || '64617461' || {_little("m", 4)} AS head FROM p)
SELECT doc_id, n::BIGINT AS n_bytes, m::BIGINT AS payload_bytes, sha256(b) AS payload_sha256,
       xor(4294967295, list_reduce(list_prepend(4294967295, t), lambda c, v: xor(step[xor(c & 255, v) + 1], c >> 8)))::BIGINT AS tail_crc32,
       (m + 44)::BIGINT AS media_bytes, sha256(unhex(head || hex(b))) AS media_sha256,
       'n=' || m || ';sum=' || total || ';sumsq=' || square || ';crossings=' || crossings || ';mode=' || mode || ';distinct=' || kinds AS feature,
       1 AS position, n || ' bytes of text' AS caption
FROM w JOIN tail USING (r) JOIN stat USING (r) JOIN often USING (r), crc
"""
