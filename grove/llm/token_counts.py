"""Token counts: rollups by source, language and tokenizer version, kept by signed deltas in idempotent batches.

Every change of a document is a signed row: an insert adds its count, a delete takes
back what was added, a revision takes the old count back and adds the new one.  A batch
is summed to one row for each total it touches and committed by one rename under its
batch id, which fails if that id is there already; so of two writers of a batch one
commits, and a retried or replayed batch changes nothing.  Totals are the sums of all committed batches, hence the same
in whatever order they arrive.

Defined results: null sources and languages count under ''; a null text has no tokens; a
repeated row counts each time; a total whose documents are all deleted stays, with zeros.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator
from functools import cache

import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import as_text, looked_up, scratch, stored, table
from grove.llm.textblock import pieces

RANKS = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: How the vocabulary's tokenizer cuts text before merging (fixed value).
PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Word totals of the query, over every row of documents.
WORDS_SQL = r"""
SELECT coalesce(source, '') AS source, coalesce(lang, '') AS lang, 'words-1' AS version, count(*) AS n_docs,
       sum(len(regexp_extract_all(coalesce(text, ''), '[^ \t\n\x0B\f\r]+'))) AS n_tokens
FROM documents GROUP BY ALL
"""
WORDS, BYTE_PAIRS = "words-1", "byte-bpe-50k"
KEYS = ("source", "lang", "version")


@cache
def byte_pair_encoder(path: str):
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}
    return tiktoken.Encoding("byte_pairs", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})


def counted(docs: DataFrame, path: str = RANKS, piece: int = 300_000) -> DataFrame:
    """doc_id, source, lang, digest of the text, n_bytes, n_words and n_pairs (byte-pair tokens) of every whole text.

    path: the vocabulary file, installed on every executor.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = byte_pair_encoder(path).encode_ordinary
        for rows, block in pieces(batches, "text", piece):
            pairs = [len(encode(t)) for t in rows.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([*(rows.column(c) for c in ("doc_id", "source", "lang", "digest")), pa.array(block.lengths, pa.int64()), pa.array(block.words().count, pa.int64()), pa.array(pairs, pa.int64())], names=["doc_id", "source", "lang", "digest", "n_bytes", "n_words", "n_pairs"])

    text = as_text(docs)
    source = docs.select(docs["doc_id"].cast("long").alias("doc_id"), *(F.coalesce(docs[c].cast("string"), F.lit("")).alias(c) for c in ("source", "lang")), text.alias("text"), F.sha2(F.encode(text, "UTF-8"), 256).alias("digest"))
    return source.mapInArrow(run, "doc_id long, source string, lang string, digest string, n_bytes long, n_words long, n_pairs long")


def inserts(counts: DataFrame, version: str, tokens: str) -> DataFrame:
    return counts.select("source", "lang", F.lit(version).alias("version"), F.lit(1).cast("long").alias("n_docs"), F.col(tokens).cast("long").alias("n_tokens"))


def deletes(counts: DataFrame, version: str, tokens: str) -> DataFrame:
    return inserts(counts, version, tokens).withColumns({"n_docs": -F.col("n_docs"), "n_tokens": -F.col("n_tokens")})


def revisions(counts: DataFrame, version: str, old: str, new: str) -> DataFrame:
    """The same documents counted anew: no document more or less."""
    return deletes(counts, version, old).unionByName(inserts(counts, version, new))


class Rollup:
    """Committed batches below one folder of shared storage."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        jvm = spark._jvm
        self._at = lambda p: jvm.org.apache.hadoop.fs.Path(p)
        self._files = self._at(path).getFileSystem(spark._jsc.hadoopConfiguration())
        self._files.mkdirs(self._at(path))

    def batches(self) -> list[str]:
        return sorted(s.getPath().getName().removeprefix("batch=") for s in self._files.listStatus(self._at(self.path)) if s.getPath().getName().startswith("batch="))

    def commit(self, batch: str, changes: DataFrame) -> bool:
        """Adds a batch of signed rows; False if it was committed before (nothing changes then)."""
        if batch in self.batches():
            return False
        staged = f"{self.path}/_staged-{scratch(self.spark).rsplit('-', 1)[-1]}"
        changes.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens")).write.parquet(staged)
        done = self._moved(self._at(staged), self._at(f"{self.path}/batch={batch}"))
        if not done:
            self._files.delete(self._at(staged), True)
        return done

    def _moved(self, source, target) -> bool:
        """A rename that never overwrites nor nests: the file system itself refuses an existing target."""
        jvm, gateway = self.spark._jvm, self.spark.sparkContext._gateway
        kind = getattr(jvm.org.apache.hadoop.fs, "Options$Rename")
        options = gateway.new_array(kind, 1)
        options[0] = kind.NONE
        files = jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._at(self.path).toUri(), self.spark._jsc.hadoopConfiguration())
        try:
            files.rename(source, target, options)
        except Py4JJavaError as error:
            if "FileAlreadyExistsException" in error.java_exception.getClass().getName():
                return False
            raise
        return True

    def totals(self) -> DataFrame:
        schema = "source string, lang string, version string, n_docs long, n_tokens long"
        paths = [f"{self.path}/batch={b}" for b in self.batches()]
        rows = self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        return rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents arrive with a word count and a byte-pair estimate; exact copies are deleted and inserted again; estimates are revised; a batch is replayed.  Totals cover all documents."""
    counts = stored(counted(table(spark, sf_dir, "documents")).withColumn("n_guess", F.ceil(F.col("n_bytes") / 4).cast("long")))
    # only digests that several rows share are looked up, so that a text of a third of all rows fills no single task
    several = stored(counts.groupBy("digest").agg(F.min("doc_id").alias("least"), F.count("*").alias("rows")).where("rows > 1"))
    marked = stored(looked_up(counts, several, ["digest"], "left", most=250_000).withColumn("copy", F.coalesce(F.col("doc_id") > F.col("least"), F.lit(False))).drop("digest", "least"))
    copies = marked.where("copy")
    ledger = Rollup(spark, scratch(spark))
    ledger.commit("0-arrive", inserts(marked, WORDS, "n_words").unionByName(inserts(marked, BYTE_PAIRS, "n_guess")))
    gone = deletes(copies, WORDS, "n_words").unionByName(deletes(copies, BYTE_PAIRS, "n_guess"))
    ledger.commit("1-copies", gone)
    ledger.commit("2-return", inserts(copies, WORDS, "n_words").unionByName(inserts(copies, BYTE_PAIRS, "n_guess")))
    ledger.commit("3-revise", revisions(marked, BYTE_PAIRS, "n_guess", "n_pairs"))
    ledger.commit("1-copies", gone)
    return ledger.totals()
