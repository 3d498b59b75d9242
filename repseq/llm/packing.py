"""Lexical retrieval packing: windows of fixed length filled with a seed document and its BM25
neighbours.

Texts become subword ids once and are kept as a table. Document frequencies come from all of it;
their number is bounded by the vocabulary. Each task of the second read is a shard: it builds an
inverted index over the documents it holds, takes the next unused document as seed, asks the index
for unused neighbours, and fills the window with them in order of score. The document that does
not fit is cut and its rest seeds the next window, so only a task's last window has room.
"""

from __future__ import annotations

import zlib

import numpy as np
from repseq import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table
from .tokens import encoder

#: Fixed values of the registered query.
WINDOW = 2048
END_ID = 1
VOCABULARY = "word_bpe_49k.json"
K1, B = 1.2, 0.75
COMMON = 0.1  # ids that more than this share of a shard's documents hold are kept as rows, not postings
FIRST = 64  # best neighbours that are put in order at once
SHARD_TOKENS = 4_000_000  # an index covers about so many ids

PIECES = "start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"


def tokenized(df: DataFrame, id_col: str, text_col: str, path: str) -> DataFrame:
    """``(id_col, ids)``: 16-bit little-endian ids of the whole text and the end id."""
    slim = df.select(F.col(f"`{id_col}`"), F.col(f"`{text_col}`").alias("text"))
    kind = slim.schema[0].dataType.simpleString()

    def run(batches):
        own = encoder(path, END_ID)
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part = batch.slice(k, 512)
                ids = own.ids(part.column(1))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.binary())], names=[id_col, "ids"])

    return slim.mapInArrow(run, f"`{id_col}` {kind}, ids binary")


def statistics(ids: DataFrame, size: int) -> tuple[np.ndarray, int, float]:
    """Document frequency of each id, number of documents and their mean length."""

    def run(batches):
        held = np.zeros(size, np.int64)
        docs = tokens = 0
        last = np.zeros(size, np.int64)  # of each id, where the document has it last: one place an id
        for batch in batches:
            for data in batch.column(0).to_pylist():
                x = np.frombuffer(data, "<u2").astype(np.intp)
                place = np.arange(len(x))
                last[x] = place
                held[x[last[x] == place]] += 1
                docs += 1
                tokens += len(x)
        at = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.append(at, [-1, -2])), pa.array(np.append(held[at], [docs, tokens]))], names=["id", "n"]
        )

    rows = ids.select("ids").mapInArrow(run, "id bigint, n bigint").groupBy("id").agg(F.sum("n")).collect()
    got = {r[0]: r[1] for r in rows}
    held = np.zeros(size, np.int64)
    for k, n in got.items():
        if k >= 0:
            held[k] = n
    docs = got.get(-1, 0)
    return held, docs, got.get(-2, 0) / max(1, docs)


class Shard:
    """An index over some documents with BM25 weights: postings by id, and for common ids a row of
    all documents' weights, which is summed faster. Every id counts."""

    def __init__(self, docs: list[np.ndarray], idf: np.ndarray, mean: float):
        self.docs = docs
        sizes = np.array([len(d) for d in docs])
        flat = np.concatenate(docs).astype(np.int64)
        owner = np.repeat(np.arange(len(docs)), sizes)
        key, tf = np.unique(owner * len(idf) + flat, return_counts=True)
        doc, term = key // len(idf), key % len(idf)
        weight = idf[term] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * sizes[doc] / max(mean, 1.0)))
        held = np.bincount(term, minlength=len(idf))
        common = np.flatnonzero(held > max(1.0, COMMON * len(docs)))
        row = np.full(len(idf), -1)
        row[common] = np.arange(len(common))
        dense = row[term] >= 0
        self.rows = np.zeros((len(common), len(docs)), np.float32)
        self.rows[row[term[dense]], doc[dense]] = weight[dense]
        self.row_bounds, self.row_terms = np.searchsorted(doc[dense], np.arange(len(docs) + 1)), row[term[dense]]
        doc, term, weight = doc[~dense], term[~dense], weight[~dense]
        self.bounds = np.searchsorted(doc, np.arange(len(docs) + 1))
        self.terms = term
        order = np.argsort(term, kind="stable")
        self.post_doc, self.post_weight = doc[order], weight[order]
        self.starts = np.searchsorted(term[order], np.arange(len(idf) + 1))
        self.unused = np.ones(len(docs), bool)
        self.columns = np.arange(len(docs))  # documents of the columns of ``rows``
        self.next = 0

    def neighbours(self, seed: int):
        """Unused documents by falling BM25 score against the seed's terms, ties by place."""
        terms = self.terms[self.bounds[seed] : self.bounds[seed + 1]]
        lo, hi = self.starts[terms], self.starts[terms + 1]
        n = hi - lo
        at = np.repeat(lo - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
        score = np.bincount(self.post_doc[at], self.post_weight[at], minlength=len(self.docs)).astype(float)
        left = self.unused[self.columns]
        if left.sum() < 0.8 * len(left):  # columns of documents that are used need no more sums
            self.rows, self.columns = np.ascontiguousarray(self.rows[:, left]), self.columns[left]
        if len(self.columns):
            score[self.columns] += self.rows[self.row_terms[self.row_bounds[seed] : self.row_bounds[seed + 1]]].sum(axis=0)
        found = np.flatnonzero(self.unused & (score > 0))
        score = score[found]
        if len(found) > FIRST:  # mostly a few are enough: the others are put in order on demand
            least = -np.partition(-score, FIRST)[FIRST]
            best = score >= least
            yield from found[best][np.argsort(-score[best], kind="stable")].tolist()
            found, score = found[~best], score[~best]
        yield from found[np.argsort(-score, kind="stable")].tolist()

    def first_unused(self) -> int | None:
        while self.next < len(self.docs) and not self.unused[self.next]:
            self.next += 1
        return self.next if self.next < len(self.docs) else None


class Packer:
    """Fills windows over the shards of a task; an unfinished window goes on in the next shard."""

    def __init__(self, window: int, first_sequence: int):
        self.window, self.sequence, self.room = window, first_sequence, window
        self.rows: list[tuple] = []

    def put(self, name: int, ids: np.ndarray, begin: int) -> int:
        """As much of the document from ``begin`` on as the window takes; where it stopped."""
        stop = min(len(ids), begin + self.room)
        crc = zlib.crc32(ids[begin:stop].astype("<u4").tobytes())
        self.rows.append((name, begin, stop - begin, crc, len(ids), self.sequence, self.window - self.room))
        self.room -= stop - begin
        if not self.room:
            self.sequence, self.room = self.sequence + 1, self.window
        return stop

    def run(self, shard: Shard) -> None:
        seed, begin = shard.first_unused(), 0
        while seed is not None:
            shard.unused[seed] = False
            while begin < len(shard.docs[seed]):
                begin = self.put(seed, shard.docs[seed], begin)
            cut = None
            if self.room < self.window:
                for other in shard.neighbours(seed):
                    shard.unused[other] = False
                    stop = self.put(other, shard.docs[other], 0)
                    if stop < len(shard.docs[other]):
                        cut = other, stop
                        break
                    if self.room == self.window:
                        break
            seed, begin = cut if cut else (shard.first_unused(), 0)


def pack(
    df: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    window: int = WINDOW,
    path: str | None = None,
) -> DataFrame:
    """One row a piece: the id column, ``start, length, ids_crc32, doc_tokens, sequence_id, offset``.

    Null and empty texts are the end id alone. Rows are packed as they are: repeated or null ids
    stay separate documents. Every id of every row lies in exactly one piece; all sequences are
    full but the last one of each task. Neighbours are sought inside a shard (a task's slice of
    about SHARD_TOKENS ids); rows are never dealt by key, so no source or copy group gathers.
    """
    spark = df.sparkSession
    path = path or _tokenizer_assets.path(VOCABULARY)
    ids = stored(tokenized(df, id_col, text_col, path))
    size = encoder(path, END_ID).size
    held, docs, mean = statistics(ids, size)
    idf = np.log(1 + (docs - held + 0.5) / (held + 0.5))
    facts = spark.sparkContext.broadcast((idf, mean))  # one number for each id of the vocabulary
    kind = ids.schema[0].dataType.simpleString()

    def run(batches):
        idf, mean = facts.value
        packer = Packer(window, TaskContext.get().partitionId() << 32)
        names: list = []
        texts: list[np.ndarray] = []
        held = 0

        def flush():
            packer.run(Shard(texts, idf, mean))
            columns = list(zip(*packer.rows))
            out = [pa.array([names[i] for i in columns[0]], kinds[0]), *(pa.array(c, pa.int64()) for c in columns[1:])]
            packer.rows = []
            names.clear()
            texts.clear()
            return pa.RecordBatch.from_arrays(out, names=[id_col, *(c.split()[0] for c in PIECES.split(", "))])

        kinds: list[pa.DataType] = []
        for batch in batches:
            kinds[:] = [batch.column(0).type]
            for name, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                names.append(name)
                texts.append(np.frombuffer(data, "<u2"))
                held += len(texts[-1])
                if held >= SHARD_TOKENS:
                    yield flush()
                    held = 0
        if texts:
            yield flush()

    return ids.mapInArrow(run, f"`{id_col}` {kind}, {PIECES}")


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents").select("doc_id", "text"))
