"""Language-model scoring of whole texts.

Every document is lower-cased words and an end. The base is a smoothed unigram model over all
training tokens. The model is causal self-attention over subword ids (``attention``), in two nets:

* the *outer* net runs along a document and predicts the first subword id of each word from those
  of the words before it, in overlapping windows;
* a word whose count in training is known then has its share of the training words with that
  first id; for a word never met, the *inner* net spells the rest: it runs along the subword ids
  inside the word, up to a stop. How much goes to words never met is, for each first id, the share
  of words met once (Good and Turing).

Both nets learn in ``STEPS`` passes that together see every training document once (the inner one:
every word that training has exactly once). A step adds up gradients over all its documents before
the weights change, so results do not depend, but for rounding, on how rows are dealt to tasks.

Texts are turned into packed codes once; later passes read only those. Word counts of the whole
corpus reach the blocks that need them by a block exchange and are never gathered in one place.
"""

from __future__ import annotations

import numpy as np
from repseq import _tokenizer_assets
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import attention
from .common import Bounded, block_plan, cut, differences, distinct_inverse, drop_worker_caches, give_back, pack, stored, table, text_bytes, text_chunks, unpack
from .exchange import ANSWER, answer_rows, answers_of, by_range, received
from .tokens import encoder

#: Fixed values of the registered query.
VOCABULARY = "word_bpe_49k.json"
OUTER_SIZE, OUTER_EXPERTS = 8, 8
INNER_SIZE, INNER_EXPERTS = 16, 128
STEPS = 8
END = b" "  # stands for the end of a document among the words
ADDED = 0.05  # of a count, to each subword id
SMALL = 1 << 27  # bytes of text below which rows are dealt anew before the first pass
SUM_PARTS = 16  # groups of ids in which sums over all tasks are added up
SENT_KIND, BLOCK_KIND, LESSON_KIND = 0, 1, 2


# ---------------------------------------------------------------- words and subword ids


class Words(Bounded):
    """What a worker knows of words: their place in growing arrays of hashes and subword ids."""

    def __init__(self, path: str):
        super().__init__()
        self.encoder = encoder(path)
        if self.encoder.size + 3 > 1 << 16:
            raise ValueError("ids must fit 16 bits")
        self.reset()

    def reset(self) -> None:
        self.clear()
        self.new: list[bytes] = []
        self.hashes = np.empty(0, np.uint64)
        self.flat = np.empty(0, np.uint16)  # the words' subword ids one behind the other
        self.start = np.empty(0, np.int64)
        self.size = np.empty(0, np.int64)

    def __missing__(self, word: bytes) -> int:
        self.new.append(word)
        self.charge(word)
        place = self[word] = len(self)
        return place

    def places(self, words: list[bytes]) -> np.ndarray:
        if self.full:
            self.reset()
        out = np.fromiter(map(self.__getitem__, words), np.int64, len(words))
        if self.new:
            self.learn(self.new)
            self.new = []
        return out

    def learn(self, new: list[bytes]) -> None:
        hashed = xxhash.xxh64_intdigest
        # Beside the vocabulary: the document's end, and a word of which the tokenizer keeps nothing.
        end, nothing = (np.array([self.encoder.size + k], "<u2").tobytes() for k in (0, 1))
        data = [d or nothing for d in self.encoder.pieces(new)]
        if END in new:
            data[new.index(END)] = end
        size = np.fromiter(map(len, data), np.int64, len(data)) // 2
        self.hashes = np.concatenate([self.hashes, np.array([hashed(w, 11) for w in new], np.uint64)])
        self.start = np.concatenate([self.start, np.cumsum(size) - size + len(self.flat)])
        self.flat = np.concatenate([self.flat, np.frombuffer(b"".join(data), "<u2")])
        self.size = np.concatenate([self.size, size])

    def spelled(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The subword ids of some words one behind the other, and their numbers."""
        return gathered(self.flat, self.start[which], self.size[which]), self.size[which].astype(np.uint16)


def words_of(path: str) -> Words:
    """This worker's table of words, which is kept with the encoder and goes when that does."""
    kept = encoder(path).beside
    if Words not in kept:
        kept[Words] = Words(path)
    return kept[Words]


def gathered(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Runs of ``flat`` one behind the other."""
    if not len(size):
        return flat[:0]
    at = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size) + np.repeat(start, size)
    return flat[at]


def tokens_of(texts: list[bytes | None]) -> tuple[list[bytes], np.ndarray]:
    """All documents' tokens in a row, and how many each document has."""
    out: list[bytes] = []
    sizes = []
    for t in texts:
        w = t.lower().split() if t else []
        out += w
        out.append(END)
        sizes.append(len(w) + 1)
    return out, np.array(sizes, np.int64)


def inside(flat: np.ndarray, size: np.ndarray, stop: int) -> tuple[np.ndarray, np.ndarray]:
    """Words' ids one behind the other, as the inner net sees them: what it predicts (the ids behind
    the first one, then ``stop``) and what stands before (the first ids)."""
    if not len(size):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    size = size.astype(np.int64)
    start = np.cumsum(size) - size
    target = np.empty(len(flat), np.int64)
    target[:-1] = flat[1:]
    target[start + size - 1] = stop
    return target, flat[start].astype(np.int64)


# ---------------------------------------------------------------- from texts to packed codes


def rows_of(kind: int, buckets: list[int], block: int, data: list[bytes], schema: pa.Schema, ids=None, train=None) -> pa.RecordBatch:
    """Rows of the encoded table; ids and train: arrays of a block's documents."""
    n = len(data)
    lists = [
        pa.nulls(n, f.type) if x is None else pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x).cast(f.type)
        for f, x in zip(list(schema)[4:], (ids, train))
    ]
    arrays = [pa.array([kind] * n, pa.int32()), pa.array(buckets, pa.int32()), pa.array([block] * n, pa.int64()), pa.array(data, pa.binary())]
    return pa.RecordBatch.from_arrays([*arrays, *lists], schema=schema)


def encoded(slim: DataFrame, id_col: str, path: str, ranges: int) -> DataFrame:
    """Packed codes of ``(id, text, train, step)``, by ``kind``:

    what a block of documents sends to the owners of ranges of words (distinct words' hashes, training
    counts, and the ids of words it has once); the block itself (document sizes, word numbers in the
    order of hashes, first ids, ids of words that its training documents lack); lessons of a step (the
    first ids of training documents)."""

    def run(batches):
        w = words_of(path)
        schema = None
        for k, part in enumerate(text_chunks(batches, 1)):
            if schema is None:
                schema = pa.schema(
                    [("kind", pa.int32()), ("bucket", pa.int32()), ("block", pa.int64()), ("data", pa.binary()),
                     ("ids", pa.list_(part.column(0).type)), ("train", pa.list_(pa.bool_()))]
                )
            block = (TaskContext.get().partitionId() << 24) + k
            tokens, sizes = tokens_of(part.column(1).to_pylist())
            train = part.column(2).to_numpy(zero_copy_only=False).astype(bool)
            step = part.column(3).to_numpy(zero_copy_only=False)
            place = w.places(tokens)
            del tokens
            used = np.flatnonzero(np.bincount(place, minlength=len(w)))
            used = used[np.argsort(w.hashes[used])]
            number = np.empty(len(w), np.uint32)
            number[used] = np.arange(len(used))
            codes = number[place]
            learned = np.repeat(train, sizes)
            counts = np.bincount(codes[learned], minlength=len(used)).astype(np.uint32)
            keys, first = w.hashes[used], w.flat[w.start[used]]
            edges = by_range(keys, ranges)
            buckets, data = [], []
            for b, (lo, hi) in enumerate(zip(edges[:-1], edges[1:])):
                if hi > lo:
                    once = used[lo:hi][counts[lo:hi] == 1]
                    buckets.append(b)
                    data.append(pack(differences(keys[lo:hi]), counts[lo:hi], *w.spelled(once)))
            yield rows_of(SENT_KIND, buckets, block, data, schema)
            lacking = counts == 0
            whole = pack(sizes.astype(np.uint32), codes, first, *w.spelled(used[lacking]))
            yield rows_of(BLOCK_KIND, [-1], block, [whole], schema, part.column(0), part.column(2))
            lead = first[codes]
            for s in range(STEPS):
                some = train & (step == s)
                if some.any():
                    yield rows_of(LESSON_KIND, [s], block, [pack(lead[np.repeat(some, sizes)], sizes[some].astype(np.uint32))], schema)
            give_back()

    kind = slim.schema[0].dataType.simpleString()
    return slim.mapInArrow(run, f"kind int, bucket int, block bigint, data binary, ids array<{kind}>, train array<boolean>")


def counted(sent: DataFrame) -> DataFrame:
    """Owners of ranges: counts for each block, totals (block -1: tokens and distinct words of the
    range), and the ids of words that training has exactly once (block -2, by step)."""

    def work(key, group):
        drop_worker_caches()
        bucket = key[0].as_py()
        blocks, sizes, (keys, counts, flat, size) = received(group)
        distinct, back = distinct_inverse(keys)
        sums = np.bincount(back, counts, len(distinct)).astype(np.int64)
        out = [answer_rows(0, bucket, blocks, [pack(p.astype(np.uint32) if p.max(initial=0) < 1 << 32 else p) for p in np.split(sums[back], np.cumsum(sizes)[:-1])])]
        out.append(answer_rows(0, bucket, [-1], [pack(np.array([sums.sum(), (sums > 0).sum()]))]))
        # flat and size are of the entries that a block has once, in their order.
        alone = sums[back][counts == 1] == 1
        step = (distinct[back][counts == 1] >> np.uint64(7)) % np.uint64(STEPS)
        start = np.cumsum(size, dtype=np.int64) - size
        for s in range(STEPS):
            some = np.flatnonzero(alone & (step == s))
            if len(some):
                out.append(answer_rows(s, bucket, [-2], [pack(gathered(flat, start[some], size[some].astype(np.int64)), size[some])]))
        return pa.concat_tables(out)

    return sent.groupBy("bucket").applyInArrow(work, ANSWER)


# ---------------------------------------------------------------- sums over all tasks


def summed(*jobs: tuple) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Jobs are ``(rows, work, width)``; work(list of arrays of a row) returns ``(vector, ids, table)``.
    For each job: the sum of the vectors, and for each id met the sum of its rows of the tables
    (``width`` columns). Tasks add up first, then the owners of groups of ids. What reaches the
    driver is bounded by the vocabulary."""
    works, widths = [w for _, w, _ in jobs], [n for _, _, n in jobs]

    def run(batches):
        drop_worker_caches()
        vector: dict = {}
        whole = [np.zeros((0, n)) for n in widths]
        for batch in batches:
            for j, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                v, ids, part = works[j](unpack(data))
                vector[j] = vector[j] + v if j in vector else v
                if len(ids):
                    if int(ids.max()) >= len(whole[j]):
                        whole[j] = np.vstack([whole[j], np.zeros((int(ids.max()) + 1 - len(whole[j]), widths[j]))])
                    whole[j][ids] += part
        out = []
        for j, v in vector.items():
            met = np.flatnonzero(whole[j].any(axis=1))
            out.append((j * 2 * SUM_PARTS, pack(v)))
            for g in np.unique(met % SUM_PARTS).tolist():
                some = met[met % SUM_PARTS == g]
                out.append((j * 2 * SUM_PARTS + 1 + g, pack(some.astype(np.uint16), whole[j][some].ravel())))
        yield pa.RecordBatch.from_arrays([pa.array([g for g, _ in out], pa.int32()), pa.array([d for _, d in out], pa.binary())], names=["g", "data"])

    def add(key, group):
        g = key[0].as_py()
        width = widths[g // (2 * SUM_PARTS)]
        data = [unpack(x) for x in group["data"].to_pylist()]
        if g % (2 * SUM_PARTS) == 0:
            return pa.table({"g": pa.array([g], pa.int32()), "data": pa.array([pack(np.sum([d[0] for d in data], axis=0))], pa.binary())})
        ids, back = np.unique(np.concatenate([d[0] for d in data]), return_inverse=True)
        whole = np.zeros((len(ids), width))
        np.add.at(whole, back, np.concatenate([d[1].reshape(-1, width) for d in data]))
        return pa.table({"g": pa.array([g], pa.int32()), "data": pa.array([pack(ids, whole.ravel())], pa.binary())})

    rows = None
    for j, (df, _, _) in enumerate(jobs):
        one = df.select(F.lit(j).alias("job"), "data")
        rows = one if rows is None else rows.union(one)
    got = rows.mapInArrow(run, "g int, data binary").groupBy("g").applyInArrow(add, "g int, data binary").collect()
    vectors = [np.zeros(0) for _ in jobs]
    ids, tables = [[np.empty(0, np.int64)] for _ in jobs], [[np.zeros((0, n))] for n in widths]
    for r in sorted(got):
        j, d = r["g"] // (2 * SUM_PARTS), unpack(bytes(r["data"]))
        if r["g"] % (2 * SUM_PARTS) == 0:
            vectors[j] = d[0]
        else:
            ids[j].append(d[0].astype(np.int64))
            tables[j].append(d[1].reshape(-1, widths[j]))
    return [(v, np.concatenate(i), np.concatenate(t)) for v, i, t in zip(vectors, ids, tables)]


def signs(n: int, size: int, seed: int) -> np.ndarray:
    """A fixed random sign vector for each id."""
    return np.random.default_rng(seed).choice(np.array([-1.0, 1.0]), (n, size))


def standard(sums: np.ndarray, counts: np.ndarray, doubt: float) -> np.ndarray:
    """Mean vectors from sums, scaled alike in each dimension, smaller where counts are."""
    x = sums / np.maximum(counts, 1)[:, None]
    total = max(1.0, counts.sum())
    x = np.where(counts[:, None] > 0, x - (x * counts[:, None]).sum(axis=0) / total, 0)
    x = x / (np.sqrt((x * x * counts[:, None]).sum(axis=0) / total) + 1e-9)
    return np.clip(x * (counts / (counts + doubt))[:, None], -4, 4)


class Compact:
    """Ids met in training, numbered from 1; all others are 0."""

    def __init__(self, counts: np.ndarray, always: list[int]):
        known = counts > 0
        known[always] = True
        self.ids = np.flatnonzero(known)
        self.number = np.zeros(len(counts), np.uint16)
        self.number[self.ids] = np.arange(1, len(self.ids) + 1)
        share = (counts + ADDED) / (counts + ADDED).sum()
        self.base = np.concatenate([[ADDED / (counts + ADDED).sum()], share[self.ids]])

    def rows(self, x: np.ndarray) -> np.ndarray:
        return np.concatenate([np.zeros((1, *x.shape[1:])), x[self.ids]])


class Model:
    """Counts by first id, and the two nets. Ids: the vocabulary, then end, empty word, and stop."""

    def __init__(self, lessons: DataFrame, singles: DataFrame, size: int):
        self.size, self.stop = size, size - 1
        project = signs(size, OUTER_SIZE, 1)

        def contexts(row):
            lead, sizes = row
            at = np.cumsum(sizes, dtype=np.int64) - sizes
            mean = np.add.reduceat(project[lead], at, axis=0) / sizes[:, None]
            each = np.repeat(mean, sizes, axis=0)
            ids, back, n = np.unique(lead, return_inverse=True, return_counts=True)
            sums = np.stack([np.bincount(back, each[:, j], len(ids)) for j in range(OUTER_SIZE)], axis=1)
            return np.array([float(len(sizes))]), ids, np.column_stack([n, sums])

        after, stop = signs(size, INNER_SIZE, 2), self.stop

        def followers(row):
            flat, sizes = row
            target, first = inside(flat, sizes, stop)
            lead = np.bincount(first, minlength=size)
            prev, nxt = np.bincount(flat, minlength=size), np.bincount(target, minlength=size)
            sums = np.stack([np.bincount(flat, after[target, j], size) for j in range(INNER_SIZE)], axis=1)
            met = np.flatnonzero(prev + nxt)
            return np.array([float(len(sizes))]), met, np.column_stack([lead, prev, nxt, sums])[met]

        (_, ids, sums), (_, inner_met, inner_sums) = summed((lessons, contexts, 1 + OUTER_SIZE), (singles, followers, 3 + INNER_SIZE))
        whole = np.zeros((size, 1 + OUTER_SIZE))
        whole[ids] = sums
        self.counts = whole[:, 0]
        self.outer_ids = Compact(self.counts, [])
        n = self.outer_ids.rows(self.counts)
        x = self.outer_ids.rows(standard(whole[:, 1:], self.counts, 20))
        own, centers = attention.clusters(x, n, OUTER_EXPERTS)
        started = np.where(own[:, None] == np.arange(OUTER_EXPERTS), 1.0, 0.05) * n[:, None]
        self.outer = attention.Net(x, centers, attention.smoothed(started, self.outer_ids.base), 1.0, 0.2, 1)

        whole = np.zeros((size, 3 + INNER_SIZE))
        whole[inner_met] = inner_sums
        once, prev, nxt = whole[:, :3].T
        self.unseen = np.clip((once + 0.5) / (self.counts + 1), 1e-7, 0.9)
        self.inner_ids = Compact(nxt, [stop])
        # Ids that only begin words are inputs too.
        self.inner_in = Compact(prev, [])
        x = self.inner_in.rows(standard(whole[:, 3:], prev, 5))
        own, centers = attention.clusters(x, self.inner_in.rows(prev), INNER_EXPERTS)
        inner_in, inner_ids = self.inner_in.number, self.inner_ids.number

        def pairs(row):
            flat, sizes = row
            target, _ = inside(flat, sizes, stop)
            key = inner_ids[target].astype(np.int64) * INNER_EXPERTS + own[inner_in[flat]]
            ids, back = np.unique(inner_ids[target], return_inverse=True)
            out = np.zeros((len(ids), INNER_EXPERTS))
            np.add.at(out, (back, key % INNER_EXPERTS), 1.0)
            return np.zeros(1), ids, out

        ((_, ids, sums),) = summed((singles, pairs, INNER_EXPERTS))
        started = np.zeros((len(self.inner_ids.base), INNER_EXPERTS))
        started[ids] = sums
        self.inner = attention.Net(x, centers, attention.smoothed(started, self.inner_ids.base), 2.0, 0.9, 2)

    def teach(self, lessons: DataFrame, singles: DataFrame) -> None:
        """``STEPS`` steps; each adds up the lessons of its documents (outer) and words (inner)."""
        spark = lessons.sparkSession
        outer, inner = attention.Teacher(self.outer, self.outer_ids.base), attention.Teacher(self.inner, self.inner_ids.base)
        for s in range(STEPS):
            shared = spark.sparkContext.broadcast(self)

            def outside(row, shared=shared):
                m = shared.value
                return attention.lesson(m.outer, m.outer_ids.number[row[0]].astype(np.int64), row[1].astype(np.int64))

            def spelling(row, shared=shared):
                m = shared.value
                return m.lesson_of_words(*row)

            now = F.col("bucket") == s
            got, more = summed((lessons.where(now), outside, OUTER_EXPERTS), (singles.where(now), spelling, INNER_EXPERTS))
            if len(got[0]):
                outer.learn(*got)
            if len(more[0]):
                inner.learn(*more)
            shared.unpersist()

    def lesson_of_words(self, flat: np.ndarray, sizes: np.ndarray):
        target, _ = inside(flat, sizes, self.stop)
        return attention.lesson(self.inner, self.inner_ids.number[target].astype(np.int64), sizes.astype(np.int64), self.inputs(flat))

    def inputs(self, flat: np.ndarray) -> np.ndarray:
        return self.inner_in.number[flat].astype(np.int64)

    def outside(self, lead: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """log10 probability of each word's first id, given those of the words before it."""
        return attention.score_sequences(self.outer, self.outer_ids.number[lead].astype(np.int64), sizes)

    def spelling(self, flat: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """log10 probability of each word's ids behind its first one, up to the stop."""
        if not len(sizes):
            return np.empty(0)
        target, _ = inside(flat, sizes, self.stop)
        sizes = sizes.astype(np.int64)
        each = attention.score_sequences(self.inner, self.inner_ids.number[target].astype(np.int64), sizes, self.inputs(flat))
        return np.add.reduceat(each, np.cumsum(sizes) - sizes)

    def inner_words(self, lead: np.ndarray, counts: np.ndarray, flat: np.ndarray, sizes: np.ndarray, lacking: np.ndarray) -> np.ndarray:
        """log10 probability of distinct words given their first ids. flat and sizes: the ids of the
        words at ``lacking``, among which are all that training does not have."""
        unseen = self.unseen[lead]
        out = np.log10((1 - unseen) * np.maximum(counts, 1) / np.maximum(self.counts[lead], 1))
        new = counts[lacking] == 0
        size = sizes.astype(np.int64)
        start = np.cumsum(size) - size
        ids = gathered(flat, start[new], size[new])
        at = lacking[new]
        out[at] = np.log10(unseen[at]) + self.spelling(ids, size[new])
        return out


# ---------------------------------------------------------------- scores


def scored(df: DataFrame, train: Column, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """``(id_col, train, n_tokens, n_known, train_tokens, base_score, score)`` of every row.

    train: a column expression, true for rows to learn from (null: false). Null and empty texts are
    one token, the end; an empty table gives an empty result; without rows to learn from, every score
    is that of the models' common shares. Repeated rows are counted and scored each; a null id is
    scored like any other. Whole texts of any length are scored, in windows. Other columns are
    ignored. The driver holds the two nets and sums by subword id, which the vocabulary bounds."""
    spark = df.sparkSession
    path = path or _tokenizer_assets.path(VOCABULARY)
    i, t = F.col(f"`{id_col}`"), F.col(f"`{text_col}`")
    step = F.pmod(F.xxhash64(F.lit(3), F.coalesce(i.cast("string"), t)), F.lit(STEPS)).cast("int")
    slim = df.select(i, F.encode(t, "UTF-8").alias("_text"), F.coalesce(train, F.lit(False)).alias("_train"), step.alias("_step"))
    size_ = text_bytes(df, text_col)
    _, ranges = block_plan(size_)
    if size_ < SMALL:  # few large files would keep most cores idle
        slim = slim.repartition(-(-size_ // (1 << 20)) + 1)
    codes = stored(encoded(slim, id_col, path, ranges))
    answers = cut(counted(codes.where(F.col("kind") == SENT_KIND).select("bucket", "block", "data")))
    size = encoder(path).size + 3
    lessons = codes.where(F.col("kind") == LESSON_KIND).select("bucket", "data")
    singles = answers.where("block = -2").select(F.col("level").alias("bucket"), F.col("answer").alias("data"))
    totals = [unpack(bytes(r[0]))[0] for r in answers.where("block = -1").select("answer").collect()]  # a row a range
    token_sum, distinct = (int(x) for x in np.sum([*totals, [0, 0]], axis=0))
    model = Model(lessons, singles, size)
    model.teach(lessons, singles)
    shared = spark.sparkContext.broadcast(model)
    divisor = float(np.log10(token_sum + 0.5 * (distinct + 1)))

    def run(key, group, got):
        drop_worker_caches()
        m = shared.value
        sizes, number, lead, flat, spelled = unpack(group["data"][0].as_py())
        sizes = sizes.astype(np.int64)
        counts = answers_of(got, 0).astype(float)
        n_train = np.bincount(number[np.repeat(np.asarray(group["train"][0].as_py(), bool), sizes)], minlength=len(lead))
        word = m.inner_words(lead, counts, flat, spelled, np.flatnonzero(n_train == 0))
        at = np.cumsum(sizes) - sizes
        add = lambda x: np.add.reduceat(x[number], at)
        score = add(word) + np.add.reduceat(m.outside(lead[number], sizes), at)
        return pa.table(
            {
                id_col: group["ids"].combine_chunks().flatten(),
                "train": group["train"].combine_chunks().flatten(),
                "n_tokens": pa.array(sizes, pa.int64()),
                "n_known": pa.array(add((counts > 0).astype(np.int64)), pa.int64()),
                "train_tokens": pa.array(np.full(len(sizes), token_sum), pa.int64()),
                "base_score": pa.array(add(np.log10(counts + 0.5)) - sizes * divisor, pa.float64()),
                "score": pa.array(score, pa.float64()),
            }
        )

    def run_and_give_back(key, group, got):
        out = run(key, group, got)
        give_back()
        return out

    kind = slim.schema[0].dataType.simpleString()
    blocks = codes.where(F.col("kind") == BLOCK_KIND).select("block", "data", "ids", "train")
    told = answers.where("block >= 0").select("level", "bucket", "block", "answer")
    return (
        blocks.groupBy("block")
        .cogroup(told.groupBy("block"))
        .applyInArrow(
            run_and_give_back,
            f"`{id_col}` {kind}, train boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double",
        )
    )


def op8_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 1
    out = scored(docs, ~held)
    return out.select("doc_id", (~F.col("train")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
