"""Toxicity from two class-conditional Kneser-Ney models.

Each class (toxic, ordinary) has a model of the bytes of words, given up to ``ORDER - 1`` bytes
before them in the word. The longest histories have counts of their own in each class, less a
discount estimated from counts of counts; what the discounts take backs off, after Kneser and Ney,
to the number of different histories that a continuation follows, counted over both classes
together. So a rare or new expression is judged by the part of it that is known, and what neither
class tells apart cancels out. A text's score compares its log-likelihoods under the two models,
normalised by length: of all its words, and of what single words have beyond chance. A logistic
curve, fitted on rows that the counts have not seen, turns the comparison into a probability.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .common import WORD_PATTERN, Bounded, table, text_chunks, worker_cache

#: Fixed values of the registered query.
THRESHOLD = 0.3
SAMPLE_PER_CLASS = 5000  # labelled rows of each class from which the models are fitted, at most
ORDER = 6  # bytes of an n-gram: a history and what follows
SPAN = 60  # words of the windows of which the most toxic one counts
CHANCE = 2.0  # a word's difference of log-likelihoods up to this is left to chance
FEATURES = 7
START, STOP = b"\x01", b"\x02"  # around each word


def crc_mod(doc_id, n: int):
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(n))


def ascii_lower(text):
    """A-Z in lower case, as ``bytes.lower`` does it."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def training_sample(docs: DataFrame, labels: DataFrame, per_class: int) -> DataFrame:
    """``(text, toxic, fold)`` of at most ``per_class`` rows a class, chosen by a hash of the id.

    Ids with contradicting labels are left out. The ids are picked from the labels alone; their
    number is bounded, so they are broadcast and the documents are read without a shuffle."""
    agreed = (
        labels.where("toxic is not null and doc_id is not null")
        .groupBy("doc_id")
        .agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("other"))
        .where("toxic = other and toxic in (0, 1)")
        .select("doc_id", F.col("toxic").cast("int").alias("toxic"))
    )
    ids = None
    for kind in (0, 1):
        some = agreed.where(F.col("toxic") == kind).orderBy(F.xxhash64("doc_id", F.lit(5)), "doc_id").limit(per_class)
        ids = some if ids is None else ids.union(some)
    return docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").select(
        "text", "toxic", F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(4)).alias("fold")
    )


# ---------------------------------------------------------------- the models


def grams(words: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each byte of each word and its stop: the n-gram that ends there, as a number (up to ORDER
    bytes, last one lowest; shorter ones begin with the start), and its word; and bytes a word."""
    size = np.fromiter(map(len, words), np.int64, len(words)) + 2
    flat = np.frombuffer(b"".join([START + w + STOP for w in words]), np.uint8).astype(np.uint64)
    place = np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size)
    out = flat.copy()
    for k in range(1, ORDER):
        back = np.zeros_like(flat)
        back[k:] = flat[:-k]
        out |= np.where(place >= k, back << np.uint64(8 * k), np.uint64(0))
    use = place > 0
    return out[use], np.repeat(np.arange(len(words)), size)[use], size - 1


def below(keys: np.ndarray, n: int) -> np.ndarray:
    """The last ``n`` bytes of n-grams."""
    return keys & np.uint64((1 << (8 * n)) - 1)


def found(table_: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of keys in a sorted table, and whether they are there."""
    if not len(table_):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    at = np.minimum(np.searchsorted(table_, keys), len(table_) - 1)
    return at, table_[at] == keys


def discount(counts: np.ndarray) -> float:
    """The estimate from how many n-grams occur once and twice."""
    once, twice = float((counts == 1).sum()), float((counts == 2).sum())
    return once / (once + 2 * twice) if once else 0.5


class Shared:
    """Continuation counts over both classes: the probability of an n-gram's last byte given the others,
    from how many different bytes stand before it, backing off to shorter ones and to all bytes alike."""

    def __init__(self, keys: np.ndarray):
        self.levels = {}
        lengths = sum((keys >> np.uint64(8 * j)) > 0 for j in range(ORDER))
        above = keys[lengths == ORDER]
        for n in range(ORDER - 1, 0, -1):
            grams_, follow = np.unique(below(above, n), return_counts=True)
            histories, at = np.unique(grams_ >> np.uint64(8), return_inverse=True)
            d = discount(follow)
            self.levels[n] = (grams_, follow, histories, np.bincount(at, follow), np.bincount(at), d)
            above = np.concatenate([grams_, keys[lengths == n]])

    def of(self, keys: np.ndarray, n: int) -> np.ndarray:
        if n == 0:
            return np.full(len(keys), 1 / 256)
        grams_, follow, histories, total, kinds, d = self.levels[n]
        rest = self.of(below(keys, n - 1), n - 1)
        if not len(grams_):
            return rest
        at, known = found(grams_, keys)
        have = np.where(known, follow[at], 0)
        at, known = found(histories, keys >> np.uint64(8))
        return np.where(known, (np.maximum(have - d, 0) + d * kinds[at] * rest) / total[at], rest)


class Model:
    """log(toxic / ordinary) of n-grams that either class has, and of histories for all others.

    words: the sample's words; counts: their ordinary and toxic counts (two columns)."""

    def __init__(self, words: list[bytes], counts: np.ndarray):
        each, owner, _ = grams(words)
        self.keys, at = np.unique(each, return_inverse=True)
        n = np.stack([np.bincount(at, counts[owner, k], len(self.keys)) for k in (0, 1)], axis=1)
        self.histories, of = np.unique(self.keys >> np.uint64(8), return_inverse=True)
        total = np.stack([np.bincount(of, n[:, k], len(self.histories)) for k in (0, 1)], axis=1)
        kinds = np.stack([np.bincount(of, n[:, k] > 0, len(self.histories)) for k in (0, 1)], axis=1)
        d = self.discounts = np.array([discount(n[:, k]) for k in (0, 1)])
        spare = np.where(total > 0, d * kinds / np.maximum(total, 1), 1.0)
        lengths = sum((self.keys >> np.uint64(8 * j)) > 0 for j in range(ORDER))
        shared, rest = Shared(self.keys), np.empty(len(self.keys))
        for k in range(2, ORDER + 1):
            some = lengths == k
            rest[some] = shared.of(below(self.keys[some], k - 1), k - 1)
        p = np.maximum(n - d, 0) / np.maximum(total[of], 1) + spare[of] * rest[:, None]
        self.known = np.log(p[:, 1] / p[:, 0])
        self.other = np.log(spare[:, 1] / spare[:, 0])
        self.curve = np.zeros(FEATURES + 1)

    def of_words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Each word's difference of log-likelihoods (toxic less ordinary), and its bytes with its stop."""
        if not words:
            return np.empty(0), np.empty(0)
        keys, owner, size = grams(words)
        at, known = found(self.keys, keys)
        h, met = found(self.histories, keys >> np.uint64(8))
        each = np.where(known, self.known[at] if len(self.known) else 0.0, np.where(met, self.other[h] if len(self.other) else 0.0, 0.0))
        return np.bincount(owner, each, len(words)), size.astype(float)

    def features(self, texts: list[bytes | None], seen: "Seen") -> np.ndarray:
        """Differences of log-likelihoods of whole texts, a byte; then what words have beyond ``CHANCE``:
        a word, by the square root of the words, and a word of the ``SPAN`` words in a row that have most
        (a shorter text's sum counts as of ``SPAN``); and the logarithms of these three."""
        words = [t.lower().split() if t else [] for t in texts]
        n = np.fromiter(map(len, words), np.int64, len(words))
        out = np.zeros((len(texts), FEATURES))
        some = n > 0
        if not some.any():
            return out
        place = seen.places([w for x in words for w in x])
        d, size = seen.d[place], seen.size[place]
        n = n[some]
        at = np.cumsum(n) - n
        more = np.maximum(d - CHANCE, 0)
        run = np.concatenate(([0.0], np.cumsum(more)))
        total = run[at + n] - run[at]
        left = np.repeat(at + n, n) - np.arange(len(d))
        ends = np.minimum(np.arange(len(d)) + SPAN, len(d))
        window = np.where(left >= SPAN, run[ends] - run[:-1], -np.inf)
        best = np.where(n >= SPAN, np.maximum.reduceat(window, at), total)
        beyond = np.maximum(np.stack([total / n, total / np.sqrt(n), best / SPAN], axis=1), 0)
        whole = np.add.reduceat(d, at) / np.add.reduceat(size, at)
        out[some] = np.column_stack([whole, beyond, np.log1p(20 * beyond)])
        return out

    def fit_curve(self, features: np.ndarray, labels: np.ndarray, prior: float) -> None:
        """A logistic curve over the features by Newton steps; classes weigh as in all labels."""
        x = np.column_stack([np.ones(len(features)), features])
        share = labels.mean() if len(labels) else 0.0
        if not 0 < share < 1:
            self.curve = np.array([np.log((prior + 1e-3) / (1 - prior + 1e-3)), *np.zeros(FEATURES)])
            return
        w = np.where(labels == 1, prior / share, (1 - prior) / (1 - share))
        center, spread = x[:, 1:].mean(axis=0), x[:, 1:].std(axis=0) + 1e-9
        x[:, 1:] = (x[:, 1:] - center) / spread
        ridge = np.diag([1e-3, *np.full(FEATURES, 0.1)])

        def loss(b: np.ndarray) -> float:
            z = x @ b
            return float((w * (np.logaddexp(0, z) - labels * z)).sum() + 0.5 * b @ ridge @ b)

        beta = np.zeros(FEATURES + 1)
        for _ in range(50):
            p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
            h = (x * (w * p * (1 - p))[:, None]).T @ x + ridge
            step = np.linalg.solve(h, x.T @ (w * (labels - p)) - ridge @ beta)
            size = 1.0
            while size > 1e-4 and loss(beta + size * step) > loss(beta):
                size /= 2
            beta = beta + size * step
        slope = beta[1:] / spread
        self.curve = np.array([beta[0] - slope @ center, *slope])

    def scores(self, texts: list[bytes | None], seen: "Seen") -> np.ndarray:
        z = self.curve[0] + self.features(texts, seen) @ self.curve[1:]
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


class Seen(Bounded):
    """What a worker has worked out for words, by a model."""

    def __init__(self, model: Model):
        super().__init__()
        self.model = model
        self.reset()

    def reset(self) -> None:
        self.clear()
        self.new: list[bytes] = []
        self.d, self.size = np.empty(0), np.empty(0)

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
            d, size = self.model.of_words(self.new)
            self.d, self.size = np.concatenate([self.d, d]), np.concatenate([self.size, size])
            self.new = []
        return out


def seen_by(model: Model, tag: str) -> Seen:
    return worker_cache(f"toxicity|{tag}", lambda: Seen(model))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = SAMPLE_PER_CLASS) -> Model:
    """The models from a bounded sample: counts from three quarters of it, the curve from the rest.

    The driver gets the sample's words with their counts and the features of the last quarter,
    which the sample's bound bounds."""
    sample = training_sample(docs, labels, per_class).withColumn(
        "words", F.regexp_extract_all(ascii_lower(F.coalesce("text", F.lit(""))), F.lit(WORD_PATTERN), F.lit(0))
    )
    sample = sample.persist()
    by_class = [F.sum((F.col("toxic") == k).cast("long")).alias(f"n{k}") for k in (0, 1)]
    counted = sample.where("fold < 3").select("toxic", F.explode("words").alias("w")).groupBy("w").agg(*by_class).toArrow()
    counted = counted.sort_by("w")
    counts = np.stack([counted[c].to_numpy() for c in ("n0", "n1")], axis=1).astype(float)
    model = Model(counted["w"].cast(pa.binary()).to_pylist(), counts)
    rest = sample.where("fold = 3").select("toxic", F.encode("text", "UTF-8").alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    names = [f"f{k}" for k in range(FEATURES)]

    def measure(batches):
        m = shared.value
        seen = Seen(m)
        for batch in batches:
            f = m.features(batch.column(1).to_pylist(), seen)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x) for x in f.T.copy())], names=["toxic", *names])

    kinds = "toxic int, " + ", ".join(f"{c} double" for c in names)
    held = np.array([tuple(r) for r in rest.mapInArrow(measure, kinds).collect()], float).reshape(-1, FEATURES + 1)
    held = held[np.lexsort(held.T)]
    prior = labels.where("toxic in (0, 1)").agg(F.avg(F.col("toxic").cast("double"))).first()[0] or 0.0
    model.fit_curve(held[:, 1:], held[:, 0], prior)
    sample.unpersist()
    return model


def add_scores(df: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """``df`` with ``score`` (0 to 1; higher: toxic likelier), from whole texts.

    A null or empty text has no evidence and gets the curve's value at zero; texts of any length are
    read whole; repeated rows score alike; an empty table stays empty. ``score`` replaces a column of
    that name; all others stay and none but the text is looked at."""
    kept = [c for c in df.columns if c.lower() != "score"]
    slim = df.select(*[f"`{c}`" for c in kept])
    shared = df.sparkSession.sparkContext.broadcast(model)  # bounded by the sample
    at = kept.index(text_col)

    def run(batches):
        m = shared.value
        seen = seen_by(m, str(id(m)))
        for part in text_chunks(batches, at):
            texts = part.column(at).cast(pa.binary()).to_pylist()
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(m.scores(texts, seen), pa.float64())], names=[*kept, "score"])

    return slim.mapInArrow(run, StructType([*slim.schema.fields, StructField("score", DoubleType())]))


def rejected(df: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``df`` scored by a model of the training labels, with ``predicted``. Labels that are null,
    neither 0 nor 1, or contradict each other teach nothing; without labels of both classes every
    score is the share of toxic labels, or near 0 without any."""
    model = fit(df, labels.where(crc_mod("doc_id", 4) != 2))
    return add_scores(df, model).withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = rejected(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))
    return scored.select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "score", "predicted")
