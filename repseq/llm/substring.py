"""Substring dedup by level-wise doubling.

The wanted window (13 words) is reached by doubling: windows of half the length are compared
first, and only where both halves of a window repeat (at one length) is it a candidate at twice
the length, clipped at the wanted one. It ends early when no candidate survives. The last level
asks for each surviving window whether its words also start in a document with a smaller id. Every
level is a block exchange: a block sends each distinct window once, so a passage in a third of all
documents is one entry a block. Texts are dealt into blocks once, in a bucketed table; the levels
read it where it lies and move only hashes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StringType, StructField, StructType

from .common import block_plan, cut, distinct, distinct_inverse, mix64, pack, table, text_bytes, unpack, without
from .exchange import SENT, answered, answers_of, in_blocks, sent_rows

WINDOW = 13
ADDED = ("n_words", "n_removed", "kept_text", "removed_spans", "_block", "_row")
STEP = 0x9E3779B97F4A7C15 | 1
CHECK_STEP = 0xC2B2AE3D27D4EB4F | 1
SIGN = np.uint64(1 << 63)


def word_hashes(words: pa.Array, seed: int) -> np.ndarray:
    """64-bit hashes of words, which a line feed parts on their way (Arrow's own lists are slower)."""
    if not len(words):
        return np.empty(0, np.uint64)
    line = pc.binary_join(pa.ListArray.from_arrays([0, len(words)], words), b"\n")[0].as_py()
    digest = xxhash.xxh64_intdigest
    return np.array([digest(w, seed) for w in line.split(b"\n")], np.uint64)


def lengths(window: int, least: int = 6) -> list[int]:
    """The levels' window lengths: halves of the wanted one, down to ``least`` words."""
    out = [window]
    while (out[0] + 1) // 2 >= least:
        out.insert(0, (out[0] + 1) // 2)
    return out


def shift(x: np.ndarray, by: int) -> np.ndarray:
    y = np.zeros_like(x)
    if by < len(x):
        y[: len(x) - by] = x[by:]
    return y


def rolling(h: np.ndarray, length: int, step: int) -> np.ndarray:
    """A hash of the ``length`` numbers that start at each place; the tail is meaningless."""
    out, have = None, 0
    power, size = h, 1  # hashes of ``size`` numbers, doubled as far as needed
    while length:
        if length & 1:
            out = power if out is None else power * np.uint64(pow(step, have, 1 << 64)) + shift(out, size)
            have += size
        length >>= 1
        if length:
            power = power * np.uint64(pow(step, size, 1 << 64)) + shift(power, size)
            size *= 2
    return mix64(out)


class Block:
    """The words of a block's texts, as hashes, and its windows at each level. Arrow splits the texts at
    the same characters as ``bytes.split`` and finds the different words; only these become objects."""

    def __init__(self, ids: list, texts: pa.Array, levels: list[int], bits: int):
        self.levels, self.bits = levels, bits
        split = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
        words = split.flatten()
        some = pc.binary_length(words).to_numpy() > 0  # not what lies before or behind the outer white space
        edges = np.append(0, np.cumsum(some))[split.offsets.to_numpy() - split.offsets[0].as_py()]
        self.sizes = np.diff(edges)
        n = int(self.sizes.sum())
        coded = pc.filter(words, pa.array(some)).dictionary_encode()
        self.code, self.different = coded.indices.to_numpy(), coded.dictionary.cast(pa.binary())
        self.h = word_hashes(self.different, 7)[self.code]
        # A missing id counts as larger than all others. Order-preserving unsigned form:
        big = np.array([2**63 - 1 if i is None else i for i in ids], np.int64)
        self.ids = big.view(np.uint64) ^ SIGN
        self.doc = np.repeat(np.arange(len(self.sizes)), self.sizes)
        self.left = np.repeat(np.cumsum(self.sizes), self.sizes) - np.arange(n)  # words to the document's end

    def starts(self, level: int, alive: np.ndarray | None) -> np.ndarray:
        """Places of the level's candidate windows; alive: where windows of the level before repeat."""
        start = self.left >= self.levels[level]
        if alive is not None:
            start = start & alive & shift(alive, self.levels[level] - self.levels[level - 1])
        return np.flatnonzero(start)

    def keys(self, level: int, where: np.ndarray) -> np.ndarray:
        """Hashes of these windows; before the last level, a few bits are enough."""
        keys = rolling(self.h, self.levels[level], STEP)[where]
        drop = np.uint64(64 - self.bits)
        return keys if level == len(self.levels) - 1 else (keys >> drop) << drop

    def checks(self, where: np.ndarray) -> np.ndarray:
        """A second, independent hash of the last level's windows, from other hashes of their words."""
        window = self.levels[-1]
        need = np.zeros(len(self.h) + 1, np.int32)
        np.add.at(need, where, 1)
        np.add.at(need, where + window, -1)
        at = np.flatnonzero(np.cumsum(need[:-1]) > 0)
        code = self.code[at]
        met = np.zeros(len(self.different), bool)
        met[code] = True
        other = np.zeros(len(met), np.uint64)
        other[met] = word_hashes(self.different.filter(pa.array(met)), 77)
        g = np.zeros(len(self.h), np.uint64)
        g[at] = other[code]
        return (rolling(g, window, CHECK_STEP)[where] >> np.uint64(32)).astype(np.uint32)

    def repeated(self, level: int, where: np.ndarray, elsewhere: np.ndarray) -> np.ndarray:
        """Where a window repeats in another document; elsewhere: the other blocks' answer."""
        unique, back = distinct_inverse(self.keys(level, where))
        docs = self.doc[where]
        some = np.zeros(len(unique), np.int64)
        some[back] = docs
        several = np.zeros(len(unique), bool)
        several[back[some[back] != docs]] = True
        alive = np.zeros(len(self.h), bool)
        if len(where):
            alive[where] = (elsewhere.astype(bool) | several)[back]
        return alive

    def last(self, where: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Distinct windows of the last level (key, check), their smallest document, and the place
        among them of each window."""
        keys, checks = self.keys(len(self.levels) - 1, where), self.checks(where)
        order = np.lexsort((checks, keys))
        k, c = keys[order], checks[order]
        new = np.ones(len(k), bool)
        new[1:] = (k[1:] != k[:-1]) | (c[1:] != c[:-1])
        back = np.empty(len(k), np.int64)
        back[order] = np.cumsum(new) - 1
        low = np.full(int(new.sum()), np.iinfo(np.uint64).max, np.uint64)
        np.minimum.at(low, back, self.ids[self.doc[where]])
        return k[new], c[new], low, back


def in_other_blocks(keys: np.ndarray) -> np.ndarray:
    """1 for a key that more than one block sent."""
    order = np.argsort(keys, kind="stable")
    k = keys[order]
    same = np.zeros(len(k) + 1, bool)
    same[1:-1] = k[1:] == k[:-1]
    out = np.empty(len(k), np.uint8)
    out[order] = same[1:] | same[:-1]
    return out


def smaller_elsewhere(keys: np.ndarray, checks: np.ndarray, low: np.ndarray) -> np.ndarray:
    """1 for a window that another block sent with a smaller document."""
    low = low ^ SIGN
    order = np.lexsort((low, checks, keys))
    k, c, x = keys[order], checks[order], low[order]
    first = np.ones(len(k), bool)
    first[1:] = (k[1:] != k[:-1]) | (c[1:] != c[:-1])
    least = x[np.flatnonzero(first)][np.cumsum(first) - 1] if len(k) else x
    out = np.empty(len(k), np.uint8)
    out[order] = least < x
    return out


def as_bits(flags: np.ndarray) -> bytes:
    return pack(np.packbits(flags))


def first_of(send):
    """The first level's function: nothing has been answered yet."""
    return lambda key, group: send(key, group, None)


def note(got: pa.Table, level: int, n: int) -> np.ndarray | None:
    """What a block has noted at a level: where windows of the level before repeat."""
    for x, b, data in zip(got["level"].to_pylist(), got["bucket"].to_pylist(), got["answer"].to_pylist()):
        if x == level and b < 0:
            return np.unpackbits(unpack(data)[0], count=n).astype(bool)
    return None


def dedup_substrings(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW
) -> DataFrame:
    """``df`` with ``n_words, n_removed, kept_text`` (kept words joined by one space) and
    ``removed_spans`` (start and length in words).

    A word goes if a window of ``window`` words that covers it also starts in a document with a
    smaller id; windows are judged on the input. Null and empty texts have no words and an empty
    kept text; texts of any length are read whole. Rows with equal ids do not remove each other's
    words; a null id counts as larger than all others. An empty table gives an empty one. Columns of
    the added names are replaced, all others stay. Windows are equal if 96 bits of two independent
    hashes are, each made of hashes of whole words (at 100 TB, the chance of one false pair is below
    a hundredth); at earlier levels shorter hashes only let a few more through.
    """
    base = without(df, *ADDED)
    levels = lengths(window)
    size = text_bytes(base, text_col)
    bits = min(64, max(24, size.bit_length() + 2))  # about 32 times as many values as windows
    n, ranges = block_plan(size)
    blocks = in_blocks(base, id_col, text_col, n)
    texts = blocks.select("_block", "_row", F.col(f"`{id_col}`"), F.col(f"`{text_col}`"))

    def block_of(group: pa.Table) -> tuple[pa.Table, Block]:
        group = group.sort_by("_row")
        return group, Block(group[id_col].to_pylist(), group[text_col].combine_chunks(), levels, bits)

    def sender(level: int):
        """What a block sends at a level, from its texts and its answers so far."""

        def send(key, group: pa.Table, got: pa.Table | None) -> pa.Table:
            if not group.num_rows:
                return sent_rows(0, np.empty(0, np.uint64), [], 1)
            _, b = block_of(group)
            block, rows, alive = key[0].as_py(), [], None
            if level:
                before = b.starts(level - 1, note(got, level - 1, len(b.h)))
                alive = b.repeated(level - 1, before, answers_of(got, level - 1))
                kept = [as_bits(alive)]
                rows.append(pa.table({"bucket": pa.array([-1 - block], pa.int32()), "block": pa.array([block], pa.int64()), "data": pa.array(kept, pa.binary())}))
            where = b.starts(level, alive)
            if level < len(levels) - 1:
                return pa.concat_tables([*rows, sent_rows(block, distinct(b.keys(level, where)), [], ranges)])
            unique, check, low, _ = b.last(where)
            return pa.concat_tables([*rows, sent_rows(block, unique, [check, low ^ SIGN], ranges)])  # small ids pack well

        return send

    answers, done = None, True
    for level in range(len(levels)):
        if answers is None:
            sent = texts.groupBy("_block").applyInArrow(first_of(sender(level)), SENT)
        else:
            sent = texts.groupBy("_block").cogroup(answers.groupBy("block")).applyInArrow(sender(level), SENT)
        new = cut(answered(sent, level, smaller_elsewhere if level == len(levels) - 1 else in_other_blocks))
        answers = new if answers is None else answers.union(new)
        if new.where("bucket >= 0").isEmpty():  # no candidate of this length
            done = False
            break

    whole = blocks.select("_block", "_row", *[F.col(f"`{c}`") for c in base.columns])
    schema = StructType(
        [
            *base.schema.fields,
            StructField("n_words", LongType()),
            StructField("n_removed", LongType()),
            StructField("kept_text", StringType()),
            StructField("removed_spans", ArrayType(StructType([StructField("start", LongType()), StructField("length", LongType())]))),
        ]
    )
    names, end = base.columns, len(levels) - 1

    def gone(b: Block, got: pa.Table) -> np.ndarray:
        """Words that go."""
        edge = np.zeros(len(b.h) + 1, np.int64)
        if done:
            where = b.starts(end, note(got, end, len(b.h)))
            _, _, low, back = b.last(where)
            out = where[answers_of(got, end).astype(bool)[back] | (b.ids[b.doc[where]] > low[back])] if len(where) else where
            np.add.at(edge, out, 1)
            np.add.at(edge, out + window, -1)
        return np.cumsum(edge[:-1]) > 0

    def apply(key, group, got):
        group, b = block_of(group)
        covered = gone(b, got)
        kept, spans, removed, at = [], [], [], 0
        for text, size in zip(group[text_col].cast(pa.binary()).to_pylist(), b.sizes.tolist()):
            words = (text or b"").split()
            c = covered[at : at + size]
            at += size
            if not c.any():
                kept.append(b" ".join(words))
                spans.append([])
                removed.append(0)
                continue
            turn = np.flatnonzero(np.diff(np.concatenate(([0], c.view(np.int8), [0]))))
            spans.append([{"start": int(x), "length": int(y - x)} for x, y in zip(turn[::2], turn[1::2])])
            kept.append(b" ".join([words[i] for i in np.flatnonzero(~c).tolist()]))
            removed.append(int(c.sum()))
        out = group.select(names)
        out = out.append_column("n_words", pa.array(b.sizes, pa.int64()))
        out = out.append_column("n_removed", pa.array(removed, pa.int64()))
        out = out.append_column("kept_text", pa.array(kept, pa.binary()).cast(pa.string()))
        return out.append_column(
            "removed_spans", pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64())])))
        )

    return whole.groupBy("_block").cogroup(answers.groupBy("block")).applyInArrow(apply, schema)


def op6_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    done = dedup_substrings(docs)
    return done.select("doc_id", "n_words", "n_removed", F.sha2(F.encode("kept_text", "UTF-8"), 256).alias("kept_sha256"))


def op6_sql() -> str:
    return r"""
WITH words AS (
  SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
starts AS (
  SELECT doc_id, unnest(range(1, len(w) - 11)) AS i, w FROM words WHERE len(w) >= 13),
windows AS (
  SELECT doc_id, i, array_to_string(w[i:i + 12], ' ') AS s FROM starts),
firsts AS (
  SELECT s, min(doc_id) AS first_doc FROM windows GROUP BY s),
gone AS (
  SELECT DISTINCT doc_id, i + k AS gone_at
  FROM (SELECT doc_id, i FROM windows JOIN firsts USING (s) WHERE first_doc < doc_id), range(13) r(k)),
marks AS (
  SELECT doc_id, list(gone_at) AS g FROM gone GROUP BY doc_id),
kept AS (
  SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(len(g), 0)::BIGINT AS n_removed,
    CASE WHEN g IS NULL THEN w ELSE list_filter(w, lambda x, p: NOT list_contains(g, p)) END AS k
  FROM words LEFT JOIN marks USING (doc_id))
SELECT doc_id, n_words, n_removed, sha256(coalesce(array_to_string(k, ' '), '')) AS kept_sha256 FROM kept"""
