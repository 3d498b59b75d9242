"""Subword ids of whole texts with a public tokenizer, by remembered pieces of text.

The tokenizer works on runs of letters or signs and drops white space, so a text's ids are those
of its white-space separated chunks in a row. Chunks met before are looked up; plain new ones go
to the vocabulary's merges as a word and its signs, and the rest to the whole tokenizer.
"""

from __future__ import annotations

import re
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from tokenizers import Tokenizer

from .common import Bounded, worker_cache

#: Chunks of Latin letters with at most one run of signs behind them: one or two word ends.
WORD, SIGNS = "[A-Za-zÀ-ÖØ-öø-ÿ]+", "[.,!?;:*$%&#]*"
PLAIN = re.compile(f"({WORD})({SIGNS})")
COMMON_SIGNS = re.compile("[.,!?;:]+")
#: White space for Python's split, but not for the tokenizer.
ODD_SPACE = r"[\x1c-\x1f]"
RUN = 1 << 18  # chunks that are looked up at once


#: Byte-level vocabularies write a byte as the Latin-1 letter of its number, or, where that is
#: not printable, as the next free letter from U+0100 on.
SHOWN = {*range(33, 127), *range(161, 173), *range(174, 256)}
LETTERS = {b: 256 + k for k, b in enumerate(b for b in range(256) if b not in SHOWN)}


def gathered(flat: np.ndarray, size: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The parts ``at`` of an array of parts of these sizes, one behind the other, and where each ends."""
    length = size[at]
    stop = np.cumsum(length)
    shift = (np.cumsum(size) - size)[at] - (stop - length)
    return flat[np.repeat(shift, length) + np.arange(length.sum())], stop


class Known(Bounded):
    """Ids of chunks of text, as met, in two generations: when the younger one is full it becomes the
    older one, whose entries come back when they are asked for; the others go with the next turn."""

    BYTES = 64 << 20

    def __init__(self):
        super().__init__()
        self.old: dict[str, bytes] = {}

    def ask(self, texts: list[str], make) -> list[bytes]:
        """Ids of texts, one by one; ``make`` gives those that neither generation has."""
        if self.full:
            self.old = dict(self)
            self.clear()
        found = list(map(self.get, texts))
        lost = [k for k, data in enumerate(found) if data is None]
        if lost:
            got = dict.fromkeys([texts[k] for k in lost])
            got = dict(zip(got, map(self.old.get, got)))
            new = [c for c, data in got.items() if data is None]
            got.update(zip(new, make(new)))
            self.update(got)
            self.held += sum(map(len, got)) + self.EACH * len(got)
            for k in lost:
                found[k] = got[texts[k]]
        return found


class Encoder:
    """ids(texts): an array of 16-bit ids for each text."""

    def __init__(self, path: str, end_id: int | None = None):
        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        # Their strings in a text are then ordinary text.
        vocab = self.tokenizer.get_vocab()
        if max(vocab.values()) >= 1 << 16:
            raise ValueError("ids must fit 16 bits")
        self.size = max(vocab.values()) + 1
        special = [re.escape(str(t.content)) for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.odd = "|".join([ODD_SPACE, *special])
        self.tail = b"" if end_id is None else np.array([end_id], "<u2").tobytes()
        self.known, self.parts = Known(), Known()  # chunks; lower-case words and runs of signs
        self.beside: dict = {}  # what users keep with the encoder, and lose with it

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u2").tobytes()

    def run(self, text: str) -> bytes:
        """Ids of a run of lower-case letters or of signs, which the model takes as one word."""
        if not text.isascii():
            text = text.encode().decode("latin-1").translate(LETTERS)
        return array("H", [t.id for t in self.model.tokenize(text)]).tobytes()

    def runs(self, texts: list[str]) -> list[bytes]:
        """Ids of lower-case words and runs of signs, one by one."""
        return [self.run(t) if COMMON_SIGNS.fullmatch(t) or t[:1].isalpha() else self.whole(t) for t in texts]

    def words(self, texts: list[str]) -> list[bytes]:
        """Ids of lower-case words, as ``run`` gives them one by one."""
        ask = self.model.tokenize
        shown = [t if t.isascii() else t.encode().decode("latin-1").translate(LETTERS) for t in texts]
        return [array("H", [x.id for x in ask(t)]).tobytes() for t in shown]

    def encoded(self, chunks: list[str]) -> list[bytes]:
        """Ids of chunks without white space, one by one; nothing is remembered."""
        plain = [m for m in map(PLAIN.fullmatch, chunks) if m]
        parts = dict.fromkeys([m[1].lower() for m in plain] + [m[2] for m in plain])
        parts = dict(zip(parts, self.runs(list(parts))))
        done = {m.string: parts[m[1].lower()] + parts[m[2]] for m in plain}
        return [done[c] if c in done else self.whole(c) for c in chunks]

    def pieces(self, chunks: list[bytes]) -> list[bytes]:
        """Ids of UTF-8 chunks without white space; the caller remembers them."""
        return self.encoded(b"\n".join(chunks).decode("utf-8", "replace").split("\n")) if chunks else []

    def asked(self, known: Known, texts: pa.Array, make) -> list[bytes]:
        """Ids of different texts without white space, one by one; the line feed parts them here."""
        if not len(texts):
            return []
        return known.ask(pc.binary_join(pa.ListArray.from_arrays([0, len(texts)], texts), "\n")[0].as_py().split("\n"), make)

    def chunks(self, chunks: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of different chunks, one behind the other, and their numbers. Arrow parts plain ones into a
        lower-case word and its signs, of which only new ones are asked of the model."""
        halves = pc.extract_regex(chunks, f"^(?P<word>{WORD})(?P<signs>{SIGNS})$")
        other = pc.filter(chunks, halves.is_null())
        words, signs = (pc.struct_field(halves, k).dictionary_encode() for k in (0, 1))
        # Words in upper and lower case are the same to the model: encoded once more, in lower case.
        lower = pc.utf8_lower(words.dictionary).dictionary_encode()
        data = self.asked(self.parts, lower.dictionary, self.words)
        n_words = len(data)
        data += self.asked(self.parts, signs.dictionary, self.runs)
        n_plain = len(data)
        data += self.asked(self.known, other, lambda new: [self.whole(c) for c in new])
        plain = halves.is_valid().to_numpy(zero_copy_only=False)
        pairs = np.full((len(chunks), 2), len(data))  # of the parts of each chunk; the last part is empty
        pairs[plain, 0] = lower.indices.to_numpy()[words.indices.drop_null().to_numpy()]
        pairs[plain, 1] = n_words + signs.indices.drop_null().to_numpy()
        pairs[~plain, 0] = n_plain + np.arange(len(other))
        size = np.fromiter(map(len, data), np.int64, len(data)) // 2
        size = np.append(size, 0)
        flat, _ = gathered(np.frombuffer(b"".join(data), "<u2"), size, pairs.reshape(-1))
        return flat, size[pairs].sum(axis=1)

    def ids(self, texts: pa.Array | list[str | None]) -> list[bytes]:
        """A text with an odd white space or a special string goes to the tokenizer as a whole. The
        others are split and their different chunks found by Arrow, and copied together by numpy."""
        texts = texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string())
        texts = pc.fill_null(texts, "")
        odd = pc.match_substring_regex(texts, self.odd)
        split = pc.utf8_split_whitespace(pc.if_else(odd, pa.scalar("", texts.type), texts))
        words, stops, parts = split.values, np.zeros(len(split.values) + 1, np.int64), [np.empty(0, "<u2")]
        for k in range(0, len(words), RUN):
            some = words.slice(k, RUN).dictionary_encode()
            flat, stop = gathered(*self.chunks(some.dictionary.cast(pa.string())), some.indices.to_numpy())
            parts.append(flat)
            stops[k + 1 : k + 1 + len(stop)] = stop + stops[k]
        flat, bounds = np.concatenate(parts), stops[split.offsets.to_numpy()].tolist()
        out = [flat[a:b].tobytes() + self.tail for a, b in zip(bounds, bounds[1:])]
        for k in np.flatnonzero(odd.to_numpy(zero_copy_only=False)).tolist():
            out[k] = self.whole(texts[k].as_py()) + self.tail
        return out


def encoder(path: str, end_id: int | None = None) -> Encoder:
    """One encoder a worker process and file."""
    return worker_cache(f"tokens|{path}|{end_id}", lambda: Encoder(path, end_id))
