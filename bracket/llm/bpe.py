"""Byte-pair encoding without a merge queue, and decoding through an offset table.

Encoding. For each position of a word the longest vocabulary entry that starts there is found by one run of an
Aho-Corasick automaton over the reversed word. The encoder takes the longest entry, checks it against its left
neighbour in a table of compatible pairs, falls back to the entry's longest proper prefix that is also in the
vocabulary, and steps back when a position admits none. Two neighbours are compatible if replaying the merges of both
leaves the border between them open; a sequence whose neighbours are all compatible is the sequence the merges give.
Each position is abandoned at most once, so the work is linear in the word.

Decoding. All entries lie one after the other in one byte string; an entry's bytes are found by its offset and length.

Edge cases: a null or empty text has no tokens and decodes to the empty text. The strings of special tokens inside a
text become the special ids, as the tokenizers library does by default.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from collections.abc import Callable, Iterable, Iterator
from functools import lru_cache
from itertools import chain

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from bracket.session import ship

NEVER = 1 << 40
#: Words in each of a cache's two generations, pre-tokens and pairs that a model remembers: these bound a worker's memory.
CACHE_WORDS = 350_000
CACHE_PIECES = 120_000
CACHE_PAIRS = 400_000
#: Characters that Python's split() takes as white space and Unicode's White_Space property doesn't.
ODD_SPACE = re.compile("[\x1c-\x1f]")
SPACE = regex.compile(r"\p{White_Space}+")


def byte_letters() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies: Latin-1's printable characters stand for themselves, the other bytes take the characters from 256 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


class Vocabulary:
    """What text needs before its words are encoded, and what decoding needs: special tokens and the entries' strings."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.end: str = spec["model"]["end_of_word_suffix"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")")
        vocab: dict[str, int] = spec["model"]["vocab"]
        text = [b""] * (max([*vocab.values(), *self.special.values()]) + 1)
        for t, k in [*vocab.items(), *self.special.items()]:
            text[k] = t.encode() + b" "
        self.lengths = np.array([len(t) for t in text], dtype=np.int64)
        self.offsets = np.cumsum(self.lengths) - self.lengths
        self.blob = np.frombuffer(b"".join(text), dtype=np.uint8)
        self.prepare(spec, vocab)

    def prepare(self, spec: dict, vocab: dict[str, int]) -> None:
        """For what else a subclass takes from the file."""

    def parts(self, text: str) -> Iterator[str | int]:
        """A text's words in lower case, and the ids of special tokens between them."""
        if "<|" not in text:
            yield from normal_words(text)
            return
        for k, part in enumerate(self.cut.split(text)):
            if k % 2:
                yield self.special[part]
            else:
                yield from normal_words(part)

    def text(self, k: int) -> str:
        """The string of one id."""
        at = int(self.offsets[k])
        return self.blob[at : at + int(self.lengths[k]) - 1].tobytes().decode()

    def decode(self, ids: np.ndarray) -> bytes:
        """The text of ids in UTF-8: the entries' strings joined by a space, in pieces of bounded memory."""
        out = []
        for k in range(0, len(ids), 1 << 16):
            part = ids[k : k + (1 << 16)]
            lengths = self.lengths[part]
            ends = np.cumsum(lengths)
            at = np.repeat(self.offsets[part] - ends + lengths, lengths)
            at += np.arange(len(at))
            out.append(self.blob[at].tobytes())
        return b"".join(out)[:-1]


class BpeModel(Vocabulary):
    """A byte-level vocabulary with word ends and its merges, read from a tokenizer file."""

    def prepare(self, spec: dict, vocab: dict[str, int]) -> None:
        split = next(p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.pieces = regex.compile(split["pattern"]["Regex"])
        size = len(self.lengths)
        letters = byte_letters()
        # A word is spelled with chr(byte), its last byte with chr(256 + byte).
        spelled: list[str] = [""] * size
        for c, b in letters.items():
            spelled[vocab[c]], spelled[vocab[c + self.end]] = chr(b), chr(256 + b)
        self.rank = [-1] * size
        self.left, self.right = [-1] * size, [-1] * size
        self.merged: dict[int, int] = {}
        for k, pair in enumerate(spec["model"]["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            x, y, t = vocab[a], vocab[b], vocab[a + b]
            self.merged[x << 20 | y] = k
            self.rank[t], self.left[t], self.right[t], spelled[t] = k, x, y, spelled[x] + spelled[y]
        self.length = [len(s) for s in spelled]
        by_spelling = {s: t for t, s in enumerate(spelled) if s}
        self.shorter = [next((by_spelling[s[:n]] for n in range(len(s) - 1, 0, -1) if s[:n] in by_spelling), -1) for s in spelled]
        self.automaton = ahocorasick.Automaton()
        for s, t in by_spelling.items():
            self.automaton.add_word(s[::-1], t)
        self.automaton.make_automaton()
        self.pairs: dict[int, bool] = {}
        self.words: dict[str, list[int]] = {}

    def compatible(self, a: int, b: int) -> bool:
        """Whether the border between neighbours a and b stays open while their own merges run in rank order."""
        key = a << 20 | b
        if (known := self.pairs.get(key)) is None:
            if len(self.pairs) >= CACHE_PAIRS:
                self.pairs.clear()
            known = self.pairs[key] = self._replay(a, b)
        return known

    def _replay(self, a: int, b: int) -> bool:
        edge_a, edge_b = [a], [b]  # what touches the border, from the whole entry down to a byte
        while self.right[edge_a[-1]] >= 0:
            edge_a.append(self.right[edge_a[-1]])
        while self.left[edge_b[-1]] >= 0:
            edge_b.append(self.left[edge_b[-1]])
        x, y = edge_a.pop(), edge_b.pop()
        while True:
            across = self.merged.get(x << 20 | y, NEVER)
            grow_x = self.rank[edge_a[-1]] if edge_a else NEVER
            grow_y = self.rank[edge_b[-1]] if edge_b else NEVER
            # Equal ranks merge from the left: a's own merge first, then the border, then b's own.
            if across < grow_x and across <= grow_y and across < NEVER:
                return False
            if grow_x <= grow_y:
                if not edge_a:
                    return True
                x = edge_a.pop()
            else:
                y = edge_b.pop()

    def encode_piece(self, piece: str) -> list[int]:
        """The ids of one pre-token."""
        raw = piece.encode().decode("latin-1")
        word = raw[:-1] + chr(ord(raw[-1]) + 256)
        n = len(word)
        longest = [-1] * (n + 1)
        for at, t in self.automaton.iter(word[::-1]):  # the longest match of an end comes first
            if longest[n - 1 - at] < 0:
                longest[n - 1 - at] = t
        out: list[int] = []
        dead: set[int] = set()
        at, t = 0, longest[0]
        length, shorter, compatible = self.length, self.shorter, self.compatible
        while at < n:
            while t >= 0 and (at + length[t] in dead or (out and not compatible(out[-1], t))):
                t = shorter[t]
            if t >= 0:
                out.append(t)
                at += length[t]
                t = longest[at]
            else:
                dead.add(at)
                last = out.pop()
                at -= length[last]
                t = shorter[last]
        return out

    def encode_word(self, word: str) -> list[int]:
        """The ids of a lower-case word without white space: its pre-tokens' one after the other."""
        out: list[int] = []
        for piece in self.pieces.findall(word):
            ids = self.words.get(piece)
            if ids is None:
                if len(self.words) >= CACHE_PIECES:
                    self.words.clear()
                ids = self.words[piece] = self.encode_piece(piece)
            out += ids
        return out

    def encode(self, text: str | None) -> np.ndarray:
        """A text's ids."""
        out: list[int] = []
        for part in self.parts(text or ""):
            out += [part] if isinstance(part, int) else self.encode_word(part)
        return np.array(out, dtype="<u4")


def normal_words(text: str) -> list[str]:
    """NFC, character-wise lower case, cut at white space."""
    if not text.isascii():
        text = unicodedata.normalize("NFC", text)
        if "Σ" in text:  # lower() has another form at a word's end
            text = text.replace("Σ", "σ")
    text = text.lower()
    if ODD_SPACE.search(text):
        return [w for w in SPACE.split(text) if w]
    return text.split()


@lru_cache(maxsize=2)
def vocabulary(path: str) -> Vocabulary:
    """The strings of a file, once for each worker process."""
    return Vocabulary(path)


@lru_cache(maxsize=2)
def model(path: str) -> BpeModel:
    """The model of a file, once for each worker process."""
    return BpeModel(path)


class WordTable:
    """Packed ids (little-endian unsigned 32 bits) of words, filled by a function from words to their packed ids.

    Two generations of `bound` words each: a full one becomes the old one, whose words move back as they are met, so that
    frequent words stay and memory is bounded.
    """

    def __init__(self, fill: Callable[[list[str]], Iterable[bytes]], bound: int = CACHE_WORDS):
        self.fill, self.bound = fill, bound
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def learn(self, words: Iterable[str]) -> None:
        """Make sure that all these words are in the young generation."""
        all_ = set(words)
        unknown = all_.difference(self.young)
        if len(self.young) + len(unknown) > self.bound:
            self.young, self.old = {}, self.young
            unknown = all_
        new = []
        for w in unknown:
            if (packed := self.old.get(w)) is None:
                new.append(w)
            else:
                self.young[w] = packed
        self.young.update(zip(new, self.fill(new), strict=True))

    def pack(self, words: list[str]) -> bytes:
        try:
            return b"".join(map(self.young.__getitem__, words))
        except KeyError:
            self.learn(words)
            return b"".join(map(self.young.__getitem__, words))


@lru_cache(maxsize=2)
def own_words(path: str) -> WordTable:
    m = model(path)
    return WordTable(lambda words: (np.array(m.encode_word(w), dtype="<u4").tobytes() for w in words))


def pack_text(m: Vocabulary, table: WordTable, text: str | None) -> bytes:
    """A text's packed ids."""
    if not text:
        return b""
    if "<|" not in text:
        return table.pack(normal_words(text))
    return b"".join(np.array([p], dtype="<u4").tobytes() if isinstance(p, int) else table.pack([p]) for p in m.parts(text))


def pack_texts(m: Vocabulary, table: WordTable, texts: Iterable[str | None], chars: int = 1 << 19) -> Iterator[bytes]:
    """Packed ids of texts in order. New words of about `chars` characters of text are learned together: few large calls instead of many small ones."""
    held: list[str] = []
    size = 0

    def out() -> Iterator[bytes]:
        words = [None if "<|" in t else normal_words(t) for t in held]
        table.learn(chain.from_iterable(w for w in words if w))
        get = table.young.__getitem__
        ready = [None if w is None else b"".join(map(get, w)) for w in words]
        for t, packed in zip(held, ready, strict=True):
            yield pack_text(m, table, t) if packed is None else packed

    for text in texts:
        held.append(text or "")
        size += len(held[-1])
        if size >= chars:
            yield from out()
            held, size = [], 0
    yield from out()


class Digits(dict):
    """Each id in decimal, with the space that follows."""

    def __missing__(self, k: int) -> bytes:
        return self.setdefault(k, b"%d " % k)


def encode_documents(df: DataFrame, path: str, text: str = "text", key: str = "doc_id", with_ids: bool = True) -> DataFrame:
    """Per row of df: key, n_tokens, and ids (packed little-endian unsigned 32 bits) or, without ids, digests of ids and of the decoded text.

    Row-local: no shuffle. A null text counts as empty; null keys and repeated rows stay as they are; other columns are not read.
    """
    ship(df.sparkSession)
    if with_ids:
        schema = pa.schema([(key, pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.binary())])
    else:
        schema = pa.schema([(key, pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, table, digits = model(path), own_words(path), Digits()
        for batch in batches:
            packed = list(pack_texts(m, table, batch.column(1).to_pylist()))
            cols = [batch.column(0).cast(pa.int64()), pa.array([len(p) // 4 for p in packed], pa.int64())]
            if with_ids:
                cols.append(pa.array(packed, pa.binary()))
            else:
                ids = [np.frombuffer(p, dtype="<u4") for p in packed]
                cols.append(pa.array([hashlib.sha256(b"".join(map(digits.__getitem__, i.tolist()))[:-1]).hexdigest() for i in ids]))
                cols.append(pa.array([hashlib.sha256(m.decode(i)).hexdigest() for i in ids]))
            yield pa.RecordBatch.from_arrays(cols, schema=schema)

    kinds = {"n_tokens": "long", "ids": "binary", key: "long"}
    return df.select(key, text).mapInArrow(rows, ", ".join(f"{f.name} {kinds.get(f.name, 'string')}" for f in schema))


def decode_documents(df: DataFrame, path: str, ids: str = "ids", key: str = "doc_id") -> DataFrame:
    """The inverse direction: per row, key and the text of its packed ids (null ids: empty text)."""
    ship(df.sparkSession)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(path)
        for batch in batches:
            texts = [m.decode(np.frombuffer(p or b"", dtype="<u4")).decode("utf-8") for p in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(texts, pa.string())], names=[key, "text"])

    return df.select(key, ids).mapInArrow(rows, f"{key} long, text string")
