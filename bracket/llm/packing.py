"""Best-fit packing of token sequences into a fixed capacity, in bulk-synchronous supersteps.

Documents are dealt out by length and ranked inside each length, in parallel; documents of one length are
interchangeable, so all that the matching needs is how many there are of each length: at most `capacity` runs, however
large the corpus. Gaps (sequences with equal room left) are runs too. A superstep takes the longest open run of
documents, sweeps to its successor among the gaps (the smallest gap that holds it), gives the k-th document of the
run the k-th sequence of that gap run, so that two documents never claim the same gap, moves the filled sequences to
their new gap run and goes on until no document is left; where no gap is large enough, new sequences are opened. This is
best-fit decreasing, exact, with state bounded by the capacity. The outcome is a list of segments (length, ranks from
and to, first sequence, offset); every document finds its segment by its rank with a binary search, in parallel.

Skew: one length may hold a third of all rows. Ranks are therefore taken inside (length, salt) cells and shifted by the
cells' counts, of which there are at most capacity * SALTS.

Edge cases: a null or empty text is the closing token alone; repeated rows are packed as often as they occur; an empty
table gives no rows; other columns are not read.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bracket.llm.bpe import CACHE_PIECES, Vocabulary, WordTable, pack_texts, vocabulary
from bracket.session import ship, written

CAPACITY = 4096
CLOSING = 1
SALTS = 32


class LibraryWords:
    """Packed ids of words by the tokenizers library.

    A word of letters, with or without one other character after it, consists of pre-tokens that are known without the
    library; these are encoded together in one text, which costs half of a call for each, and told apart by the
    vocabulary's word ends. Other words are encoded as they are.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # special strings are cut out of the text before
        m = vocabulary(path)
        self.end = np.zeros(len(m.lengths), dtype=bool)
        self.end[[k for k in range(len(m.lengths)) if m.text(k).endswith(m.end)]] = True
        self.pieces = WordTable(self.encode_pieces, CACHE_PIECES)

    def encode_pieces(self, pieces: list[str]) -> list[bytes]:
        if not pieces:
            return []
        ids = np.array(self.tokenizer.encode_batch_fast([" ".join(pieces)], add_special_tokens=False)[0].ids, dtype="<u4")
        packed, at, out = ids.tobytes(), 0, []
        for to in ((np.flatnonzero(self.end[ids]) + 1) * 4).tolist():
            out.append(packed[at:to])
            at = to
        return out

    def __call__(self, words: list[str]) -> list[bytes]:
        plain = [w.isalpha() or (w[:-1].isalpha() and w[-1] in ".,!?:;|%&$*#") for w in words]
        self.pieces.learn([p for w, ok in zip(words, plain, strict=True) if ok for p in ((w,) if w[-1].isalpha() else (w[:-1], w[-1]))])
        odd = [w for w, ok in zip(words, plain, strict=True) if not ok]
        rest = iter(self.tokenizer.encode_batch_fast(odd, add_special_tokens=False))
        known = self.pieces.young
        return [(known[w] if w[-1].isalpha() else known[w[:-1]] + known[w[-1]]) if ok else np.array(next(rest).ids, dtype="<u4").tobytes() for w, ok in zip(words, plain, strict=True)]


@lru_cache(maxsize=2)
def library_words(path: str) -> WordTable:
    """Word ids from the tokenizers library."""
    return WordTable(LibraryWords(path))


def cut_tokens(df: DataFrame, path: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """Tokenize and cut: per piece doc_id, piece, start, length, ids_crc32 and, if asked for, the packed ids. Row-local."""
    ship(df.sparkSession)
    fields = [("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())] + [("ids", pa.binary())] * with_ids
    schema, width = pa.schema(fields), 4 * capacity
    close = np.array([CLOSING], dtype="<u4").tobytes()

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m: Vocabulary = vocabulary(path)
        table = library_words(path)
        for batch in batches:
            cols: list[list] = [[] for _ in fields]
            for key, ids in zip(batch.column(0).to_pylist(), pack_texts(m, table, batch.column(1).to_pylist()), strict=True):
                packed = ids + close
                for k, at in enumerate(range(0, len(packed), width)):
                    part = packed[at : at + width]
                    for col, x in zip(cols, (key, k, at // 4, len(part) // 4, zlib.crc32(part), part), strict=False):
                        col.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

    ddl = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    return df.select("doc_id", "text").mapInArrow(rows, ddl)


def best_fit(counts: np.ndarray, capacity: int) -> tuple[dict[str, np.ndarray], int]:
    """The supersteps. counts[n]: documents of length n. Gives the segments, ordered by length and rank, and the number of sequences.

    A gap run is a list of (first sequence, how many); taking documents splits at most one stretch a superstep.
    """
    gaps: dict[int, list[tuple[int, int]]] = {}
    open_gap = np.zeros(capacity + 1, dtype=bool)
    segments: list[tuple[int, int, int, int, int]] = []  # length, rank from, rank to, first sequence, offset
    sequences = 0

    def give(gap: int, first: int, n: int) -> None:
        if gap:
            gaps.setdefault(gap, []).append((first, n))
            open_gap[gap] = True

    for length in range(capacity, 0, -1):
        left, rank = int(counts[length]), 0
        while left:
            later = open_gap[length:]
            step = int(later.argmax()) if later.any() else -1  # the successor sweep
            if step >= 0:
                gap = length + step
                first, n = gaps[gap].pop()
                take = min(n, left)
                if take < n:
                    gaps[gap].append((first + take, n - take))
                elif not gaps[gap]:
                    open_gap[gap] = False
            else:
                gap, first = capacity, sequences
                fit = capacity // length
                take = -(-left // fit)  # as many new sequences as this run fills by itself
                sequences += take
            segments.append((length, rank, rank + take, first, capacity - gap))
            give(gap - length, first, take)
            rank, left = rank + take, left - take
    table = np.array(segments, dtype=np.int64).reshape(-1, 5)
    table = table[np.lexsort((table[:, 1], table[:, 0]))]
    return {k: table[:, i].copy() for i, k in enumerate(("length", "from", "to", "sequence", "offset"))}, sequences


def place(pieces: DataFrame, capacity: int = CAPACITY, key: str = "doc_id") -> DataFrame:
    """Assign every piece (columns key, piece, length, any others) its sequence_id and offset.

    pieces must be stored (see written()): it is read twice. Shuffles: the (length, salt) counts, and the pieces' own narrow rows once.
    """
    spark = pieces.sparkSession
    salted = pieces.withColumn("_salt", F.pmod(F.xxhash64(key, "piece", "start"), F.lit(SALTS)).cast("int"))
    # Bounded by capacity * SALTS rows.
    cells = salted.groupBy("length", "_salt").agg(F.count("*").alias("n")).toArrow()
    cell = np.zeros((capacity + 1, SALTS), dtype=np.int64)
    np.add.at(cell, (cells["length"].to_numpy(), cells["_salt"].to_numpy()), cells["n"].to_numpy())
    segments, _ = best_fit(cell.sum(axis=1), capacity)
    shift = np.cumsum(cell, axis=1) - cell
    wide = 1 << 44  # above any rank
    bounds = segments["length"] * wide + segments["from"]
    known = spark.sparkContext.broadcast((shift, bounds, segments))
    ranked = salted.withColumn("_rank", F.row_number().over(Window.partitionBy("length", "_salt").orderBy(key, "piece", "start")))
    names = [c for c in pieces.columns]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shift, bounds, segments = known.value
        for batch in batches:
            length, salt, rank = (batch.column(batch.schema.get_field_index(c)).to_numpy() for c in ("length", "_salt", "_rank"))
            rank = rank - 1 + shift[length, salt]
            at = np.searchsorted(bounds, length * wide + rank, side="right") - 1
            out = [batch.column(batch.schema.get_field_index(c)) for c in names]
            out += [pa.array(segments["sequence"][at] + rank - segments["from"][at]), pa.array(segments["offset"][at])]
            yield pa.RecordBatch.from_arrays(out, names=[*names, "sequence_id", "offset"])

    ddl = ", ".join(f"`{n}` {t}" for n, t in pieces.dtypes) + ", sequence_id long, offset long"
    return ranked.mapInArrow(rows, ddl)


def pack_documents(df: DataFrame, path: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """Tokenize, cut and pack: per piece doc_id, piece, start, length, ids_crc32 (and ids), sequence_id, offset."""
    ship(df.sparkSession)
    return place(written(cut_tokens(df, path, capacity, with_ids), "pieces"), capacity)


__all__ = ["best_fit", "cut_tokens", "pack_documents", "place"]
