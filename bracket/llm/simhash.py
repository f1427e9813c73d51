"""Near-duplicate groups by 64-bit similarity fingerprints and BK-trees.

Fingerprints: every run of `words` words (repeats included) is hashed by XXH64; a bit is set if it is set in over half
of the hashes. Equal fingerprints are merged first. Distinct fingerprints are dealt to shards so that two within the
radius meet in at least one: the 64 bits are cut into radius + 2 blocks, of which any two fingerprints within the radius
share at least two, and every pair of blocks is a shard key. A shard's fingerprints form a BK-tree: a child hangs under
its parent by their Hamming distance, and a search follows only edges whose distance lies within the radius of the
query's own distance to the parent. Trees live where their shard is; nothing that grows with the corpus is broadcast.
Each shard reports a spanning forest (at most one link a fingerprint), not its pairs, and star contraction joins the forests.

Edge cases: a null or empty text has fingerprint zero, linked like any other; fewer words than a shingle: the whole
sequence is the one shingle; rows with a null doc_id keep their fingerprint and get their group's least doc_id, null if
it has none; repeated rows stay; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bracket.llm.components import components
from bracket.session import ship, written

WORDS = 3
RADIUS = 2
SEED = 42


def fingerprint(text: bytes | None, words: int = WORDS) -> int:
    """The unsigned fingerprint of a text in UTF-8."""
    found = (text or b"").lower().split()  # bytes: A-Z and ASCII white space only
    if not found:
        return 0
    if len(found) <= words:
        return xxhash.xxh64_intdigest(b" ".join(found), SEED)
    line = b" ".join(found)
    ends = list(itertools.accumulate(len(w) + 1 for w in found))
    digest = xxhash.xxh64_digest
    hashes = b"".join([digest(line[a : b - 1], SEED) for a, b in zip([0, *ends], ends[words - 1 :], strict=False)])
    table = np.frombuffer(hashes, dtype=np.uint8).reshape(-1, 8)
    n, ones = len(table), np.zeros(64, dtype=np.int64)
    for k in range(0, n, 255):  # counts of a slice fit a byte
        ones += np.unpackbits(table[k : k + 255], axis=1).sum(axis=0, dtype=np.uint8)
    return int.from_bytes(np.packbits(2 * ones > n).tobytes(), "big")


def fingerprints(df: DataFrame, words: int = WORDS, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: key and fp, the fingerprint's bits as a signed long. Row-local."""
    ship(df.sparkSession)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([fingerprint(t, words) for t in batch.column(1).to_pylist()], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(found.view(np.int64))], names=[key, "fp"])

    return df.select(key, F.col(text).cast("binary").alias(text)).mapInArrow(rows, f"{key} long, fp long")


class BkTree:
    """Distinct fingerprints; children hang by their Hamming distance to the parent."""

    def __init__(self, values: np.ndarray):
        self.values = values
        self.children: list[list[tuple[int, int]]] = [[] for _ in values]
        todo = [np.arange(len(values))] if len(values) else []
        while todo:
            group = todo.pop()
            root, rest = int(group[0]), group[1:]
            if not len(rest):
                continue
            d = np.bitwise_count(values[rest] ^ values[root])
            order = np.argsort(d, kind="stable")
            rest, d = rest[order], d[order]
            for part in np.split(rest, np.flatnonzero(np.diff(d)) + 1):
                self.children[root].append((int(np.bitwise_count(values[part[0]] ^ values[root])), int(part[0])))
                todo.append(part)

    def search(self, queries: np.ndarray, radius: int) -> Iterator[tuple[int, np.ndarray]]:
        """For each node within the radius of any query: the node and those queries' positions. Queries travel the tree together."""
        todo = [(0, np.arange(len(queries)))] if len(self.values) and len(queries) else []
        while todo:
            node, at = todo.pop()
            d = np.bitwise_count(queries[at] ^ self.values[node]).astype(np.int16)
            if len(hit := at[d <= radius]):
                yield node, hit
            for edge, child in self.children[node]:
                if len(follow := at[np.abs(d - edge) <= radius]):
                    todo.append((child, follow))


def forest(values: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Links (position, position of its root) that connect what the radius connects."""
    n = len(values)
    root = list(range(n))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for node, hits in BkTree(values).search(values, radius):
        a = find(node)
        for i in hits[hits < node].tolist():
            if (b := find(i)) != a:
                a, b = min(a, b), max(a, b)
                root[b] = a
    return [(i, r) for i in range(n) if (r := find(i)) != i]


def shard_masks(radius: int) -> list[int]:
    """Masks of two of the radius + 2 blocks of bits each: two words within the radius agree under one of them."""
    cuts = [64 * k // (radius + 2) for k in range(radius + 3)]
    blocks = [((1 << b) - (1 << a)) for a, b in itertools.pairwise(cuts)]
    return [a | b for a, b in itertools.combinations(blocks, 2)]


def links(distinct: DataFrame, radius: int = RADIUS) -> DataFrame:
    """From distinct fingerprints (fp long) to links (u, v) that connect all within the radius. Shuffles one narrow row for each shard key."""
    ship(distinct.sparkSession)
    signed = lambda m: m - (1 << 64) if m >> 63 else m
    masks = F.array(*[F.struct(F.lit(k).alias("k"), F.col("fp").bitwiseAND(F.lit(signed(m))).alias("part")) for k, m in enumerate(shard_masks(radius))])
    keyed = distinct.select("fp", F.inline(masks).alias("k", "part"))
    n = max(8, int(distinct.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = keyed.repartition(n, "k", "part").sortWithinPartitions("k", "part", "fp")

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        at: tuple | None = None

        def out() -> pa.RecordBatch:
            values = np.concatenate(held)
            pairs = np.array(forest(values.view(np.uint64), radius), dtype=np.int64).reshape(-1, 2)
            return pa.RecordBatch.from_arrays([pa.array(values[pairs[:, 0]]), pa.array(values[pairs[:, 1]])], names=["u", "v"])

        for batch in batches:
            fp, k, part = (batch.column(i).to_numpy() for i in range(3))
            edges = [0, *(np.flatnonzero((np.diff(k) != 0) | (np.diff(part) != 0)) + 1).tolist(), len(fp)]
            for a, b in itertools.pairwise(edges):
                if a == b:
                    continue
                now = (k[a], part[a])
                if now != at:
                    if sum(map(len, held)) > 1:
                        yield out()
                    held, at = [], now
                held.append(fp[a:b])
        if sum(map(len, held)) > 1:
            yield out()

    return dealt.mapInArrow(rows, "u long, v long")


def near_duplicates(df: DataFrame, words: int = WORDS, radius: int = RADIUS, key: str = "doc_id") -> DataFrame:
    """Per row of df: key, fingerprint (16 lower-case hex digits), component_id (least key of all reachable)."""
    prints = written(fingerprints(df, words, key), "prints")
    distinct = written(prints.groupBy("fp").agg(F.min(key).alias("least")), "distinct")
    label = components(links(distinct.select("fp"), radius)).select(F.col("u").alias("fp"), F.col("v").alias("label"))
    grouped = distinct.join(label, "fp", "left").withColumn("label", F.coalesce("label", "fp"))
    least = grouped.groupBy("label").agg(F.min("least").alias("component_id"))
    class_of = grouped.join(least, "label").select("fp", "component_id")
    digits = F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint")
    return prints.join(class_of, "fp").select(key, digits, "component_id")
