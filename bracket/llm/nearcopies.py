"""Near copies by exact similarity: texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

A text's set holds the XXH64 hashes of its runs of `words` words. Texts of equal sets are one node. Sets are ordered by one
order of all shingles, frequent ones last (a bounded sample tells which; the order decides cost, never the result). Two
sets that are similar enough share a shingle among the first n - ceil(0.8 n) + 1 of each, so only these are dealt out by
shingle. Pairs that meet are dropped if their sizes, places, or 512-bit parities (a lower bound of the sets' difference)
rule out the similarity, and so are pairs that share too few of their leading shingles: what one of them has before the
end of the other's leading shingles and doesn't share there, it doesn't share at all. The rest is decided by the sets themselves.

Links come from similarity fingerprints first: each set has a 64-bit SimHash, BK-trees link those within RADIUS bits
(`bracket/llm/simhash.py`), and the sets themselves confirm each link. Fingerprints of similar sets may differ by more bits
than a tree can search for, so an exact search of the shingles adds what they miss.

A group is what links connect, so pairs inside a group need no test: two rounds of the search test each text's nearest partners in
other groups, which is linear in the rows dealt, and the last round tests every remaining pair between groups.

Edge cases: null, empty and blank texts have one set in common; fewer words than a shingle: the whole sequence is the one
shingle; case and white space don't count; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bracket.llm import simhash
from bracket.llm.components import components
from bracket.llm.linededup import text_key
from bracket.session import discard, fresh, ship, written

#: Fixed values. The similarity is 4/5 throughout: |A & B| * 9 >= (|A| + |B|) * 4, and |A ^ B| * 9 <= |A| + |B|.
WORDS = 5
SEED = 42
SAMPLE_TEXTS = 2000
MAX_FREQUENT = 50_000
RADIUS = 3
BITS = 512
NEAREST = 1
CHUNK = 50_000
#: Above this many shingles in two sets, a parity hardly tells them from strangers.
TOLD_APART = 1400
#: Bits of a table of marked keys, which bounds what is broadcast; more keys only mark more rows that are none.
MARKS = 1 << 23


def shingles(text: bytes | None, words: int = WORDS) -> np.ndarray:
    """The set of a text in UTF-8, as a sorted array of hashes."""
    found = (text or b"").lower().split()  # bytes: A-Z and ASCII white space only
    digest = xxhash.xxh64_digest
    if len(found) <= words:
        hashes = digest(b" ".join(found), SEED)
    else:
        line = b" ".join(found)
        ends = np.cumsum([len(w) + 1 for w in found]).tolist()
        hashes = b"".join([digest(line[a : b - 1], SEED) for a, b in zip([0, *ends], ends[words - 1 :], strict=False)])
    return np.unique(np.frombuffer(hashes, dtype=">u8").astype(np.uint64))


def leading(values: np.ndarray, frequent: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The shingles of a set that a similar set must share one of: the first in the order of all shingles."""
    n = len(values)
    rank = np.zeros(n, dtype=np.int64)
    if len(frequent):
        at = np.minimum(np.searchsorted(frequent, values), len(frequent) - 1)
        rank = np.where(frequent[at] == values, counts[at], 0)
    return values[np.lexsort((values, rank))[: n - (4 * n + 4) // 5 + 1]]


def parity(values: np.ndarray) -> bytes:
    return np.packbits((np.bincount((values % BITS).astype(np.int64), minlength=BITS) & 1).astype(np.uint8)).tobytes()


def fingerprint(values: np.ndarray) -> int:
    """The unsigned SimHash of a set: a bit is set if it is set in over half of the hashes."""
    ones = np.unpackbits(values.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(values)).tobytes(), "big")


def _lists(found: list[np.ndarray]) -> pa.ListArray:
    ends = np.cumsum([0, *map(len, found)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array((np.concatenate(found) if found else np.empty(0, np.uint64)).view(np.int64)))


def frequent_shingles(docs: DataFrame, words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Shingles of several of about SAMPLE_TEXTS texts and in how many they are, by shingle; MAX_FREQUENT at most."""
    step = max(1, docs.count() // SAMPLE_TEXTS)
    some = docs.select(text_key(F.col("text")).alias("tx"), F.col("text").cast("binary").alias("text")).where(F.pmod("tx", F.lit(step)) == 0).dropDuplicates(["tx"])

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for text in batch.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(shingles(text, words).view(np.int64))], names=["h"])

    counted = some.select("text").mapInArrow(rows, "h long").groupBy("h").agg(F.count("*").alias("k")).where("k > 1")
    top = sorted((r["h"] % (1 << 64), r["k"]) for r in counted.orderBy(F.desc("k"), "h").limit(MAX_FREQUENT).collect())
    return np.array([h for h, _ in top], dtype=np.uint64), np.array([k for _, k in top], dtype=np.int64)


def sets(docs: DataFrame, words: int = WORDS, key: str = "doc_id") -> DataFrame:
    """Per row: key, the text's hash tx, its set's hash, size, leading shingles, parities and fingerprint fp."""
    frequent, counts = frequent_shingles(docs, words)
    names = [key, "tx", "node", "n", "lead", "parity", "fp"]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [shingles(t, words) for t in batch.column(2).to_pylist()]
            node = np.array([xxhash.xxh3_64_intdigest(v.tobytes()) for v in found], dtype=np.uint64).view(np.int64)
            lead = _lists([leading(v, frequent, counts) for v in found])
            fp = np.array([fingerprint(v) for v in found], dtype=np.uint64).view(np.int64)
            out = [batch.column(0).cast(pa.int64()), batch.column(1), pa.array(node), pa.array([len(v) for v in found], pa.int32()), lead, pa.array([parity(v) for v in found], pa.binary())]
            yield pa.RecordBatch.from_arrays([*out, pa.array(fp)], names=names)

    plain = docs.select(key, text_key(F.col("text")).alias("tx"), F.col("text").cast("binary").alias("text"))
    return plain.mapInArrow(rows, f"{key} long, tx long, node long, n int, lead array<long>, parity binary, fp long")


def by_fingerprint(nodes: DataFrame) -> DataFrame:
    """Pairs (u, v) of nodes (node, fp): the first node of a fingerprint with its others, and the first nodes of fingerprints that BK-trees link."""
    first = written(nodes.groupBy("fp").agg(F.min("node").alias("first")), "first")
    same = nodes.select("node", "fp").join(first, "fp").where("node != first").select(F.col("node").alias("u"), F.col("first").alias("v"))
    one, two = (first.select(F.col("fp").alias(c), F.col("first").alias(f"_{c}")) for c in ("u", "v"))
    linked = simhash.links(first.select("fp"), RADIUS).distinct().join(one, "u").join(two, "v")
    return same.unionByName(linked.select(F.col("_u").alias("u"), F.col("_v").alias("v")))


def meeting(nodes: DataFrame) -> DataFrame:
    """A row for each leading shingle h of a node that another node of a fitting size has among its own."""
    dealt = nodes.select("node", "n", F.posexplode("lead").alias("at", "h"))
    by_size = Window.partitionBy("h").orderBy("n", "node")
    less, more = F.lag("n").over(by_size), F.lead("n").over(by_size)
    near = dealt.withColumn("_a", less).withColumn("_b", more).where((F.col("_a") * 5 >= F.col("n") * 4) | (F.col("n") * 5 >= F.col("_b") * 4))
    return near.select("h", "node", "n", "at")


def between_groups(met: DataFrame, label: DataFrame) -> DataFrame:
    """Rows of met with their node's label, of shingles that nodes of several labels share; others can't link groups any more."""
    here = met.join(label, "node", "left").withColumn("label", F.coalesce("label", "node"))
    whole = Window.partitionBy("h")
    ends = here.withColumn("_a", F.min("label").over(whole)).withColumn("_b", F.max("label").over(whole))
    return ends.where("_a != _b").select("h", "node", "n", "at", "label")


def candidates(rows: DataFrame, nearest: bool) -> DataFrame:
    """From rows (h, node, n, at, parity, label) to pairs of different labels that may be similar, one row for each shared h.

    Columns: u, v, apart, ahead (no early shingle rules the pair out), need (how many rows a similar pair has). nearest: for each row only the least apart.
    """
    many = max(8, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = rows.select("h", "node", "label", "n", "at", "parity").repartition(many, "h").sortWithinPartitions("h", "n", "node")

    def pairs(h, node, label, n, at, bits) -> pa.RecordBatch:
        best, far = np.full(len(h), -1), np.full(len(h), BITS + 1)
        us, vs, ds, es, ks = [], [], [], [], []
        low, d = np.arange(len(h)), 1
        while len(low := low[low + d < len(h)]):
            low = low[(h[low] == h[low + d]) & (5 * n[low] >= 4 * n[low + d])]  # sizes rise inside h: what ends here ends for good
            a = low[label[low] != label[low + d]]
            both = n[a] + n[a + d]
            ahead = 9 * np.minimum(n[a] - at[a], n[a + d] - at[a + d]) >= 4 * both
            if nearest:
                a, both, ahead = a[ahead], both[ahead], ahead[ahead]
            apart = np.bitwise_count(bits[a] ^ bits[a + d]).sum(axis=1).astype(np.int64)
            ok = 9 * apart <= both
            a, both, ahead, apart = a[ok], both[ok], ahead[ok], apart[ok]
            if nearest:
                for x, y in ((a, a + d), (a + d, a)):
                    better = apart < far[x]
                    best[x[better]], far[x[better]] = y[better], apart[better]
            else:
                beyond = (4 * np.maximum(n[a], n[a + d]) + 4) // 5 - 1  # what follows the leading shingles
                us, vs, ds, es, ks = [*us, node[a]], [*vs, node[a + d]], [*ds, apart], [*es, ahead], [*ks, (4 * both + 8) // 9 - beyond]
            d += 1
        if nearest:
            hit = np.flatnonzero(best >= 0)
            both = n[hit] + n[best[hit]]
            us, vs, ds, es, ks = [node[hit]], [node[best[hit]]], [far[hit]], [np.ones(len(hit))], [np.where(both > TOLD_APART, both // 40, 1)]
        out = [np.concatenate(x) if x else np.empty(0, np.int64) for x in (us, vs, ds, es, ks)]
        return pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)) for x in out], names=["u", "v", "apart", "ahead", "need"])

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        size = 0
        for batch in batches:
            cols = [batch.column(i).to_numpy().astype(np.int64) for i in range(5)]
            held.append([*cols, np.frombuffer(b"".join(batch.column(5).to_pylist()), dtype=np.uint64).reshape(-1, BITS // 64)])
            size += batch.num_rows
            if size >= CHUNK and batch.num_rows and held[0][0][0] != cols[0][-1]:
                whole = [np.concatenate(x) for x in zip(*held, strict=True)]
                cut = int(np.flatnonzero(whole[0] != whole[0][-1])[-1]) + 1
                yield pairs(*[x[:cut] for x in whole])
                held, size = [[x[cut:] for x in whole]], len(whole[0]) - cut
        if size:
            yield pairs(*[np.concatenate(x) for x in zip(*held, strict=True)])

    return dealt.mapInArrow(found, "u long, v long, apart long, ahead long, need long")


def marked(df: DataFrame, keys: DataFrame, by: str, name: str) -> DataFrame:
    """df with a boolean column name: it is true wherever the long column `by` is one of those in keys, and false in most other rows.

    What is broadcast is a table of MARKS bits, however many keys there are.
    """
    word, bits = fresh(df, "mark_word"), fresh(df, "mark_bits")
    place = lambda c: F.floor(F.pmod(F.col(c), F.lit(MARKS)) / 64)
    one = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.col(by), F.lit(64)).cast("int"))
    table = keys.select(place(by).alias(word), one.alias(bits)).groupBy(word).agg(F.bit_or(bits).alias(bits))
    found = df.withColumn(word, place(by)).join(F.broadcast(table), word, "left")
    set_here = F.getbit(F.col(bits), F.pmod(F.col(by), F.lit(64)).cast("int")) == 1
    return found.select(*df.columns, F.coalesce(set_here, F.lit(False)).alias(name))


def _texts(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(node, text) of wanted nodes (node, tx), from a text that has the set. Texts shrink on their way, sets of hashes don't."""
    texts = docs.select(text_key(F.col("text")).alias("tx"), F.col("text").cast("binary").alias("text"))
    return marked(texts, wanted, "tx", "hit").where("hit").join(wanted, "tx").select("node", "text").dropDuplicates(["node"])


def alike(pairs: DataFrame, texts: DataFrame, words: int) -> DataFrame:
    """The pairs (u, v) whose sets have the similarity."""
    one, two = (texts.select(F.col("node").alias(c), F.col("text").alias(f"_{c}")) for c in ("u", "v"))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held: dict[int, np.ndarray] = {}  # of a batch's nodes
            us, vs = [], []
            for u, v, a, b in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                for node, text in ((u, a), (v, b)):
                    if node not in held:
                        held[node] = shingles(text, words)
                x, y = held[u], held[v]
                if 9 * len(np.intersect1d(x, y, assume_unique=True)) >= 4 * (len(x) + len(y)):
                    us.append(u)
                    vs.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(us, pa.int64()), pa.array(vs, pa.int64())], names=["u", "v"])

    return pairs.join(one, "u").join(two, "v").select("u", "v", "_u", "_v").mapInArrow(rows, "u long, v long")


def near_copies(docs: DataFrame, words: int = WORDS, key: str = "doc_id") -> DataFrame:
    """Per row of docs: key, tx (its text's hash) and label, which rows share that chains of similar texts connect."""
    spark = docs.sparkSession
    ship(spark)
    whole = written(sets(docs, words, key), "sets")
    rows = written(whole.select(key, "tx", "node"), "rows")
    nodes = written(whole.groupBy("node").agg(F.min("tx").alias("tx"), F.first("n").alias("n"), F.first("lead").alias("lead"), F.first("parity").alias("parity"), F.first("fp").alias("fp")), "nodes")
    discard(whole)
    met = written(meeting(nodes), "meeting")
    narrow = written(nodes.drop("lead"), "narrow")
    discard(nodes)
    links = None

    def confirmed(pairs: DataFrame) -> DataFrame:
        """links with those of pairs that are similar."""
        ends = pairs.select(F.col("u").alias("node")).unionByName(pairs.select(F.col("v").alias("node"))).distinct()
        full = written(_texts(docs, written(narrow.select("node", "tx").join(ends, "node", "left_semi"), "wanted")), "full")
        now = alike(pairs, full, words)
        now = written(now if links is None else links.unionByName(now), "links")
        discard(full)
        return now

    def suggested(pairs: DataFrame) -> DataFrame:
        return written(pairs.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "pairs")

    links = confirmed(suggested(by_fingerprint(narrow)))
    label = components(links).select(F.col("u").alias("node"), F.col("v").alias("label"))
    for k, nearest in enumerate((True, True, False)):
        # Rows stay narrow where they are stored; the parities join them for the comparison alone.
        at = written(between_groups(met, label), "meeting")
        met = at.select("h", "node", "n", "at")
        found = candidates(at.join(narrow.select("node", "parity"), "node"), nearest)
        if nearest:
            near = written(found.groupBy("u", "v").agg(F.count("*").alias("k"), F.min("apart").alias("apart"), F.min("need").alias("need")), "near")
            each = near.where("k >= need").groupBy("u").agg(F.sort_array(F.collect_list(F.struct("apart", "v"))).alias("near"))
            pairs = each.select("u", F.explode(F.slice("near", 1, NEAREST)).alias("x")).select("u", F.col("x.v").alias("v"))
            if not k:
                # A node of any pair has a nearest partner, so later pairs are of these nodes too.
                ends = near.select(F.col("u").alias("node")).unionByName(near.select(F.col("v").alias("node"))).distinct()
                met = met.join(written(ends, "ends"), "node", "left_semi")
        else:
            pairs = found.groupBy("u", "v").agg(F.count("*").alias("k"), F.max("ahead").alias("ahead"), F.min("need").alias("need")).where("ahead = 1 and k >= need")
        links = confirmed(suggested(pairs))
        label = components(links).select(F.col("u").alias("node"), F.col("v").alias("label"))
    return rows.join(label, "node", "left").select(key, "tx", F.coalesce("label", "node").alias("label"))
