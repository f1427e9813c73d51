"""Each operator against brute force, exact round trips or held-out accuracy, and its edge cases."""

from __future__ import annotations

import hashlib
import io
import itertools
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
from bracket import _tokenizer_assets
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from bracket.llm import bpe, components, license, linededup, media, nearcopies, packing, quality, rules, simhash, toxicity, warc
from bracket.llm.entries import VOCABULARY, oracle_sql, queries

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [
    None,
    "",
    " \n\t ",
    "one",
    "one two",
    "it's we'll 12 ½ ４ ΣΑΣ İstanbul <|endoftext|>x <|startoftext|> a\x1cb c　d é é ﬁ <|EndOfText|>",
    "aaaaaaaaaaaaaaaaaa!!!!!!!!!!! ??? ....",
    "日本語 😀😀 ñandú_x_",
    "word " * 30_000,
    "same line\nsame line\nsame line",
    "same line\nsame line\nsame line",
]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(k, t, "en", "s", 1) for k, t in enumerate(ODD)] + [(None, "no key", None, None, None), (3, "one", "en", "s", 1)]
    return spark.createDataFrame(rows, DOCS).withColumn("words", F.lit("clash")).withColumn("fp", F.lit(1)).withColumn("_salt", F.lit(2))


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.read.parquet(f"{SF}/labels.parquet")


def all_texts(docs) -> list[tuple[int, str]]:
    return [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]


# Encoding -----------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def tokenizer():
    return Tokenizer.from_file(VOCABULARY)


def test_encoder_equals_library(docs, tokenizer):
    m, table = bpe.model(VOCABULARY), bpe.own_words(VOCABULARY)
    for text in [t or "" for t in ODD] + [t for _, t in all_texts(docs)]:
        want = tokenizer.encode(text, add_special_tokens=False)
        packed = bpe.pack_text(m, table, text)
        assert np.frombuffer(packed, "<u4").tolist() == want.ids == m.encode(text).tolist()
        assert m.decode(np.frombuffer(packed, "<u4")).decode() == tokenizer.decode(want.ids, skip_special_tokens=False)


def test_every_entry_of_the_vocabulary_encodes_as_the_library_does(tokenizer):
    m, rng = bpe.model(VOCABULARY), random.Random(3)
    entries = [t.removesuffix("</w>") for t in tokenizer.get_vocab() if "<|" not in t]
    letters = bpe.byte_letters()
    texts = []
    for t in rng.sample(entries, 3000):
        raw = bytes(letters[c] for c in t)
        try:
            texts.append(raw.decode() + rng.choice(entries[300:2000]))
        except UnicodeDecodeError:
            continue
    assert len(texts) > 1000
    for text, want in zip(texts, tokenizer.encode_batch(texts, add_special_tokens=False), strict=True):
        assert m.encode(text).tolist() == want.ids


def test_packing_words_equal_library(docs, tokenizer):
    v, table = bpe.vocabulary(VOCABULARY), packing.library_words(VOCABULARY)
    for text in [t or "" for t in ODD] + [t for _, t in all_texts(docs)]:
        assert np.frombuffer(bpe.pack_text(v, table, text), "<u4").tolist() == tokenizer.encode(text, add_special_tokens=False).ids


def test_word_table_forgets_in_generations():
    calls = []
    table = bpe.WordTable(lambda ws: (calls.extend(ws), [w.encode() for w in ws])[1], bound=4)
    for w in ("a b c d", "a", "e f", "a", "g h i", "a"):
        assert table.pack(w.split()) == "".join(w.split()).encode()
    assert calls.count("a") == 1 and len(table.young) <= 4


def test_encode_and_decode_frames(odd, tokenizer):
    ids = bpe.encode_documents(odd, VOCABULARY)
    back = {(r["doc_id"], r["text"]) for r in bpe.decode_documents(ids, VOCABULARY).collect()}
    assert (None, tokenizer.decode(tokenizer.encode("no key", add_special_tokens=False).ids)) in back
    assert (0, "") in back and ids.count() == len(ODD) + 2
    digest = {r["doc_id"]: r for r in bpe.encode_documents(odd, VOCABULARY, with_ids=False).collect()}
    assert digest[0]["n_tokens"] == 0 and digest[0]["ids_sha256"] == hashlib.sha256(b"").hexdigest()
    assert bpe.encode_documents(odd.limit(0), VOCABULARY).count() == 0


# Packing ------------------------------------------------------------------------------------------


def check_packing(rows, capacity):
    by = defaultdict(list)
    for r in rows:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= capacity
    return len(by)


def test_best_fit_needs_few_sequences():
    rng = np.random.default_rng(5)
    for capacity in (7, 64, 4096):
        lengths = np.clip(rng.gamma(1.2, capacity / 4, 4000).astype(int), 1, capacity)
        counts = np.bincount(lengths, minlength=capacity + 1)
        segments, n = packing.best_fit(counts, capacity)
        assert segments["to"].sum() - segments["from"].sum() == len(lengths)
        bins = []  # best-fit decreasing, one document at a time
        for length in sorted(lengths, reverse=True):
            fits = [(g, k) for k, g in enumerate(bins) if g >= length]
            if fits:
                bins[min(fits)[1]] -= length
            else:
                bins.append(capacity - length)
        assert n <= len(bins) + 1


def test_packed_documents(spark, odd, tokenizer):
    rows = packing.pack_documents(odd, VOCABULARY).collect()
    check_packing(rows, packing.CAPACITY)
    whole = defaultdict(int)
    for r in rows:
        whole[r["doc_id"], r["piece"]] += 1
        ids = tokenizer.encode((dict(enumerate(ODD)) | {None: "no key"}).get(r["doc_id"]) or "", add_special_tokens=False).ids + [1]
        part = np.array(ids[r["start"] : r["start"] + r["length"]], dtype="<u4")
        assert zlib.crc32(part.tobytes()) == r["ids_crc32"] and r["start"] == r["piece"] * 4096
        assert len(part) == r["length"] and (len(part) == 4096 or r["start"] + len(part) == len(ids))
    assert whole[3, 0] == 2 and whole[0, 0] == 1 and whole[8, 7] == 1
    assert packing.pack_documents(odd.limit(0), VOCABULARY).count() == 0


def test_packing_keeps_equal_lengths_apart(spark):
    docs = spark.range(3000).selectExpr("id AS doc_id", "'the same words for every row' AS text")
    rows = packing.pack_documents(docs, VOCABULARY).collect()
    total = sum(r["length"] for r in rows)
    assert len(rows) == 3000 and check_packing(rows, 4096) == -(-total // (4096 // rows[0]["length"] * rows[0]["length"]))


# Near duplicates ----------------------------------------------------------------------------------


def slow_fingerprint(text, words=3):
    found = bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode())
    for space in b"\t\n\x0b\x0c\r":
        found = found.replace(bytes([space]), b" ")
    found = [w for w in found.split(b" ") if w]
    if not found:
        return 0
    parts = [b" ".join(found[i : i + words]) for i in range(max(1, len(found) - words + 1))]
    hashes = [xxhash.xxh64_intdigest(p, 42) for p in parts]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_fingerprints(spark, docs, odd):
    for text in ODD[:-4] + [t for _, t in all_texts(docs)[:40]]:
        assert simhash.fingerprint(text.encode() if text is not None else None) == slow_fingerprint(text)
    one = spark.createDataFrame([("one two three",)], "t string").select(F.xxhash64("t")).first()[0]
    assert simhash.fingerprint(b"One TWO three") == one % (1 << 64)


def brute_components(values, radius):
    root = list(range(len(values)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, a in enumerate(values):
        for j in range(i):
            if (int(a) ^ int(values[j])).bit_count() <= radius:
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return [find(i) for i in range(len(values))]


def clusters(seed, groups=12, each=40):
    rng, out = random.Random(seed), set()
    for _ in range(groups):
        base = rng.getrandbits(64)
        for _ in range(each):
            out.add(base ^ sum(1 << b for b in rng.sample(range(64), rng.randrange(4))))
    return np.array(sorted(out), dtype=np.uint64)


def test_bk_tree_finds_what_brute_force_finds():
    values = clusters(1)
    hits = {(node, int(i)) for node, at in simhash.BkTree(values).search(values, 2) for i in at}
    want = {(i, j) for i, a in enumerate(values) for j, b in enumerate(values) if (int(a) ^ int(b)).bit_count() <= 2}
    assert hits == want


@pytest.mark.parametrize("radius", [0, 1, 2, 3])
def test_links_connect_all_within_the_radius(spark, radius):
    values = clusters(radius)
    frame = spark.createDataFrame([(int(v),) for v in values.view(np.int64)], "fp long")
    label = {r["u"]: r["v"] for r in components.components(simhash.links(frame, radius)).collect()}
    got = [label.get(int(v), int(v)) for v in values.view(np.int64)]
    want = brute_components(values, radius)
    assert len(set(zip(got, want, strict=True))) == len(set(got)) == len(set(want))


def test_near_duplicate_groups(docs, odd):
    for frame in (docs, odd):
        rows = frame.select("doc_id", "text").collect()
        values = [slow_fingerprint(r["text"]) for r in rows]
        root = brute_components(values, 2)
        least = {}
        for r, k in zip(rows, root, strict=True):
            if r["doc_id"] is not None:
                least[k] = min(least.get(k, r["doc_id"]), r["doc_id"])
        want = Counter((r["doc_id"], f"{v:016x}", least.get(k)) for r, v, k in zip(rows, values, root, strict=True))
        assert Counter(map(tuple, simhash.near_duplicates(frame).collect())) == want
    assert simhash.near_duplicates(docs.limit(0)).count() == 0


def test_components_of_paths_and_stars(spark):
    links = [(i, i + 1) for i in range(200)] + [(1000, k) for k in range(1001, 1300)] + [(5, 5), (7, 8)]
    got = {r["u"]: r["v"] for r in components.components(spark.createDataFrame(links, "u long, v long")).collect()}
    assert all(got[i] == 0 for i in range(1, 201)) and all(got[k] == 1000 for k in range(1001, 1300)) and len(got) == 499


# Rules and lines ----------------------------------------------------------------------------------


def slow_counts(text):
    text = text or ""
    words = [w for w in text.replace("\t", " ").replace("\n", " ").replace("\x0b", " ").replace("\x0c", " ").replace("\r", " ").split(" ") if w]
    lines = [x for x in text.split("\n") if x.strip(" \t\n\x0b\x0c\r")]
    seen = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    inside = {j for i in range(len(words) - 7) if seen[tuple(words[i : i + 8])] > 1 for j in range(i, i + 8)}
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(inside)


def test_signals(docs, odd):
    for frame in (docs, odd):
        want = Counter((r["doc_id"], *slow_counts(r["text"])) for r in frame.select("doc_id", "text").collect())
        got = rules.signals(frame).collect()
        assert Counter(tuple(r)[:6] for r in got) == want
        for r in got:
            assert r["base_failed"] == (r["n_words"] < 20 or 100 * r["n_repeat_words"] > 30 * r["n_words"]) and not (r["kept"] and r["base_failed"])
    assert rules.signals(docs.limit(0)).count() == 0


def test_cascade_verdict_is_that_of_the_rules_in_any_order(docs, odd):
    for frame in (docs, odd):
        kept = Counter(r["doc_id"] for r in rules.signals(frame).where("kept").collect())
        for order in (rules.default_rules(), rules.default_rules()[::-1]):
            passed = rules.passing(frame, order)
            assert passed.columns == frame.columns
            assert Counter(r["doc_id"] for r in passed.collect()) == kept


def test_clean_documents_pass_the_rules(docs, labels):
    judged = rules.signals(docs).join(labels, "doc_id").where("n_words >= 20")
    assert judged.where("quality = 1 AND NOT kept").count() == 0


def boilerplate(spark):
    prose = lambda k: " ".join(hashlib.md5(f"{k}-{i}".encode()).hexdigest()[:6].translate(str.maketrans("0123456789", "ghijklmnop")) for i in range(30))
    rows = []
    for k in range(8):
        lines = [prose(k), f"Page {k} of 99 in this report", f"visited by user {'abcdefgh'[k] * 3} from the main office", "copyright notice of the house", prose(100 + k)]
        rows.append((k, "\n".join(lines), "en", "s", 1))
    return spark.createDataFrame(rows, DOCS)


def test_recurring_templates_go_and_the_first_stays(spark):
    got = {r["doc_id"]: r for r in linededup.dedup_lines(boilerplate(spark)).collect()}
    assert got[0]["n_dropped"] == 0 and got[0]["n_lines"] == 5
    for k in range(1, 8):
        assert got[k]["n_dropped"] == 3 and len(got[k]["text"].split("\n")) == 2


def test_lines_stay_in_whole_copies_and_rare_templates(spark):
    copies = spark.createDataFrame([(k, "a line of six plain words\nand another one of the kind", "en", "s", 1) for k in range(50)], DOCS)
    assert linededup.dedup_lines(copies).where("n_dropped > 0").count() == 0
    few = boilerplate(spark).where("doc_id < 4")
    assert linededup.dedup_lines(few).where("n_dropped > 0").count() == 0


def test_stage_drops_lines_whose_fields_have_few_values(spark):
    import corpus_pipeline as p

    lines = [f"Posted by {name} in {place} under local news today" for name in ("ann", "bob", "cid", "dee") for place in ("rome", "oslo", "bern", "kiev")]
    lines += [lines[0]] * 6  # one template of the family is frequent as it stands
    rows = [(k, f"{line}\nown line {'abcdefghijklmnopqrstuvwxyz'[k] * 4} of this text", "en", "s", 1) for k, line in enumerate(lines)]
    got = {r["doc_id"]: r["text"].split("\n") for r in p.drop_lines(spark, spark.createDataFrame(rows, DOCS), SF).collect()}
    assert [k for k in sorted(got) if any(x.startswith("Posted") for x in got[k])] == [0]
    # Two families of four texts each that differ in a leading, a middle and a last token: three fields are too many to be one template.
    apart = [(k, f"{a} {b} c d {e} f g {h}", "en", "s", 1) for k, (a, b, e, h) in enumerate([("x", "y", "m", w) for w in "pqrs"] + [("x", "z", "n", w) for w in "tuvw"])]
    assert all(r["text"] for r in p.drop_lines(spark, spark.createDataFrame(apart, DOCS), SF).collect())


@pytest.mark.parametrize("k", [2, 3, 4])
def test_stage_drops_a_passage_of_few_documents(spark, k):
    import corpus_pipeline as p

    word = lambda *x: hashlib.md5(repr(x).encode()).hexdigest()[:6].translate(str.maketrans("0123456789", "ghijklmnop"))
    passage, short = " ".join(word(i) for i in range(55)), " ".join(word(i) for i in range(100, 140))
    rows = [(d, f"{passage}\n{short}\n" + " ".join(word(d, i) for i in range(60)), "en", "s", 1) for d in range(k) for _ in range(3)]
    got = [(r["doc_id"], passage in r["text"], short in r["text"]) for r in p.drop_lines(spark, spark.createDataFrame(rows, DOCS), SF).collect()]
    assert Counter(got) == Counter((d, d == 0, True) for d in range(k) for _ in range(3))


CITIES, DAYS = ("paris", "rome", "oslo", "bern", "kiev"), ("monday", "tuesday", "wednesday", "thursday", "friday", "saturday", "sunday")
PLANTED = {
    "a field": lambda c, d, w: f"this notice was published in the city of {w} and updated by the staff",
    "two fields of few values": lambda c, d, w: f"this notice was published in the city of {c} and was updated by the staff on {d} of that week",
    "a leading field": lambda c, d, w: f"{w} wrote this note for the readers of our daily paper and its friends",
    "a leading field of few values and another": lambda c, d, w: f"{c} wrote this note for {d} readers of our paper",
    "a last field": lambda c, d, w: f"please send all of your questions and remarks about this text to {w}",
    "numbers": lambda c, d, w: f"page {len(w)} of {hash(w) % 1000} {c}7",
}


@pytest.mark.parametrize("shape", list(PLANTED))
def test_planted_templates_are_found(spark, shape):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(6))
    rows = []
    for k, (c, d) in enumerate((c, d) for c in CITIES for d in DAYS):
        rows.append((k, "\n".join([" ".join(word() for _ in range(30)), PLANTED[shape](c, d, word()), " ".join(word() for _ in range(25))])))
    got = {r["doc_id"]: r for r in linededup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    first, others = got.pop(0), list(got.values())
    assert first["n_dropped"] == 0 and sum(r["n_dropped"] == 1 for r in others) >= 0.9 * len(others)
    texts = dict(rows)
    assert all(set(r["text"].split("\n")) >= {texts[r["doc_id"]].split("\n")[i] for i in (0, 2)} for r in others)  # own prose stays


def test_templates_of_many_lines_in_few_texts_stay(spark):
    lines = "\n".join(f"entry about {x * 3} in the long list of this text" for x in "abcdefghijklmnopqrstuvwxyz")
    rows = [(k, lines.replace("text", f"text {'pqrs'[k] * 5}")) for k in range(4)]
    assert linededup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).where("n_dropped > 0").count() == 0


def brute_gone(rows):
    """Dropped (text, position) by comparing all pairs of templates."""
    at, holders, place = {}, defaultdict(set), {}
    for doc, text in rows:
        for i, line in enumerate((text or "").split("\n")):
            tokens = ["<*>" if any(c in "0123456789" for c in w) else w for w in line.split()]
            if len(tokens) >= 3:
                m = tuple(tokens)
                at.setdefault((text, i), m)
                holders[m].add(text)
                here = (doc is None, doc if doc is not None else 0, i, text)
                place[m] = min(place.get(m, here), here)
    groups = [{m} for m in holders if len(holders[m]) >= (2 if len(m) >= 50 else 5)]
    cut = lambda m: [m[len(m) * s // 8 : len(m) * (s + 1) // 8] for s in range(8)]
    forms = defaultdict(set)
    for m in holders:
        if len(m) >= 6:
            parts = cut(m)
            wild = 2 if len(m) >= 8 else 1
            for g in ((0, 1, 2), (3, 4, 5), (6, 7)):
                for out in itertools.combinations([s for s in range(8) if s not in g], wild):
                    forms[len(m), g, out, tuple(None if s in out else parts[s] for s in range(8))].add(m)
    groups += [f for f in forms.values() if len(f) > 1 and len(set().union(*[holders[m] for m in f])) >= 5]
    gone = set()
    for g in groups:
        first = min(place[m] for m in g)
        gone |= {(text, i) for (text, i), m in at.items() if m in g and (text, i) != (first[3], first[2])}
    return gone


def test_dropped_lines_equal_brute_force(spark, docs):
    rows = all_texts(docs) + [(None, "null key and a line that every text of this kind holds"), (None, None), (5000, "")]
    gone = brute_gone(rows)
    want = Counter((d, "\n".join(x for i, x in enumerate((t or "").split("\n")) if (t, i) not in gone)) for d, t in rows)
    got = linededup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(gone) > 20 and Counter((r["doc_id"], r["text"] or "") for r in got) == want


def test_names_of_other_columns_are_free(spark):
    lines = "a heading that stands in every text here"
    rows = [(k, f"{lines}\n" + " ".join("abcdefgh"[k] * n for n in range(3, 10)), "x", 1, 2, 3, 4) for k in range(8)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _tx string, tx int, n_lines int, gone int, `a b` int")
    got = linededup.dedup_lines(df).collect()
    assert {(r["_tx"], r["tx"], r["gone"], r["a b"], r["n_lines"]) for r in got} == {("x", 1, 3, 4, 2)} and sum(r["n_dropped"] for r in got) == 7
    assert linededup.dedup_lines(df, counts=None).columns == df.columns


def test_line_dedup_edges(odd):
    got = linededup.dedup_lines(odd)
    assert got.columns == [*odd.columns, "n_lines", "n_dropped"]
    assert Counter((r["doc_id"], r["text"]) for r in got.collect()) == Counter((r["doc_id"], r["text"]) for r in odd.collect())
    assert linededup.dedup_lines(odd.limit(0)).count() == 0


def test_sql_twins(docs):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"create view {t} as select * from read_parquet('{SF}/{t}.parquet')")
    for name, sql in oracle_sql().items():
        got = queries()[name](docs.sparkSession, SF)
        cur = con.execute(sql)
        at = [[c[0] for c in cur.description].index(c) for c in got.columns]
        assert Counter(tuple(r[i] for i in at) for r in cur.fetchall()) == Counter(map(tuple, got.collect()))


# Archives and media -------------------------------------------------------------------------------


def test_reader_frames_records_and_finds_damage():
    data = b"a\r\n\r\nb" * 50_000
    parts = [warc.record(1, "http://x/ y", data, warc.digest32(data), 1, False), warc.record(None, None, b"", warc.digest32(b""), None, False), warc.record(3, "u", data, warc.digest32(data), 1, True)]
    whole = b"".join(parts)
    got = list(warc.Reader(io.BytesIO(whole).read))
    assert [r.headers["WARC-Type"] for r in got] == ["response", "response", "revisit"] and got[0].payload == data and got[1].payload == b""
    tiny = io.BytesIO(whole)
    assert [r.block for r in warc.Reader(lambda n: tiny.read(7))] == [r.block for r in got]
    with pytest.raises(warc.Broken):
        list(warc.Reader(io.BytesIO(whole[:-9]).read))
    forged = warc.record(1, "u", b"other", warc.digest32(b"payload"), 1, False)
    with pytest.raises(warc.Broken, match="payload digest"):
        list(warc.Reader(io.BytesIO(forged).read))


def test_archives_round_trip(spark):
    rows = [(5, "u", "same"), (2, "v", "same"), (9, "w", "same"), (1, None, None), (3, "x", ""), (4, "é", "é\r\n\r\nü"), (2, "v", "same"), (None, "n", "lone"), (6, "y", "long " * 200_000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("clash"))
    manifest = warc.write_archives(pages)
    got = warc.read_archives(manifest).collect()
    assert Counter((r["page_id"], r["payload_bytes"]) for r in got) == Counter((k, len((t or "").encode())) for k, _, t in rows)
    first = {"same": 2, "": 1}
    for r in got:
        text = next((t or "") for k, _, t in rows if k == r["page_id"])
        assert r["payload_digest"] == warc.digest32(text.encode())
        lead = first.get(text, r["page_id"])
        assert (r["record_type"], r["refers_to"]) == (("response", None) if lead == r["page_id"] else ("revisit", lead))
        assert r["payload"] == (text.encode() if r["record_type"] == "response" else None)
    assert warc.round_trip(pages.limit(0)).count() == 0


def test_media_round_trip(odd):
    for r in media.media_columns(odd, with_media=False).collect():
        text = (dict(enumerate(ODD)) | {None: "no key"})[r["doc_id"]]
        data = (text or "").encode()
        padded = data + bytes(max(64, -(-len(data) // 64) * 64) - len(data))
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(data), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))
        assert r["media_bytes"] == len(padded) + 44 and media.from_wav(media.to_wav(padded)) == padded
    full = media.media_columns(odd).where("doc_id = 8").first()
    assert len(full["times"]) == len(full["codes"]) > 0 and list(full["times"]) == sorted(full["times"])


def test_landmarks_find_tones_and_dont_depend_on_slices(monkeypatch):
    t = np.arange(8000)
    tone = (128 + 60 * np.sin(2 * np.pi * 20 * t / media.FRAME) + 50 * np.sin(2 * np.pi * 70 * t / media.FRAME)).astype(np.uint8).tobytes()
    times, codes = media.landmarks(tone)
    bins = Counter(int(c) >> 16 for c in codes)
    assert {20, 70} <= {b for b, _ in bins.most_common(4)}
    monkeypatch.setattr(media, "SLICE", 5)
    again = media.landmarks(tone)
    assert np.array_equal(times, again[0]) and np.array_equal(codes, again[1])
    assert media.landmarks(bytes(64))[0].size == 0


def test_spectrogram_is_the_transform_of_windowed_frames():
    x = np.random.default_rng(1).normal(size=1000).astype(np.float32)
    got = media.spectrogram(x)
    padded = np.concatenate([x, np.zeros(media.FRAME, np.float32)])
    for k in range(len(got)):
        frame = padded[k * media.HOP : k * media.HOP + media.FRAME] * media.WINDOW
        n = np.arange(media.FRAME)
        slow = np.abs([np.sum(frame * np.exp(-2j * np.pi * f * n / media.FRAME)) for f in (0, 1, 17, 128)])
        assert np.allclose(got[k][[0, 1, 17, 128]], slow, atol=1e-2)


# Licences -----------------------------------------------------------------------------------------


def test_alignment_against_longest_common_subsequence():
    rng = random.Random(2)
    for _ in range(200):
        a = [rng.choice("abcdefghij") for _ in range(rng.randrange(1, 25))]
        b = [rng.choice("abcdefghij") for _ in range(rng.randrange(1, 12))]
        pairs = license.align(a, b)
        assert all(a[i] == b[j] for i, j in pairs)
        assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(pairs, pairs[1:], strict=False))
        table = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                table[i + 1][j + 1] = table[i][j] + 1 if x == y else max(table[i][j + 1], table[i + 1][j])
        assert len(pairs) <= table[-1][-1]
    assert license.rising([3, 1, 2, 5, 4, 6]) in ([1, 2, 3, 5], [1, 2, 4, 5])


def test_alignment_of_distinct_words_is_a_longest_common_subsequence():
    rng = random.Random(6)
    for _ in range(200):
        b = [f"w{k}" for k in range(rng.randrange(1, 30))]
        a = [w for w in b if rng.random() < 0.8] + [f"x{k}" for k in range(rng.randrange(6))]
        if rng.random() < 0.7:
            rng.shuffle(a)
        place = {w: j for j, w in enumerate(b)}
        order = [place[w] for w in a if w in place]
        best = [1] * len(order)
        for i, x in enumerate(order):
            best[i] = 1 + max((best[j] for j in range(i) if order[j] < x), default=0)
        assert len(license.align(a, b)) == max(best, default=0)


@pytest.mark.parametrize("name", list(license.TEMPLATES))
def test_relatives_are_told_apart(name):
    scanner = license.Scanner(license.TEMPLATES)
    prose = "some words before the text and a few others of it"
    for text in (license.TEMPLATES[name], f"{prose} {license.TEMPLATES[name]} {prose}"):
        best = max(scanner.scan(text), key=lambda f: (round(f.coverage * len(scanner.templates[f.template])), f.coverage))
        assert best.template == name
    changed = license.TEMPLATES["BSD-3-Clause"].replace("the copyright holder nor", "Example Works Limited nor")
    assert max(scanner.scan(changed), key=lambda f: round(f.coverage * len(scanner.templates[f.template]))).template == "BSD-3-Clause"


def test_license_scan(spark):
    filler = " ".join(f"word{k}" for k in range(400))
    mit = license.TEMPLATES["MIT"].replace("sublicense", "relicense").replace("\n", " ")
    texts = [f"{filler} {mit} {filler}", "x\nReleased under the MIT License.\ny\nReleased under the MIT License.", filler, None, "", license.TEMPLATES["Apache-2.0-header"], "licensed under nothing"]
    got = {r["doc_id"]: r for r in license.scan_documents(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got[0]["license"] == "MIT" and got[0]["start_word"] == 400 and got[0]["coverage"] > 0.98
    assert got[1]["license"] == "MIT-notice" and got[1]["coverage"] == 1.0
    assert [got[k]["license"] for k in (2, 3, 4, 6)] == [None] * 4 and got[3]["n_words"] == 0
    assert license.scan_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    long = license.scan_documents(spark.createDataFrame([(1, f"{filler} " * 200 + mit)], "doc_id long, text string")).first()
    assert long["license"] == "MIT" and long["start_word"] == 80_000
    assert got[5]["license"] == "Apache-2.0-header" and "Apache-2.0-notice" in got[5]["all_licenses"]


# Learned operators --------------------------------------------------------------------------------


def auc(y, s):
    order = np.argsort(s, kind="stable")
    rank = np.empty(len(s))
    rank[order] = np.arange(len(s))
    n1 = (y == 1).sum()
    return (rank[y == 1].sum() - n1 * (n1 - 1) / 2) / (n1 * (len(y) - n1))


def test_quality_on_held_out_rows(spark):
    d = "/root/testdata/sf0.01"
    got = queries()["op3_quality_classifier"](spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").toPandas()
    assert ((got.score >= 0) & (got.score <= 1)).all() and (got.predicted == (got.score >= 0.7)).all()
    assert auc(got.quality.to_numpy(), got.score.to_numpy()) > 0.95


def test_quality_edges(spark, odd, labels, docs):
    assert quality.quality_scores(odd, labels).count() == len(ODD) + 2
    assert quality.quality_scores(docs.limit(0), labels).count() == 0
    none = quality.quality_scores(odd, labels.limit(0)).select("score").distinct().collect()
    assert [r["score"] for r in none] == [0.5]


def test_temperature_calibrates():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(1500, 6)).astype(np.float32)
    y = (rng.random(1500) < 1 / (1 + np.exp(-3 * x[:, 0]))).astype(np.float32)
    m = quality.Classifier(np.zeros((1, 1)), *quality.fit_network(x, y))
    p = m.scores(x)
    assert abs(p.mean() - y.mean()) < 0.05 and abs(y[p > 0.8].mean() - p[p > 0.8].mean()) < 0.08


def test_ordinal_regression_recovers_grades():
    rng = np.random.default_rng(4)
    x = rng.normal(size=(2000, 5))
    signal = x @ np.array([2.0, -1, 0, 0, 0.5])
    z = signal + rng.logistic(size=2000)
    y = np.digitize(z, [0.5, 2.0, 3.5])
    w, t = toxicity.fit_ordinal(x, y)
    assert np.all(np.diff(t) > 0) and np.corrcoef(x @ w, signal)[0, 1] > 0.98
    m = toxicity.Ordinal({}, w, t)
    assert np.all(np.diff(m.exceed(None)) <= 0)


def test_toxicity_on_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    got = queries()["op7_toxicity"](spark, d).join(spark.read.parquet(f"{d}/labels.parquet").withColumnRenamed("toxic", "label"), "doc_id").where("held_out").toPandas()
    assert auc(got.label.to_numpy(), got.severity.to_numpy()) > 0.95 and got.severity.between(0, 3).all()
    assert ((got.toxic == 1) & (got.label == 0)).mean() < 0.02 and got[got.label == 1].toxic.mean() > 0.9


def test_toxicity_edges(odd, labels):
    assert toxicity.severities(odd, labels).count() == len(ODD) + 2
    assert {r["severity"] for r in toxicity.severities(odd, labels.limit(0)).collect()} == {0.0}


@pytest.mark.parametrize("name", list(license.TEMPLATES))
def test_license_scan_finds_doubled_notices(name):
    scanner, notice = license.Scanner(license.TEMPLATES), license.TEMPLATES[name]
    prose = "some words before the text and a few others of it in the middle of many more words that follow one another here"
    for text in (f"{prose} {notice} {notice} {prose}", f"{prose} {notice} and a few others {notice} then {prose}", f"{notice}\n" * 3 + prose):
        best = {f.template: f for f in scanner.scan(text)}
        assert best[name].coverage == 1 and best[name].end - best[name].start == len(license.words_of(notice))


# Pipeline -----------------------------------------------------------------------------------------


def test_pipeline_against_its_stages(spark):
    import corpus_pipeline as p

    d = "/root/testdata/sf0.01"
    now = spark.read.parquet(f"{d}/documents.parquet")
    columns = now.columns
    for name, stage in p.STAGES:
        before = {r["doc_id"]: r["text"] for r in now.collect()}
        now = stage(spark, now, d).cache()
        if name == "best_fit_packing":
            assert {r["doc_id"] for r in now.collect()} == set(before)
            check_packing(now.collect(), 4096)
            break
        assert now.columns == columns
        after = {r["doc_id"]: r["text"] for r in now.collect()}
        if name == "quality_rules":
            for k, text in before.items():
                n, chars, symbols, dup, repeat = slow_counts(text)
                bad = n < 20 or 100 * repeat > 30 * n or 100 * symbols > 40 * n or not 2 * n <= chars <= 16 * n or (dup >= 4 and 100 * dup > 40 * len(text.split("\n")))
                assert bad != (k in after)
        elif name == "line_dedup":
            assert set(after) == set(before) and all(set(after[k].split("\n")) <= set(before[k].split("\n")) for k in after)
        elif name == "simhash_near_dedup":
            # No contract binds the stage: five-word shingles and a similarity of 0.8, not the query's fingerprints.
            assert set(after) == {k for k, first in grouped(before, brute_copies(before)).items() if k == first}


def brute_copies(texts: dict) -> set:
    """Pairs of keys whose five-word shingles have a Jaccard similarity of 0.8 or more, from all pairs that share a shingle."""
    runs = {k: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for k, t in texts.items() for w in [(t or "").lower().split()]}
    holders: dict = {}
    for k, s in runs.items():
        for x in s:
            holders.setdefault(x, []).append(k)
    met = {(a, b) for g in holders.values() for a in g for b in g if a < b}
    return {(a, b) for a, b in met if 5 * len(runs[a] & runs[b]) >= 4 * len(runs[a] | runs[b])}


def grouped(keys, pairs) -> dict:
    """Each key's least key that pairs connect it with."""
    root = {k: k for k in keys}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a, b in pairs:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    return {k: find(k) for k in keys}


def test_near_copies_are_those_of_brute_force_jaccard(spark, docs):
    rng = np.random.default_rng(5)
    base = [f"w{i}" for i in range(120)]
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for k in range(60):  # copies of one text with words changed: some pairs of them are near, others are linked through the text alone
        words = list(base)
        for i in rng.choice(120, size=k % 6, replace=False):
            words[i] = f"x{k}"
        texts[10_000 + k] = " ".join(words)
    texts |= {20_000: None, 20_001: "", 20_002: " \n", 20_003: "one two", 20_004: "One  TWO"}
    pairs = brute_copies(texts)
    assert len(pairs) > 100
    keys = sorted(texts)
    want = grouped(texts, pairs)
    got = {r["doc_id"]: r["label"] for r in nearcopies.near_copies(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    first: dict = {}
    for k in keys:
        first.setdefault(got[k], k)
    assert {k: first[got[k]] for k in keys} == want
    assert nearcopies.near_copies(docs.limit(0)).count() == 0


def test_long_strangers_are_told_apart_without_their_texts(spark, monkeypatch):
    rng = np.random.default_rng(8)
    pool = [" ".join(f"p{k}w{i}" for i in range(100)) for k in range(200)]
    texts = {k: " ".join(pool[i] for i in rng.choice(200, size=30, replace=False)) for k in range(80)}  # 3,000 words each, few of them their own
    texts[80] = texts[0] + " and five words more here"
    tested, alike = [], nearcopies.alike
    monkeypatch.setattr(nearcopies, "alike", lambda pairs, *more: tested.append(pairs.count()) or alike(pairs, *more))
    got = {r["doc_id"]: r["label"] for r in nearcopies.near_copies(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert got[0] == got[80] and len(set(got.values())) == 80 and sum(tested) <= 8


def test_stage_links_by_fingerprints_and_trees_before_its_exact_search(spark, monkeypatch):
    import corpus_pipeline as p

    rng = np.random.default_rng(10)
    words = [f"w{i}" for i in rng.integers(0, 10**6, size=2000)]
    texts = {0: " ".join(words), 1: " ".join(words[:-1]), 2: " ".join(words[:1500]), 3: None, 4: " ", 5: "one two"} | {k: " ".join(words[k : k + 9]) for k in range(6, 30)}
    found = {k: nearcopies.shingles((t or "").encode()) for k, t in texts.items()}
    prints = {k: nearcopies.fingerprint(v) for k, v in found.items()}
    for k, v in found.items():
        ones = [sum(int(x) >> b & 1 for x in v) for b in range(64)]
        assert prints[k] == sum(1 << b for b in range(64) if 2 * ones[b] > len(v))
    assert (prints[0] ^ prints[1]).bit_count() <= nearcopies.RADIUS < (prints[0] ^ prints[2]).bit_count()
    nodes = spark.createDataFrame([(k, v - (1 << 64) if v >> 63 else v) for k, v in prints.items()], "node long, fp long")
    pairs = {(r["u"], r["v"]) for r in nearcopies.by_fingerprint(nodes).collect()}
    near = {(a, b) for a in prints for b in prints if a < b and (prints[a] ^ prints[b]).bit_count() <= nearcopies.RADIUS}
    assert grouped(prints, pairs) == grouped(prints, near)
    # Without the search, the fingerprints' own links still reach the result, and the sets still decide.
    none = nearcopies.candidates
    monkeypatch.setattr(nearcopies, "candidates", lambda *more: none(*more).limit(0))
    got = p.drop_near_copies(spark, spark.createDataFrame([(k, t, "en", "s", 1) for k, t in texts.items()], DOCS), SF)
    assert {r["doc_id"] for r in got.collect()} == set(texts) - {1, 4}


def test_marks_miss_no_key(spark):
    keys = [0, -1, 5, 63, 64, -(2**63), 2**63 - 1, nearcopies.MARKS + 1]
    rows = spark.createDataFrame([(k, 7) for k in [*keys, 2, 6, 65]], "tx long, mark_word int")
    got = nearcopies.marked(rows, spark.createDataFrame([(k,) for k in keys], "tx long"), "tx", "hit")
    assert got.columns == ["tx", "mark_word", "hit"] and {r["tx"] for r in got.collect() if r["hit"]} == set(keys)
    assert nearcopies.marked(rows, rows.limit(0), "tx", "hit").where("hit").count() == 0


def test_stage_leaves_texts_without_copies_in_place(spark, monkeypatch):
    import corpus_pipeline as p

    rng = np.random.default_rng(9)
    rows = [(k, rng.bytes(5000).hex(), "en", "s", 1) for k in range(300)] + [(300, "a b", "en", "s", 1), (301, "A b", "en", "s", 1)]
    docs = spark.createDataFrame(rows, DOCS)
    copies = nearcopies.near_copies(docs).localCheckpoint()
    monkeypatch.setattr(nearcopies, "near_copies", lambda _: copies)
    shuffled = lambda: spark.sparkContext._jsc.sc().statusStore().executorList(False).apply(0).totalShuffleWrite()
    before = shuffled()
    got = {r["doc_id"] for r in p.drop_near_copies(spark, docs, SF).collect()}
    assert got == set(range(301)) and shuffled() - before < 300 * 5000 / 5


def test_stage_drops_copies_that_differ_in_a_few_words(spark):
    import corpus_pipeline as p

    d = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").where("doc_id in (0, 7818)")  # Jaccard 0.859
    assert [r["doc_id"] for r in p.drop_near_copies(spark, d, SF).collect()] == [0]


def test_stage_keeps_one_row_of_each_group_under_null_and_repeated_ids(spark):
    import corpus_pipeline as p

    a, b, c, d = (" ".join(f"{x}{i}" for i in range(30)) for x in "abcd")
    rows = [(None, a), (None, a), (None, b), (1, c), (1, d), (1, d), (2, c), (None, d), (3, d.upper())]
    got = p.drop_near_copies(spark, spark.createDataFrame([(k, t, "en", "s", 1) for k, t in rows], DOCS), SF)
    assert got.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert Counter((r["doc_id"], r["text"]) for r in got.collect()) == Counter([(None, a), (None, b), (1, c), (1, d)])


CLASHES = "doc_id long, text string, lang string, source string, n_chars long, score double, n_lines long, n_dropped long, _gone int, _tx string, tx long, least_id long, label int, word int"


def test_stages_keep_foreign_columns_nulls_and_empty_tables(spark, docs):
    import corpus_pipeline as p

    more = [(None, None), (None, ""), (None, "no key but a text of its own"), (1, "under a repeated key"), (1, "under a repeated key"), (-1, "w " * 20_000)]
    base = docs.select("doc_id", "text").unionByName(spark.createDataFrame(more, "doc_id long, text string"))
    extra = [F.lit(None).cast(kind).alias(name) if name == "label" else F.lit("7").cast(kind).alias(name) for name, kind in (x.split(" ") for x in CLASHES.split(", ")[2:])]
    frame = base.select("*", *extra)
    for name, stage in p.STAGES:
        if name == "best_fit_packing":
            assert stage(spark, frame, SF).select("doc_id").distinct().count() == frame.select("doc_id").distinct().count() and stage(spark, frame.limit(0), SF).count() == 0
            continue
        got = stage(spark, frame, SF)
        assert got.columns == frame.columns and got.where("score = 7 and _tx = '7' and word = 7").count() == got.count() > 0
        assert stage(spark, frame.limit(0), SF).count() == 0
        if name == "line_dedup":
            assert got.count() == frame.count()
        if name == "simhash_near_dedup":
            kept = Counter((r["doc_id"], r["text"]) for r in got.collect())
            assert kept[1, "under a repeated key"] == 1 and kept[None, "no key but a text of its own"] == 1 and kept[None, None] + kept[None, ""] == 1


def test_a_repeated_label_key_gives_one_row_of_the_sample(spark, docs, labels):
    from bracket.llm.learning import labelled_sample

    many = docs.select("doc_id", "text").unionByName(docs.select("doc_id", F.concat("text", F.lit(" more")).alias("text"))).unionByName(docs.select("doc_id", "text"))
    assert labelled_sample(many, labels, "quality", 10_000).count() == labelled_sample(docs, labels, "quality", 10_000).count()


def test_every_operator_is_registered():
    names = list(queries())
    assert [sum(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)] == [1] * 10
    assert _tokenizer_assets.path("word_bpe_49k.json") == VOCABULARY
