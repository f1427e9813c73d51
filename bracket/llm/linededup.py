"""Line deduplication by a log-template tree, in DataFrame expressions only.

Tokens with a digit are variable and generalise to `<*>` at once, so lines that differ only in numbers, dates or ids share a
template. Templates go down a tree of fixed depth: first by their token count, then by their leading tokens, the first
three of SEGMENTS stretches of equal length. Leading tokens may be a variable field themselves, so a template also goes down the two
wildcard branches of its count, by its middle three stretches and by its last two. In a leaf, templates that agree in all
but WILD stretches belong together: the others generalise to `<*>`. Two templates that differ in so few stretches have one
of the three parts in common, so they always meet in a leaf. A template, as it stands or generalised, that occurs in MIN_DOCS
different texts or more is recurring: all its lines are dropped but the first (least doc_id, then first line). A line of LONG tokens
or more, as it stands, is recurring from LONG_DOCS different texts on. A line that belongs to several generalised
templates goes if it isn't the first of each.

Exact copies of a whole text count as one text and share their fate, so that whole copies stay whole for a later
document-level stage. Lines under MIN_TOKENS tokens are never dropped, and fields with other numbers of tokens are other templates.

Scale: the shuffles carry one narrow row a line (hashes and positions). Leaves, templates and groups are counted with partial
aggregation; only templates of leaves that hold enough texts take part in the comparison; a template that recurs as it stands is one
row in its groups, however many lines it has. Texts are moved once, to meet their dropped positions, which are stored
before, so that a text with very many copies can be split. Texts and templates are told apart by 64-bit hashes; templates agree
if six 32-bit hashes do.

Edge cases: a null text stays null, an empty one empty; rows with a null doc_id count last in the order; fully repeated
rows count as one text; an empty table gives no rows; other columns pass through, their names are free, but columns named like the
counts that are asked for give way to them.
"""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bracket.session import fresh, written

#: Fixed values.
SPACE = r"[\x20\x09-\x0D]+"
SEGMENTS = 8
PARTS = ((0, 1, 2), (3, 4, 5), (6, 7))  # leading, middle and last stretches
WILD = 2  # stretches that may differ; 1 in lines that have fewer tokens than stretches
MIN_DOCS = 5
MIN_TOKENS = 3
LONG, LONG_DOCS = 50, 2  # tokens of a line that counts as a passage, and the texts that make it recurring
ENOUGH = rf"^[\x20\x09-\x0D]*+(?:[^\x20\x09-\x0D]++[\x20\x09-\x0D]++){{{MIN_TOKENS - 1}}}[^\x20\x09-\x0D]"  # anchored and possessive: linear
MIN_GENERAL = 6  # tokens that a line needs for stretches to generalise
LOW = (1 << 32) - 1


def text_key(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def template_lines(df: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """A narrow row a line: its text's hash tx, key, position, token count, template, and the hashes of its stretches, two in each of s0 ... s3."""
    masked = F.when(F.col("flat").rlike("[0-9]"), F.regexp_replace("flat", r"(?<![^ ])[^ 0-9]*+[0-9][^ ]*+", "<*>")).otherwise(F.col("flat"))
    lines = df.select(F.col(key).alias("doc"), text_key(F.col(text)).alias("tx"), F.posexplode(F.split(text, "\n")).alias("at", "line"))
    # Tested on the raw line: a test of the tokens would be pushed below them and split every line twice.
    long = lines.where(F.col("line").rlike(ENOUGH))
    flat = long.select("doc", "tx", "at", F.btrim(F.regexp_replace("line", SPACE, " ")).alias("flat"))
    tokens = flat.select("doc", "tx", "at", masked.alias("m")).select("doc", "tx", "at", "m", F.split("m", " ").alias("t"))
    n = F.size("t")
    cut = lambda s: F.floor(n * s / SEGMENTS).cast("int")
    part = lambda s: F.hash(F.slice("t", cut(s) + 1, cut(s + 1) - cut(s))).cast("long")
    pair = lambda s: F.when(n >= MIN_GENERAL, F.shiftleft(part(s), 32).bitwiseOR(part(s + 1).bitwiseAND(F.lit(LOW))))
    return tokens.select("doc", "tx", "at", n.alias("n"), F.xxhash64("m").alias("template"), *[pair(2 * k).alias(f"s{k}") for k in range(SEGMENTS // 2)])


def _only(stretches: tuple[int, ...]) -> list[Column]:
    """s0 ... s3 with the hashes of other stretches blanked."""
    out = []
    for k in range(SEGMENTS // 2):
        mask = (-1 - LOW if 2 * k in stretches else 0) | (LOW if 2 * k + 1 in stretches else 0)
        out.append(F.col(f"s{k}").bitwiseAND(F.lit(mask).cast("long")))
    return out


def generalised(open_: DataFrame) -> DataFrame:
    """open_ with a row for each way in which a template may generalise in its leaf: templates that agree share a value of general."""
    choices = None
    for wild, few in ((WILD, False), (1, True)):
        for g, part in enumerate(PARTS):
            rest = [s for s in range(SEGMENTS) if s not in part]
            keys = [F.xxhash64("leaf", F.lit(k), *_only(tuple(s for s in range(SEGMENTS) if s not in out))) for k, out in enumerate(itertools.combinations(rest, wild))]
            test = (F.col("g") == g) & ((F.col("n") < SEGMENTS) == few)
            choices = F.when(test, F.array(*keys)) if choices is None else choices.when(test, F.array(*keys))
    return open_.withColumn("general", F.explode(choices))


def dropped_positions(df: DataFrame, text: str = "text", key: str = "doc_id", min_docs: int = MIN_DOCS, long_docs: int = LONG_DOCS) -> DataFrame:
    """Per text hash tx: the positions of its lines that go. Stored."""
    lines = written(template_lines(df, text, key), "lines")
    place = F.struct(F.col("doc").isNull().alias("none"), "doc", "at", "tx")
    parts = [f"s{k}" for k in range(SEGMENTS // 2)]
    carried = [F.first(c).alias(c) for c in ("n", *parts)]
    seen = lines.groupBy("template", "tx").agg(F.min(place).alias("first"), *carried)
    templates = written(seen.groupBy("template").agg(F.count("*").alias("texts"), F.min("first").alias("first"), *carried), "templates")
    enough = F.when(F.col("n") >= LONG, long_docs).otherwise(min_docs)
    exact = templates.where(F.col("texts") >= enough).select("template", "first")

    # Leaves with several templates and enough texts, and the templates in them.
    leaf = F.array(*[F.struct(F.lit(g).alias("g"), F.xxhash64("n", F.lit(g), *_only(part)).alias("leaf")) for g, part in enumerate(PARTS)])
    paths = templates.where(F.col("n") >= MIN_GENERAL).select("template", "texts", F.inline(leaf).alias("g", "leaf"))
    busy = paths.groupBy("leaf").agg(F.count("*").alias("k"), F.sum("texts").alias("texts")).where((F.col("k") > 1) & (F.col("texts") >= min_docs)).select("leaf")
    open_ = written(paths.select("template", "g", "leaf").join(busy, "leaf", "left_semi").join(templates, "template"), "open")

    # Groups that may recur: enough texts if none is counted twice. One template that recurs as it stands settles its groups.
    keys = generalised(open_).select("general", "template", "texts")
    often = F.col("texts") >= min_docs
    maybe = keys.groupBy("general").agg(F.count("*").alias("k"), F.sum("texts").alias("texts"), F.max(often).alias("sure")).where((F.col("k") > 1) & (F.col("texts") >= min_docs)).select("general", "sure")
    members = written(keys.select("general", "template", often.alias("often")).join(maybe, "general"), "members")
    unsure = members.where("not sure").select("general", "template")
    rare = written(unsure.select("template").distinct(), "rare")
    texts_of = lines.select("template", "tx").join(rare.hint("merge"), "template", "left_semi").distinct()
    counted = unsure.join(texts_of, "template").select("general", "tx").distinct().groupBy("general").agg(F.count("*").alias("texts")).where(F.col("texts") >= min_docs).select("general")
    recurring = members.where("sure").select("general").distinct().unionByName(counted)
    held = written(members.select("general", "template").join(recurring, "general").join(open_.select("template", "first").distinct(), "template"), "held")
    firsts = held.groupBy("general").agg(F.min("first").alias("first"))
    fuzzy = held.select("general", "template").join(firsts, "general").select("template", "first")

    own = F.struct(F.col("first.tx").alias("tx"), F.col("first.at").alias("at"))
    # Stored, and joined by a merge at every size: a template with very many lines can then be split among tasks.
    gone = written(exact.unionByName(fuzzy).groupBy("template").agg(F.min(own).alias("a"), F.max(own).alias("b")), "templates-gone")
    here = F.struct("tx", "at")
    hit = lines.select("tx", "at", "template").join(gone.hint("merge"), "template").where((here != F.col("a")) | (here != F.col("b")))
    return written(hit.groupBy("tx").agg(F.collect_set("at").alias("gone")), "gone")


def dedup_lines(df: DataFrame, text: str = "text", key: str = "doc_id", min_docs: int = MIN_DOCS, long_docs: int = LONG_DOCS, counts: tuple[str, str] | None = ("n_lines", "n_dropped")) -> DataFrame:
    """df with recurring lines taken out of its text, and two more columns if counts names them: its lines before, and those dropped."""
    tx, gone = fresh(df, "tx"), fresh(df, "gone")
    found = dropped_positions(df, text, key, min_docs, long_docs).withColumnsRenamed({"tx": tx, "gone": gone})
    lines = F.split(text, "\n")
    kept = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col(gone))
    rest = F.element_at(F.transform(F.array(lines), lambda x: F.array_join(F.transform(kept, lambda i: F.get(x, i)), "\n")), 1)
    joined = df.withColumn(tx, text_key(F.col(text))).join(found.hint("merge"), tx, "left")
    shorter = F.when(F.col(gone).isNull(), F.col(text)).otherwise(rest)
    numbers = (F.coalesce(F.size(F.split(text, "\n")), F.lit(0)).cast("long"), F.when(F.col(gone).isNull(), 0).otherwise(F.size(gone)).cast("long"))
    taken = {c.lower() for c in counts or ()}
    return joined.select(*[shorter.alias(c) if c == text else F.col(f"`{c}`") for c in df.columns if c.lower() not in taken], *[x.alias(c) for c, x in zip(counts or (), numbers, strict=False)])


_ALL = range(SEGMENTS)
_CHOICES = ", ".join(
    f"({g}, {few}, {k}, [{', '.join(str(s + 1) for s in _ALL if s not in out)}])"
    for wild, few in ((WILD, "false"), (1, "true"))
    for g, part in enumerate(PARTS)
    for k, out in enumerate(itertools.combinations([s for s in _ALL if s not in part], wild))
)
DEDUP_SQL = f"""
WITH texts AS (
  SELECT doc_id, text, row_number() OVER () AS r FROM documents
), raw AS (
  SELECT doc_id, text AS tx, unnest(string_split(text, chr(10))) AS line, unnest(range(0, len(string_split(text, chr(10))))) AS ln FROM texts
), m AS (
  SELECT doc_id, tx, ln, regexp_replace(trim(regexp_replace(line, '{SPACE}', ' ', 'g')), '[^ ]*[0-9][^ ]*', '<*>', 'g') AS m FROM raw
), t AS (
  SELECT *, string_split(m, ' ') AS t FROM m
), lines AS (
  SELECT doc_id AS doc, tx, ln, len(t) AS n, m AS template,
         list_transform(range(0, {SEGMENTS}), lambda s: array_to_string(t[(len(t) * s // {SEGMENTS}) + 1 : len(t) * (s + 1) // {SEGMENTS}], ' ')) AS stretch
  FROM t WHERE len(t) >= {MIN_TOKENS} AND m <> ''
), templates AS (
  SELECT template, any_value(n) AS n, any_value(stretch) AS stretch, count(DISTINCT tx) AS texts FROM lines GROUP BY template
), paths AS (
  SELECT template, n, stretch, g, n || '/' || g || '/' || array_to_string(list_transform(ps, lambda s: stretch[s]), '/') AS leaf
  FROM templates CROSS JOIN (VALUES {", ".join(f"({g}, {[s + 1 for s in part]})" for g, part in enumerate(PARTS))}) p(g, ps) WHERE n >= {MIN_GENERAL}
), busy AS (
  SELECT *, count(*) OVER (PARTITION BY leaf) AS k FROM paths
), keys AS (
  SELECT template, leaf || '#' || c.k || '#' || array_to_string(list_transform(same, lambda s: stretch[s]), '/') AS general
  FROM busy JOIN (VALUES {_CHOICES}) c(g, few, k, same) ON c.g = busy.g AND c.few = (n < {SEGMENTS}) WHERE busy.k > 1
), member AS (
  SELECT '=' || template AS c, doc, tx, ln FROM lines JOIN templates USING (template) WHERE texts >= CASE WHEN lines.n >= {LONG} THEN {LONG_DOCS} ELSE {MIN_DOCS} END
  UNION ALL
  SELECT general, doc, tx, ln FROM lines JOIN keys USING (template)
  WHERE general IN (SELECT general FROM keys JOIN lines USING (template) GROUP BY general HAVING count(DISTINCT template) > 1 AND count(DISTINCT tx) >= {MIN_DOCS})
), firsts AS (
  SELECT c, tx AS own_tx, ln AS own_ln FROM member QUALIFY row_number() OVER (PARTITION BY c ORDER BY doc NULLS LAST, ln) = 1
), gone AS (
  SELECT DISTINCT tx, ln FROM member JOIN firsts USING (c) WHERE tx <> own_tx OR ln <> own_ln
), rest AS (
  SELECT r, count(*) AS n_lines, count(g.ln) AS n_dropped, string_agg(line, chr(10) ORDER BY l.ln) FILTER (g.ln IS NULL) AS kept
  FROM (SELECT r, text AS tx, unnest(string_split(text, chr(10))) AS line, unnest(range(0, len(string_split(text, chr(10))))) AS ln FROM texts) l
  LEFT JOIN gone g USING (tx, ln) GROUP BY r
)
SELECT doc_id, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_dropped, 0)::BIGINT AS n_dropped, length(coalesce(kept, ''))::BIGINT AS kept_chars, md5(coalesce(kept, '')) AS kept_md5
FROM texts LEFT JOIN rest USING (r)
"""
