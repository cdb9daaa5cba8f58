"""Line dedup with a log-template tree. DataFrame functions only.

The tree has fixed depth: token count, then tokens at fixed places, then templates.
Tokens with a digit are variable fields and become ``<*>`` first; a line without its
fields is a shape. The tokens of a shape are cut into up to ``SEGMENTS`` runs at the
same positions (short lines: one token each).

* Leaves. A shape hangs in four leaves: by its leading tokens, by its trailing ones and
  by each half of its segments. The latter three hold the families whose field is among
  the leading tokens. A shape alone in all its leaves has no template but itself.
* Templates. A leaf keeps all the templates its shapes form: all segments of a shape but
  one, and all but two where there are eight, so three quarters agree. What varies in
  the segments left out is the template's field. Shapes meet in a template by an equi
  join on its key; nothing is compared pair by pair, and no template hides another.

A template recurs if its lines are in enough different texts (``FLOORS``: the longer the
line, the fewer). Its lines are dropped from every text but the one with the smallest
doc_id, so that no passage vanishes from the corpus. Different texts are counted, not
documents: exact copies of one document are no sign of a template and are left to
document-level dedup.

Lines travel as keys of fixed size; text moves once, when documents are put together.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from framewise.llm.common import WORD, materialize, packed, release, unpacked

FIELD = "<*>"
#: Leading or trailing tokens that name a leaf.
DEPTH = 3
SEGMENTS = 8
#: Segments a shape must have to be generalised: one of four, two of eight may vary.
FEWEST = 4
#: Texts a template must be in, by its number of tokens. The longer a line, the less can two
#: authors write it alike by chance: over 50 words it is a passage, and a second text is enough;
#: a sentence of 20 words asks for 3, a clause of 8 for 4. Shorter ones are the formulas of any language.
FLOORS = ((51, 2), (20, 3), (8, 4))
MIN_TEXTS = 5


def spaced_tokens(line: Column) -> Column:
    """The line's tokens joined by single spaces."""
    single = F.when(line.rlike(r"[\x09-\x0D]|\x20\x20"), F.regexp_replace(line, r"[\x20\x09-\x0D]+", " ")).otherwise(line)
    return F.trim(single)


def with_fields(words: Column) -> Column:
    """Tokens with a digit replaced."""
    return F.when(words.rlike("[0-9]"), F.regexp_replace(words, r"(?<![^ ])[^ 0-9]*+[0-9][^ ]*", FIELD)).otherwise(words)


def segment_keys(tokens: Column, n: Column) -> Column:
    m = F.least(n, F.lit(SEGMENTS))

    def one(j: Column) -> Column:
        begin, end = F.floor(j * n / m).cast("int"), F.floor((j + 1) * n / m).cast("int")
        return F.hash(F.slice(tokens, begin + 1, end - begin))

    return F.transform(F.sequence(F.lit(0), m - 1), one)


def line_tokens(documents: DataFrame) -> DataFrame:
    """One row a line with a word: doc_id, text_key, line_no (from 0), line with its fields replaced, tokens, n."""
    lines = documents.where(F.col("text").isNotNull()).select(
        "doc_id", F.xxhash64("text").alias("text_key"), F.posexplode(F.split("text", "\n", -1)).alias("line_no", "line")
    )
    return (
        lines.where(F.col("line").rlike(WORD))
        .withColumn("line", spaced_tokens(F.col("line")))
        .withColumn("line", with_fields(F.col("line")))
        .withColumn("tokens", F.split("line", " "))
        .withColumn("n", F.size("tokens"))
    )


def template_keys(segments: Column, n: Column) -> Column:
    """Keys of a shape's templates: its segments without one of them, and, of eight, without two."""
    m = F.size(segments)
    singles = F.transform(F.sequence(F.lit(0), m - 1), lambda i: F.struct(i.alias("i"), i.alias("j")))
    pairs = [F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in range(SEGMENTS) for j in range(i + 1, SEGMENTS)]
    gaps = F.when(m == SEGMENTS, F.concat(singles, F.array(*pairs))).otherwise(singles)

    def key(gap: Column) -> Column:
        left = F.transform(segments, lambda v, k: F.when((k == gap["i"]) | (k == gap["j"]), F.lit(0)).otherwise(v))
        # two hashes: 96 bits tell the templates of any corpus apart
        return F.struct(F.xxhash64(n, gap["i"], gap["j"], left).alias("a"), F.hash(n, gap["j"], gap["i"], left).alias("b"))

    return F.transform(gaps, key)


def half_keys(segments: Column, n: Column) -> Column:
    """Keys of the two leaves named by half of a shape's segments."""
    half = F.floor(F.size(segments) / 2).cast("int")
    return F.array(
        F.xxhash64(n, F.lit(-3), F.slice(segments, F.lit(1), half)), F.xxhash64(n, F.lit(-4), F.slice(segments, half + 1, F.size(segments) - half))
    )


def least_texts(n: Column, floors=FLOORS, otherwise: int = MIN_TEXTS) -> Column:
    """Different texts that make a line of n tokens recur."""
    return F.coalesce(*[F.when(n >= least, texts) for least, texts in floors], F.lit(otherwise))


def recurring_templates(documents: DataFrame, floors=FLOORS, min_texts: int = MIN_TEXTS, depth: int = DEPTH) -> DataFrame:
    """doc_id, text_key, line_no, n_texts and ``stays`` of every line of a recurring template.

    A line is dropped if any of its templates recurs, but for the text that keeps one of
    them: for each template the text of its smallest doc_id, with all its exact copies.
    """
    n = F.col("n")
    tokens = line_tokens(documents).withColumn("segments", F.when(n >= FEWEST, segment_keys(F.col("tokens"), n)))
    # plain numbers, one a column, so that aggregates hash and need no sort
    places = [f"s{k}" for k in range(SEGMENTS)]
    carried = ["n", "lead", "tail", *places]
    lines = materialize(
        tokens.select(
            "doc_id", "text_key", "line_no", "n", F.unhex(F.md5("line")).alias("shape"),
            F.xxhash64("n", F.lit(-1), F.substring_index("line", " ", depth)).alias("lead"), F.xxhash64("n", F.lit(-2), F.substring_index("line", " ", -depth)).alias("tail"),
            *[F.get("segments", k).alias(name) for k, name in enumerate(places)],
        ), "lines",
    )
    # a shape's texts, once each; then the shapes, once each
    firsts = [F.first(c).alias(c) for c in carried]
    texts = materialize(lines.groupBy("shape", "text_key").agg(F.min("doc_id").alias("first"), *firsts), "shape-texts")
    shapes = materialize(texts.groupBy("shape").agg(F.count("*").alias("n_texts"), *firsts), "shapes")
    segments = F.array_compact(F.array(*places))
    generalised = shapes.where(n >= FEWEST).withColumn("segments", segments)
    leaves = generalised.select("shape", F.explode(F.concat(F.array("lead", "tail"), half_keys(F.col("segments"), n))).alias("leaf"))
    crowded = materialize(leaves.groupBy("leaf").agg(F.count("*").alias("m")).where("m > 1").select("leaf"), "leaves")
    open_shapes = leaves.join(crowded.hint("merge"), "leaf", "left_semi").select("shape").distinct()
    formed = materialize(
        generalised.join(open_shapes.hint("merge"), "shape", "left_semi").select("shape", "n", "n_texts", F.explode(template_keys(F.col("segments"), n)).alias("template")), "templates"
    )
    floor = least_texts(n, floors, min_texts)
    # the sum counts a text once a shape: enough to leave out what cannot recur, and settled below
    likely = materialize(
        formed.groupBy("template", "n").agg(F.count("*").alias("m"), F.sum("n_texts").alias("s")).where((F.col("m") > 1) & (F.col("s") >= floor)).select("template"), "likely"
    )
    own = F.struct(F.xxhash64("shape").alias("a"), F.hash("shape").alias("b"))
    members = materialize(
        formed.join(likely.hint("merge"), "template", "left_semi").select("shape", "template")
        .union(shapes.where(F.col("n_texts") >= floor).select("shape", own.alias("template"))), "members",
    )
    release(crowded, formed, likely)
    placed = materialize(texts.select("shape", "text_key", "first", "n").join(members.hint("merge"), "shape"), "placed")
    wide = materialize(
        placed.groupBy("template", "n", "text_key").agg(F.min("first").alias("first"))
        .groupBy("template", "n").agg(F.count("*").alias("n_texts"), F.min(F.struct(F.col("first").isNull().alias("nameless"), "first", "text_key")).alias("keeper"))
        .where(F.col("n_texts") >= floor).select("template", "n_texts", F.col("keeper.text_key").alias("keeper")), "wide",
    )
    found = materialize(
        placed.join(wide.hint("merge"), "template").groupBy("shape", "text_key")
        .agg(F.max("n_texts").alias("n_texts"), F.max(F.col("text_key") == F.col("keeper")).alias("stays")), "found",
    )
    release(texts, shapes, members, placed, wide)
    return lines.select("doc_id", "text_key", "line_no", "shape").join(found.hint("merge"), ["shape", "text_key"]).drop("shape")


def with_dropped(documents: DataFrame, **options) -> DataFrame:
    """row (all columns of a document), text, and ``_dropped``: positions of the lines to drop, null where none are."""
    drops = (
        recurring_templates(documents, **options).where(~F.col("stays"))
        .groupBy(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key")).agg(F.collect_set("line_no").alias("_dropped"))
    )
    keyed = documents.select(packed(documents).alias("row"), F.col("doc_id").alias("_doc"), F.col("text"), F.xxhash64("text").alias("_text_key"))
    return keyed.join(
        materialize(drops, "drops").hint("merge"), F.col("_doc").eqNullSafe(F.col("_id")) & (F.col("_text_key") == F.col("_key")), "left"
    ).select("row", "text", "_dropped", F.when(F.col("_dropped").isNotNull(), F.split("text", "\n", -1)).alias("_lines"))


def kept_text() -> Column:
    """The text without its dropped lines, from the columns of with_dropped.

    Positions are subtracted as sets, so a text of a million lines costs no more per line.
    """
    held = F.array_sort(F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), F.col("_dropped")))
    joined = F.array_join(F.transform(held, lambda k: F.get("_lines", k)), "\n")
    return F.when(F.col("_dropped").isNull(), F.col("text")).otherwise(joined)


def dedup_lines(documents: DataFrame, **options) -> DataFrame:
    """``documents`` without the lines of recurring templates; columns as before.

    Null texts stay null, texts without a word stay as they are. A text all of whose
    lines go becomes empty. n_chars, where there is such a column, follows the text.
    Repeated rows are treated alike; the keeper of a line is the smallest non-null doc_id.
    """
    kinds = dict(documents.dtypes)
    marked = with_dropped(documents, **options).select("row", "_dropped", kept_text().alias("text"))
    instead = {"text": F.col("text")}
    if "n_chars" in kinds:
        instead["n_chars"] = F.when(F.col("_dropped").isNotNull(), F.length("text").cast(kinds["n_chars"])).otherwise(F.col("row.n_chars"))
    return marked.select(*unpacked("row", documents.columns, **instead))


def op8_line_dedup(spark, sf_dir):
    """Per document: doc_id, n_lines (\\n-split), n_dropped, kept_chars, kept_md5 (null for null text)."""
    from framewise.llm.common import read_table

    documents = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    kept = with_dropped(documents).select("row", "text", "_dropped", kept_text().alias("kept"))
    return kept.select(
        F.col("row.doc_id").alias("doc_id"),
        F.coalesce(F.regexp_count("text", F.lit("\n")) + 1, F.lit(0)).cast("long").alias("n_lines"),
        F.coalesce(F.array_size("_dropped"), F.lit(0)).cast("long").alias("n_dropped"),
        F.length("kept").cast("long").alias("kept_chars"),
        F.md5("kept").alias("kept_md5"),
    )


ORACLE = r"""
WITH l AS (
  SELECT doc_id, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS line_no
  FROM documents WHERE text IS NOT NULL
), k AS (
  SELECT doc_id, text, line_no, m AS shape, string_split(m, ' ') AS t
  FROM (SELECT *, regexp_replace(trim(regexp_replace(line, '[\x20\x09-\x0D]+', ' ', 'g')), '[^ ]*[0-9][^ ]*', '<*>', 'g') AS m
        FROM l WHERE regexp_matches(line, '[^\x20\x09-\x0D]'))
), texts AS (
  SELECT shape, text, any_value(t) AS t, len(any_value(t)) AS n, min(doc_id) AS first FROM k GROUP BY shape, text
), shapes AS (
  SELECT shape, any_value(n) AS n, any_value(t) AS t,
         list_transform(range(least(any_value(n), 8)), lambda j: array_to_string(any_value(t)[(j * any_value(n)) // least(any_value(n), 8) + 1 : ((j + 1) * any_value(n)) // least(any_value(n), 8)], ' ')) AS g
  FROM texts GROUP BY shape
), leaves AS (
  SELECT shape, n, 1 AS kind, t[1:3] AS leaf FROM shapes WHERE n >= 4 UNION ALL SELECT shape, n, 2, t[-3:] FROM shapes WHERE n >= 4
  UNION ALL SELECT shape, n, 3, g[1:len(g) // 2] FROM shapes WHERE n >= 4 UNION ALL SELECT shape, n, 4, g[len(g) // 2 + 1:] FROM shapes WHERE n >= 4
), crowded AS (
  SELECT DISTINCT shape FROM (SELECT shape, count(*) OVER (PARTITION BY n, kind, leaf) AS m FROM leaves) WHERE m > 1
), members AS (
  SELECT shape, n, -1 AS i, -1 AS j, [shape] AS template FROM shapes
  UNION ALL
  SELECT shape, n, i, j, list_transform(g, lambda v, x: CASE WHEN x - 1 = i OR x - 1 = j THEN NULL ELSE v END)
  FROM shapes SEMI JOIN crowded USING (shape), range(0, 8) a(i), range(0, 8) b(j)
  WHERE i <= j AND j < len(g) AND (i = j OR len(g) = 8)
), held AS (
  SELECT m.n, i, j, template, text, min(first) AS first FROM members m JOIN texts x ON m.shape = x.shape GROUP BY ALL
), wide AS (
  SELECT n, i, j, template, arg_min(text, first) AS keeper FROM held GROUP BY n, i, j, template
  HAVING count(*) >= CASE WHEN n >= 51 THEN 2 WHEN n >= 20 THEN 3 WHEN n >= 8 THEN 4 ELSE 5 END
), gone AS (
  SELECT x.shape, x.text FROM texts x JOIN members m ON m.shape = x.shape JOIN wide w ON w.n = m.n AND w.i = m.i AND w.j = m.j AND w.template = m.template
  GROUP BY ALL HAVING NOT bool_or(w.keeper = x.text)
), per AS (
  SELECT doc_id, list(line_no) AS gone, count(*) AS n_dropped FROM k JOIN gone g ON k.shape = g.shape AND k.text = g.text GROUP BY doc_id
), out AS (
  SELECT d.doc_id, coalesce(len(string_split(text, chr(10))), 0)::BIGINT AS n_lines, coalesce(n_dropped, 0)::BIGINT AS n_dropped,
         CASE WHEN gone IS NULL THEN text ELSE array_to_string(list_filter(string_split(text, chr(10)), lambda x, i: NOT list_contains(gone, i - 1)), chr(10)) END AS kept
  FROM documents d LEFT JOIN per ON d.doc_id = per.doc_id
)
SELECT doc_id, n_lines, n_dropped, len(kept)::BIGINT AS kept_chars, md5(kept) AS kept_md5 FROM out
"""
