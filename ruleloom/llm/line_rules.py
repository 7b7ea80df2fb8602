"""Line-first cleaning in DataFrame functions only: judge each line, drop the failing ones, then judge the document.

Line rules, first that fires names the verdict:
  punctuation  the line's last visible character is no end of a sentence, or marks outnumber half its words
  navigation   at least two menu separators
  boilerplate  a phrase of the fixed list below, in English, German, French or Spanish
A document is rejected when the dropped lines hold more than `most_lost` of its visible characters.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

# Characters that end a sentence, menu separators, symbols, and phrases of page furniture.
SENTENCE_END = r"[.!?:;…。！？)\"'”’»\]][\x20\x09-\x0D]*$"
LOUD_MARKS = r"[!?*#$%&|<>=~^]"
MENU_SEPARATORS = r"[|»›·•]| / | > "
SYMBOLS = r"[#*$%&|<>]"
FURNITURE = (
    "all rights reserved",
    "accept cookies",
    "cookie policy",
    "enable javascript",
    "javascript is disabled",
    "lorem ipsum",
    "privacy policy",
    "terms of use",
    "terms of service",
    "sign up for our newsletter",
    "click here to",
    "skip to content",
    "licensed under",
    "released under",
    "alle rechte vorbehalten",
    "cookies akzeptieren",
    "datenschutzerklärung",
    "nutzungsbedingungen",
    "newsletter anmelden",
    "zum inhalt springen",
    "lizenziert unter",
    "tous droits réservés",
    "accepter les cookies",
    "politique de confidentialité",
    "conditions d.utilisation",
    "aller au contenu",
    "sous licence",
    "todos los derechos reservados",
    "aceptar cookies",
    "política de privacidad",
    "términos de uso",
    "saltar al contenido",
    "bajo licencia",
)
SPACES = "\t\n\x0b\x0c\r"
WINDOW = 8


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once, whatever the optimizer inlines."""
    return F.transform(F.array(value), body)[0]


def words_of(text: Column) -> Column:
    """Words between runs of ASCII white space."""
    return F.filter(F.split(F.translate(text, SPACES, " " * len(SPACES)), " "), lambda w: w != "")


def visible(text: Column) -> Column:
    return F.regexp_replace(text, r"[\x20\x09-\x0D]+", "")


def repeated_words(words: Column) -> Column:
    """Words inside windows of 8 words that the text holds twice or more."""

    def by_windows(ws: Column) -> Column:
        starts = F.sequence(F.lit(0), F.size(ws) - WINDOW)
        return bound(F.transform(starts, lambda i: F.xxhash64(*[F.get(ws, i + k) for k in range(WINDOW)])), covered)

    def covered(hashes: Column) -> Column:
        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0).cast("long")).otherwise(
            bound(F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i")))), spread)
        )

    def spread(s: Column) -> Column:
        n = F.size(s)
        twin = F.filter(
            F.sequence(F.lit(0), n - 1),
            lambda k: F.coalesce(F.get(s, k - 1)["h"] == F.get(s, k)["h"], F.lit(False)) | F.coalesce(F.get(s, k + 1)["h"] == F.get(s, k)["h"], F.lit(False)),
        )
        places = F.array_sort(F.transform(twin, lambda k: F.get(s, k)["i"]))
        start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(-WINDOW).alias("last"))
        return F.aggregate(
            places,
            start,
            lambda a, p: F.struct((a["n"] + F.least(F.lit(WINDOW), p - a["last"])).alias("n"), p.alias("last")),
        )["n"]

    return F.when(F.size(words) < WINDOW, F.lit(0).cast("long")).otherwise(bound(words, by_windows))


def line_verdict(line: Column) -> Column:
    """Name of the first rule that a line with a word breaks, else null."""
    marks = F.regexp_count(line, F.lit(LOUD_MARKS))
    return (
        F.when(~line.rlike(SENTENCE_END) | (marks * 2 > F.size(words_of(line))), "punctuation")
        .when(F.regexp_count(line, F.lit(MENU_SEPARATORS)) >= 2, "navigation")
        .when(F.lower(line).rlike("|".join(FURNITURE)), "boilerplate")
    )


def with_quality(docs: DataFrame, text: str = "text", most_lost: float = 0.5, keep_text: bool = False) -> DataFrame:
    """Adds one struct column `quality` to docs: base counts, line verdicts and `kept`; with keep_text also `clean`,
    the text without its failing lines.

    Null and empty texts have no words and fail the base rule. Lines without a word are neither judged nor dropped.
    Repeated rows are judged alike; no row moves, so hot sources don't matter. Columns of docs named `quality` are
    replaced.
    """

    def judged(t: Column) -> Column:
        return bound(F.split(t, "\n"), lambda lines: with_lines(t, lines))

    def with_lines(t: Column, lines: Column) -> Column:
        tagged = F.transform(
            lines,
            lambda ln: F.struct(ln.alias("line"), F.length(visible(ln)).cast("long").alias("size"), F.when(ln.rlike(r"[^\x20\x09-\x0D]"), line_verdict(ln)).alias("why")),
        )
        return bound(tagged, lambda tags: bound(words_of(t), lambda ws: measures(t, tags, ws)))

    def measures(t: Column, tags: Column, ws: Column) -> Column:
        full = F.filter(tags, lambda x: x["size"] > 0)
        total = lambda rows: F.aggregate(rows, F.lit(0).cast("long"), lambda a, x: a + x["size"])
        dropped = F.filter(tags, lambda x: x["why"].isNotNull())
        count = lambda rule: F.size(F.filter(tags, lambda x: x["why"] == rule)).cast("long")
        fields = [
            F.size(ws).cast("long").alias("n_words"),
            F.aggregate(ws, F.lit(0).cast("long"), lambda a, w: a + F.length(w)).alias("word_chars"),
            F.regexp_count(t, F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
            bound(F.transform(full, lambda x: x["line"]), lambda f: (F.size(f) - F.size(F.array_distinct(f))).cast("long")).alias("n_dup_lines"),
            repeated_words(ws).alias("n_repeat_words"),
            F.size(full).cast("long").alias("n_lines"),
            total(dropped).alias("lost_chars"),
            *[count(rule).alias(f"n_{rule}") for rule in ("punctuation", "navigation", "boilerplate")],
        ]
        if keep_text:
            fields.append(F.array_join(F.transform(F.filter(tags, lambda x: x["why"].isNull()), lambda x: x["line"]), "\n").alias("clean"))
        return F.struct(*fields)

    def verdict(q: Column) -> Column:
        failed = (q["n_words"] < 20) | (100 * q["n_repeat_words"] > 30 * q["n_words"])
        return q.withField("base_failed", failed).withField("kept", ~failed & (q["lost_chars"] <= F.lit(most_lost) * q["word_chars"]))

    return docs.withColumn("quality", bound(judged(text_or_empty(text)), verdict))


COLUMNS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_lines", "n_punctuation", "n_navigation", "n_boilerplate", "lost_chars")


def quality_rows(docs: DataFrame) -> DataFrame:
    """doc_id, the measures and verdicts of each row of docs."""
    return with_quality(docs.select("doc_id", "text")).select("doc_id", *[F.col(f"quality.{c}").alias(c) for c in COLUMNS])


def clean_documents(docs: DataFrame) -> DataFrame:
    """Kept documents with their failing lines removed, in the columns of docs, whatever their names; n_chars follows the
    text where present. Null, empty and blank texts fail the base rule and go; repeated rows stay or go together; an
    empty table stays empty."""
    own = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs["text"].alias("_t"))
    # a generator between judging and filtering, or the optimizer would judge once for each of them
    judged = with_quality(own, text="_t", keep_text=True).withColumn("quality", F.explode(F.array("quality")))
    cells = []
    for field in docs.schema.fields:
        cell = F.col("row").getField(field.name)
        if field.name == "text":
            cell = F.col("quality.clean")
        elif field.name == "n_chars":
            cell = F.length("quality.clean").cast(field.dataType)
        cells.append(cell.alias(field.name))
    return judged.filter(F.col("quality.kept")).select(*cells)


_phrases = "|".join(FURNITURE)
QUALITY_SQL = rf"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents
), w AS (
  SELECT r, doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws,
    list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d
), l AS (
  SELECT r, unnest(ls) AS line FROM w
), v AS (
  SELECT r, len(regexp_replace(line, '[\x20\x09-\x0D]+', '', 'g')) AS size,
    CASE WHEN NOT regexp_matches(line, '[.!?:;…。！？)"''”’»\]][\x20\x09-\x0D]*$')
        OR len(regexp_extract_all(line, '[!?*#$%&|<>=~^]')) * 2 > len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) THEN 'punctuation'
      WHEN len(regexp_extract_all(line, '[|»›·•]| / | > ')) >= 2 THEN 'navigation'
      WHEN regexp_matches(lower(line), '{_phrases}') THEN 'boilerplate' END AS why FROM l
), va AS (
  SELECT r, count(*) AS n_lines, count(*) FILTER (why = 'punctuation') AS n_punctuation,
    count(*) FILTER (why = 'navigation') AS n_navigation, count(*) FILTER (why = 'boilerplate') AS n_boilerplate,
    CAST(coalesce(sum(size) FILTER (why IS NOT NULL), 0) AS BIGINT) AS lost_chars FROM v GROUP BY r
), g AS (
  SELECT r, i, list_slice(ws, i, i + 7) AS win FROM (SELECT r, ws, unnest(range(1, len(ws) - 6)) AS i FROM w WHERE len(ws) >= 8)
), tw AS (
  SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, win) AS c FROM g) WHERE c > 1
), rep AS (
  SELECT r, sum(least(8, i - coalesce(p, i - 8))) AS n FROM (SELECT r, i, lag(i) OVER (PARTITION BY r ORDER BY i) AS p FROM tw) GROUP BY r
), m AS (
  SELECT w.r, doc_id, CAST(len(ws) AS BIGINT) AS n_words,
    CAST(len(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
    CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols,
    CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, CAST(coalesce(rep.n, 0) AS BIGINT) AS n_repeat_words,
    coalesce(n_lines, 0) AS n_lines, coalesce(n_punctuation, 0) AS n_punctuation, coalesce(n_navigation, 0) AS n_navigation,
    coalesce(n_boilerplate, 0) AS n_boilerplate, coalesce(lost_chars, 0) AS lost_chars
  FROM w LEFT JOIN rep USING (r) LEFT JOIN va USING (r)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  (NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND lost_chars <= 0.5 * word_chars) AS kept,
  n_lines, n_punctuation, n_navigation, n_boilerplate, lost_chars
FROM m
"""
