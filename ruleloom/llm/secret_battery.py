"""Secret scan in DataFrame functions only: fixed patterns, and a randomness battery for strings they don't know.

A candidate is a piece of at least 20 characters of a run over the base64 alphabets that mixes letters and digits. Runs
are found outside the spans of patterns and cut at '=' but for closing ones, and where '+' or '/' meet '-' or '_' in the
two ways that leave one alphabet; found pieces that overlap are told as one span. A candidate's encoding is the smallest
alphabet that holds it. Three tests measure how far it is from uniform random symbols: chi-squared counts, runs about the
middle of the alphabet, and lag-one serial correlation. Fisher's method combines their p-values into one score.

What ordinary strings score is measured, not assumed: each candidate has decoys, the same string with its letters
replaced by those of running words of its own document. The decoys of an encoding and band of lengths are the null that
its candidates are held against: a score's p-value is the share of decoys that reach it. Candidates are reported by
Benjamini and Hochberg's step-up rule over all of them at the rate `fdr`, with one level for all groups and a score for
each group; a group whose decoys score like its candidates reports nothing.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Table, text_or_empty
from .line_rules import bound

# The patterns' kinds and the alphabets, smallest first.
ASSIGN = (
    r"(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])"
    r"[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
)
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{24,}"
RUN = r"[A-Za-z0-9+/_=-]{20,}"
PIECE, PIECE_64, PIECE_URL = (rf"[A-Za-z0-9{extra}]+(?:=+$)?" for extra in ("+/_-", "+/", "_-"))
LEAST = 20
ALPHABETS = (
    ("hex", "0123456789abcdef"),
    ("HEX", "0123456789ABCDEF"),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("base36", "0123456789abcdefghijklmnopqrstuvwxyz"),
    ("BASE36", "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"),
    ("base62", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"),
    ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
    ("base64url", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_"),
)
KINDS = ("assign", "access", "hex", "random")
#: Bands of lengths from 20 characters on, two for each doubling, and the scores at which groups may be cut.
BANDS = 16
CUTS = (1e-12, 1e-9, 1e-7, 1e-6, 1e-5, 1e-4, 0.0005, 0.001, 0.002, 0.005, 0.01, 0.02, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5)
#: Decoys of a candidate, and words that the letters of one come from.
DECOYS, DECOY_WORDS = 4, 40
SPAN = "array<struct<start:int,kind:int,end:int>>"
PLACE = "array<struct<start:int,end:int,s:string>>"
CANDIDATE = "array<struct<start:int,kind:int,end:int,score:double,grp:int,decoys:array<double>>>"
#: Elements that a scan takes in one go, and spans up to which pieces of a text are cut out by position.
SCAN, BY_POSITION = 512, 64


def scan(values: Column, op: Callable[[Column, Column], Column]) -> Column:
    """Running results of op over an array of ints, from 0 on: in blocks, whose results are then shifted by what the
    blocks before them came to. Appending to one array would copy it for each element."""
    nothing = F.array().cast("array<int>")

    def local(block: Column) -> Column:
        start = F.struct(F.lit(0).alias("last"), nothing.alias("out"))
        return F.aggregate(block, start, lambda a, x: bound(op(a["last"], x), lambda y: F.struct(y.alias("last"), F.concat(a["out"], F.array(y)).alias("out"))))

    def shifted(blocks: Column) -> Column:
        start = F.struct(F.lit(0).alias("last"), nothing.alias("out"))
        before = F.aggregate(blocks, start, lambda a, b: F.struct(op(a["last"], b["last"]).alias("last"), F.concat(a["out"], F.array(a["last"])).alias("out")))["out"]
        return F.flatten(F.zip_with(before, blocks, lambda o, b: F.transform(b["out"], lambda x: op(o, x))))

    count = F.greatest(F.lit(1), F.ceil(F.size(values) / SCAN).cast("int"))
    blocks = F.transform(F.sequence(F.lit(0), count - 1), lambda k: local(F.slice(values, k * SCAN + 1, F.lit(SCAN))))
    return bound(blocks, shifted)


def _places(text: Column, pattern: str, ok: Callable[[Column, Column], Column], group: int = 0) -> Column:
    """Leftmost non-overlapping matches of the pattern that are ok (given the match and its group), as (start, end, s);
    places come from the lengths of matches and of what lies between, in linear time."""

    def located(matches: Column) -> Column:
        return bound(F.transform(F.split(text, pattern, -1), F.length), lambda gaps: walk(matches, gaps))

    def walk(matches: Column, gaps: Column) -> Column:
        steps = F.zip_with(F.slice(gaps, 1, F.size(matches)), matches, lambda g, m: g + F.length(m))
        keep = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else matches
        zipped = F.arrays_zip(scan(steps, lambda a, b: a + b).alias("end"), matches.alias("s"), keep.alias("part"))
        good = F.filter(zipped, lambda z: ok(z["s"], z["part"]))
        return F.transform(good, lambda z: F.struct((z["end"] - F.length(z["s"])).alias("start"), z["end"].alias("end"), z["s"].alias("s")))

    return F.when(text.rlike(pattern), bound(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), located)).otherwise(F.array().cast(PLACE))


def base_spans(text: Column) -> Column:
    found = [
        _places(text, ASSIGN, lambda m, part: F.length(part) >= 6, group=1),
        _places(text, ACCESS, lambda m, part: F.length(m) >= 20),
        _places(text, HEX, lambda m, part: F.length(m) >= 24),
    ]

    def of_kind(kind: int) -> Callable[[Column], Column]:
        return lambda z: F.struct(z["start"].alias("start"), F.lit(kind).alias("kind"), z["end"].alias("end"))

    return F.array_sort(F.concat(*[F.transform(places, of_kind(k)) for k, places in enumerate(found)]))


def joined(spans: Column) -> Column:
    """Sorted spans, those that overlap made one, with the kind of the first."""

    def heads(far: Column) -> Column:
        first = F.filter(F.sequence(F.lit(0), F.size(spans) - 1), lambda i: (i == 0) | (F.get(spans, i)["start"] >= F.get(far, i - 1)))
        return bound(first, lambda h: F.transform(h, lambda i, k: F.struct(F.get(spans, i)["start"].alias("start"), F.get(spans, i)["kind"].alias("kind"), F.get(far, F.coalesce(F.get(h, k + 1), F.size(spans)) - 1).alias("end"))))

    far = scan(F.transform(spans, lambda s: s["end"]), lambda a, b: F.greatest(a, b))
    return F.when(F.size(spans) == 0, F.array().cast(SPAN)).otherwise(bound(far, heads))


def replaced(text: Column, spans: Column, by: Callable[[Column], Column]) -> Column:
    """The text with each of the joined spans replaced by what `by` makes of it."""

    def built(piece: Callable[[Column, Column], Column]) -> Column:
        def one(s: Column, k: Column) -> Column:
            at = F.when(k == 0, F.lit(0)).otherwise(F.get(spans, k - 1)["end"])
            return F.concat(piece(at, s["start"] - at), by(s))

        tail = F.get(spans, F.size(spans) - 1)["end"]
        return F.concat(F.array_join(F.transform(spans, one), ""), piece(tail, F.length(text) - tail))

    def by_characters(chars: Column) -> Column:
        return built(lambda at, n: F.when(n > 0, F.array_join(F.slice(chars, at + 1, F.greatest(n, F.lit(0))), "")).otherwise(""))

    few = built(lambda at, n: F.when(n > 0, F.substring(text, at + 1, n)).otherwise(""))
    many = bound(F.regexp_extract_all(text, F.lit("(?s)."), F.lit(0)), by_characters)
    return F.when(F.size(spans) == 0, text).when(F.size(spans) <= BY_POSITION, few).otherwise(many)


def two_sided(z: Column) -> Column:
    """P(|N(0,1)| >= |z|), by the rational approximation of the complementary error function (error below 2e-7)."""
    x = F.abs(z) / math.sqrt(2)
    t = 1 / (1 + 0.3275911 * x)
    poly = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429))))
    return F.greatest(poly * F.exp(-x * x), F.lit(1e-300))


def upper_tail(z: Column) -> Column:
    return F.greatest(F.when(z >= 0, two_sided(z) / 2).otherwise(1 - two_sided(z) / 2), F.lit(1e-300))


def randomness(text: Column, alphabet: Column) -> Column:
    """Combined p-value of the battery for a string over the alphabet; 1 where nothing can be tested."""

    def tests(a: Column) -> Column:
        x = F.transform(F.regexp_extract_all(text, F.lit("(?s)."), F.lit(0)), lambda c: F.instr(a, c) - 1)
        return bound(F.struct(x.alias("x"), F.length(a).alias("k")), moments)

    def moments(s: Column) -> Column:
        x, k = s["x"], s["k"]
        n = F.size(x).cast("double")
        counts = F.transform(F.sequence(F.lit(0), k - 1), lambda s: F.size(F.filter(x, lambda i: i == s)).cast("double"))
        chi = F.aggregate(counts, F.lit(0.0), lambda a, c: a + c * c) * k / n - n
        var = 2.0 / (9.0 * (k - 1))
        chi_z = (F.pow(F.greatest(chi, F.lit(1e-9)) / (k - 1), F.lit(1 / 3)) - (1 - var)) / F.sqrt(var)
        high = F.transform(x, lambda i: (2 * i >= k).cast("int"))
        n1 = F.aggregate(high, F.lit(0.0), lambda a, h: a + h)
        mean = F.aggregate(x, F.lit(0.0), lambda a, i: a + i) / n
        return bound(
            F.struct(n.alias("n"), chi_z.alias("chi"), high.alias("high"), n1.alias("n1"), mean.alias("mean"), x.alias("x")),
            lambda v: combine(v),
        )

    def combine(v: Column) -> Column:
        n, n1 = v["n"], v["n1"]
        n0 = n - n1
        pairs = F.sequence(F.lit(0), F.size(v["x"]) - 2)
        runs = 1 + F.aggregate(pairs, F.lit(0.0), lambda a, i: a + (F.get(v["high"], i) != F.get(v["high"], i + 1)).cast("double"))
        mu = 1 + 2 * n1 * n0 / n
        var = F.greatest((mu - 1) * (mu - 2) / (n - 1), F.lit(1e-9))
        runs_p = F.when((n1 == 0) | (n0 == 0), F.lit(1e-300)).otherwise(two_sided((runs - mu) / F.sqrt(var)))
        dev = lambda i: F.get(v["x"], i) - v["mean"]
        lag = F.aggregate(pairs, F.lit(0.0), lambda a, i: a + dev(i) * dev(i + 1))
        total = F.aggregate(v["x"], F.lit(0.0), lambda a, i: a + (i - v["mean"]) * (i - v["mean"]))
        serial_p = F.when(total == 0, F.lit(1e-300)).otherwise(two_sided((lag / total + 1 / n) * F.sqrt(n)))
        half = -(F.log(upper_tail(v["chi"])) + F.log(runs_p) + F.log(serial_p))
        return F.exp(-half) * (1 + half + half * half / 2)

    return F.when(F.length(text) < 2, F.lit(1.0)).otherwise(bound(alphabet, tests))


def encoding_of(run: Column) -> Column:
    """Number of the smallest alphabet that holds the run, null if none does or it has no letter or digit."""
    out = F.lit(None).cast("int")
    for k in reversed(range(len(ALPHABETS))):
        out = F.when(run.rlike("^[" + ALPHABETS[k][1].replace("-", "\\-") + "]+$"), k).otherwise(out)
    return F.when(run.rlike("[0-9]") & run.rlike("[A-Za-z]"), out)


def _cut(spans: Column, pattern: str) -> Column:
    """The pattern's matches inside each place, as places of the text."""
    inside = lambda s: F.transform(_places(s["s"], pattern, lambda m, part: F.length(m) > 0), lambda f: F.struct((s["start"] + f["start"]).alias("start"), (s["start"] + f["end"]).alias("end"), f["s"].alias("s")))
    return F.flatten(F.transform(spans, inside))


def _long(spans: Column) -> Column:
    return F.filter(spans, lambda s: F.length(s["s"]) >= LEAST)


def _torn(s: Column) -> Column:
    return s["s"].rlike("[+/]") & s["s"].rlike("[_-]")


def decoy(run: Column, alphabet: Column, words: Column, seed: Column) -> Column:
    """The run with its letters replaced, in the same places and case, by letters of running words."""
    lower, upper = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    only = F.regexp_replace(alphabet, "[^A-Za-z]", "")
    first = F.pmod(seed, F.greatest(F.lit(1), F.size(words) - DECOY_WORDS + 1))
    letters = F.regexp_extract_all(F.lower(F.array_join(F.slice(words, first + 1, F.lit(DECOY_WORDS)), "")), F.lit("[a-z]"), F.lit(0))

    def spelt(v: Column) -> Column:
        def one(ch: Column, i: Column) -> Column:
            n = F.instr(F.lit(lower), F.get(v["letters"], F.pmod(i, F.size(v["letters"])))) - 1
            # alphabets of one case, perhaps with fewer letters, take the letter by its number
            single = F.substring(v["only"], F.pmod(n, F.length(v["only"])) + 1, F.lit(1))
            cased = F.substring(F.when(ch.rlike("[A-Z]"), upper).otherwise(lower), n + 1, F.lit(1))
            return F.when(ch.rlike("[A-Za-z]"), F.when(F.length(v["only"]) > 26, cased).otherwise(single)).otherwise(ch)

        return F.array_join(F.transform(F.regexp_extract_all(run, F.lit("(?s)."), F.lit(0)), one), "")

    return bound(F.struct(letters.alias("letters"), only.alias("only")), spelt)


def with_candidates(scanned: DataFrame) -> DataFrame:
    """Adds `candidates` to rows with `_t` and `base`: pieces of runs outside base spans, with score, group (encoding and
    length band) and the scores of their decoys. One projection after another, each column computed once.

    Runs are cut at every '=' but closing ones; parts that mix '+' or '/' with '-' or '_' belong to no alphabet and are cut
    in both ways, at '-' and '_' and at '+' and '/'. Pieces of LEAST characters and more are candidates.
    """
    alphabets = F.array(*[F.lit(a) for _, a in ALPHABETS])
    blank = bound(joined(F.col("base")), lambda b: replaced(F.col("_t"), b, lambda s: F.repeat(F.lit(" "), s["end"] - s["start"])))
    mixed = lambda m, part: m.rlike("[0-9]") & m.rlike("[A-Za-z]")
    nothing = F.array().cast(PLACE)
    some = lambda c, body: F.when(F.size(c) > 0, body)

    def named(s: Column) -> Column:
        return bound(F.regexp_replace(s["s"], "=+$", ""), lambda run: F.struct(s["start"].alias("start"), s["end"].alias("end"), run.alias("run"), encoding_of(run).alias("enc")))

    def spelt(c: Column) -> Column:
        letters = F.get(alphabets, c["enc"])
        false = F.transform(F.sequence(F.lit(1), F.lit(DECOYS)), lambda k: decoy(c["run"], letters, F.col("_words"), F.xxhash64(c["start"], c["run"], k)))
        return c.withField("false", F.when(F.size("_words") > 0, false).otherwise(F.array().cast("array<string>")))

    def rated(c: Column) -> Column:
        letters = F.get(alphabets, c["enc"])
        band = F.least(F.lit(BANDS - 1), F.floor(2 * F.log2(F.greatest(F.length(c["run"]) / float(LEAST), F.lit(1.0)))).cast("int"))
        scores = F.transform(F.concat(F.array(c["run"]), c["false"]), lambda x: randomness(x, letters))
        return bound(
            scores,
            lambda v: F.struct(c["start"].alias("start"), F.lit(3).alias("kind"), c["end"].alias("end"), v[0].alias("score"), (c["enc"] * BANDS + band).alias("grp"), F.slice(v, F.lit(2), F.size(c["false"])).alias("decoys")),
        )

    out = scanned.withColumn("_clear", blank)
    out = out.withColumn("_runs", _places(F.col("_clear"), RUN, mixed))
    out = out.withColumn("_parts", some("_runs", _long(_cut(F.col("_runs"), PIECE))).otherwise(nothing))
    out = out.withColumn("_mixed", F.filter("_parts", _torn))
    cut = F.concat(F.filter("_parts", lambda s: ~_torn(s)), some("_mixed", _long(_cut(F.col("_mixed"), PIECE_64))).otherwise(nothing), some("_mixed", _long(_cut(F.col("_mixed"), PIECE_URL))).otherwise(nothing))
    out = out.withColumn("_cut", F.filter(F.transform(cut, named), lambda c: c["enc"].isNotNull()))
    words = F.regexp_extract_all(F.regexp_replace("_clear", RUN, " "), F.lit("[A-Za-z]{2,}"), F.lit(0))
    out = out.withColumn("_words", some("_cut", words).otherwise(F.array().cast("array<string>")))
    out = out.withColumn("_spelt", F.transform("_cut", spelt))
    return out.withColumn("candidates", F.when(F.size("_spelt") > 0, F.transform("_spelt", rated)).otherwise(F.array().cast(CANDIDATE)))


def step_up(groups: dict[int, tuple[list[int], list[int], int]], fdr: float, every: int) -> dict[int, float]:
    """The score that each group is cut at, where it reports anything.

    groups: by group, how many candidates and how many decoys reach each of CUTS, and the number of decoys; every: how
    many candidates there are. A cut's
    p-value is the share of decoys that reach it, the cut itself counted as one of them. The highest level is taken at
    which all candidates times the level is at most `fdr` of what is reported at that level."""
    p = {g: [(1 + d) / (1 + n) for d in decoys] for g, (_, decoys, n) in groups.items()}
    best: dict[int, float] = {}
    for level in sorted({x for ps in p.values() for x in ps}, reverse=True):
        taken = {g: next(i for i, x in enumerate(ps) if x <= level) for g, ps in p.items() if min(ps) <= level}
        reported = sum(groups[g][0][i] for g, i in taken.items())
        if reported and every * level <= fdr * reported:
            best = {g: CUTS[i] for g, i in taken.items()}
            break
    return best


def group_cuts(scanned: DataFrame, fdr: float) -> list[float]:
    """The cut of each group; 2 where none of its strings may be reported. Reads counts, one row for each group at most."""
    each = scanned.select(F.explode("candidates").alias("c")).select("c.*")
    reach = [F.count(F.when(F.col("score") >= t, 1)).alias(f"t{i}") for i, t in enumerate(CUTS)]
    at_least = lambda t: lambda x: x >= t
    false = [F.sum(F.size(F.filter("decoys", at_least(t)))).alias(f"d{i}") for i, t in enumerate(CUTS)]
    rows = each.groupBy("grp").agg(*reach, *false, F.sum(F.size("decoys")).alias("n"), F.count(F.lit(1)).alias("every")).collect()
    groups = {r.grp: ([r[f"t{i}"] for i in range(len(CUTS))], [r[f"d{i}"] for i in range(len(CUTS))], r.n) for r in rows}
    cuts = [2.0] * (len(ALPHABETS) * BANDS)
    for g, cut in step_up(groups, fdr, sum(r.every for r in rows)).items():
        cuts[g] = cut
    return cuts


def with_secrets(docs: DataFrame, text: str = "text", fdr: float = 0.05) -> DataFrame:
    """Two struct columns: `row`, the columns of docs, and `found`: base (pattern spans) and secrets (base and random
    spans), each sorted by start, then kind. Columns of docs may have any names.

    Spans are in code points, end exclusive. A null text is empty and has none; ids are not read. Rows never move between
    tasks and repeated rows count as often as they come. The scan is written once, for the cuts depend on all rows; an
    empty table gives an empty result.
    """
    own = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs[text].alias("_t"))
    t = text_or_empty("_t")
    scanned = with_candidates(own.select("row", t.alias("_t")).withColumn("base", base_spans(F.col("_t"))))
    stored = Table(scanned.select("row", "base", "candidates"), "secrets").df
    cuts = F.array(*map(F.lit, group_cuts(stored, fdr)))
    extra = F.transform(
        F.filter(F.col("candidates"), lambda c: c["score"] >= F.get(cuts, c["grp"])),
        lambda c: F.struct(c["start"].alias("start"), c["kind"].alias("kind"), c["end"].alias("end")),
    )
    secrets = F.array_sort(F.concat("base", joined(F.array_sort(extra))))
    return stored.select("row", F.struct(F.col("base").alias("base"), secrets.alias("secrets")).alias("found"))


def listed(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def secret_rows(docs: DataFrame) -> DataFrame:
    """doc_id, counts by kind, digest of the base spans and the list of all spans, for each row of docs; a null doc_id
    stays null."""
    base, secrets = F.col("found.base"), F.col("found.secrets")
    of = lambda kind: F.size(F.filter(base, lambda s: s["kind"] == kind)).cast("long")
    return with_secrets(docs.select("doc_id", "text")).select(
        "row.doc_id",
        of(0).alias("n_assign"),
        of(1).alias("n_access"),
        of(2).alias("n_hex"),
        F.sha2(listed(base).cast("binary"), 256).alias("base_sha256"),
        listed(secrets).alias("spans"),
        (F.size(secrets) - F.size(base)).cast("long").alias("n_random"),
    )


def redacted(text: Column, spans: Column, mask: str = "[SECRET]") -> Column:
    """The text with each maximal run of overlapping spans replaced by the mask."""
    return bound(joined(spans), lambda j: replaced(text, j, lambda s: F.lit(mask)))


def redact_documents(docs: DataFrame) -> DataFrame:
    """Documents with their secrets masked, in the columns of docs, whatever their names; n_chars follows the text where
    present. Null texts stay null, empty ones empty, repeated rows are masked alike."""
    out = with_secrets(docs).select("row", redacted(F.col("row.text"), F.col("found.secrets")).alias("_clean"))
    cells = []
    for field in docs.schema.fields:
        cell = F.col("row").getField(field.name)
        if field.name == "text":
            cell = F.col("_clean")
        elif field.name == "n_chars":
            cell = F.length("_clean").cast(field.dataType)
        cells.append(cell.alias(field.name))
    return out.select(*cells)
