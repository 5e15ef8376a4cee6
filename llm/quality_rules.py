"""Quality rules by distribution divergence, in DataFrame functions only.

Counts of words, symbols, repeated lines and repeated three-word windows give the base verdict.
The method then compares two histograms of each document with references of several languages by
Jensen-Shannon distance (square root of the divergence in bits, 0 to 1): character classes, and
common words with everything else as one bin. The nearest reference counts. Too short a document
isn't judged by a histogram (minimum-length guards), nor is one whose letters are mostly outside
the Latin script, for which there is no reference. Prose in a Latin-script language that isn't in
COMMON_WORDS is judged against those that are, so it may fail: add its reference first.

Defined cases: null text counts as empty, and an empty document fails for having fewer than 50
words; ties between references are the same distance; duplicate rows get equal results; no row is
dropped by `with_quality`; names of other columns never matter, since the document's are prefixed.
Windows are compared by 64-bit hashes of their words within one document; a very long text is sorted
by the task that holds it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .spark_util import documents, keyed

#: Shares of character classes in edited prose, by language: lower case, upper case,
#: white space, sentence punctuation, other ASCII signs, other letters. Digits are left out: a few
#: numbers in a short clean text say nothing against it.
CLASS_SHARES = {
    "en": (0.785, 0.025, 0.164, 0.024, 0.001, 0.001),
    "fr": (0.710, 0.025, 0.164, 0.026, 0.001, 0.074),
    "es": (0.727, 0.025, 0.164, 0.025, 0.001, 0.058),
    "de": (0.753, 0.045, 0.146, 0.024, 0.001, 0.031),
    "it": (0.785, 0.022, 0.158, 0.026, 0.001, 0.008),
    "pt": (0.745, 0.025, 0.164, 0.025, 0.001, 0.040),
    "nl": (0.790, 0.025, 0.158, 0.024, 0.001, 0.002),
    "pl": (0.745, 0.025, 0.145, 0.026, 0.001, 0.058),
}
#: The most frequent words of each language, by falling frequency.
COMMON_WORDS = {
    "en": "the of and to a in is that it for was on with as by be this are at from or an not have",
    "fr": "de la le et les des en un du que une pour est par qui dans sur pas au avec ne ce il plus",
    "es": "de la que el en y los se las del con un por no una su para es al lo como más o pero",
    "de": "der die und in den von zu das mit sich des auf für nicht ist im dem ein eine als auch es an werden",
    "it": "di e il la che in un a per è non una sono si le con i da del al dei nel come più",
    "pt": "de a o que e do da em um para com não uma os no se na por mais as dos como ao foi",
    "nl": "de en van het een in is dat op te zijn met voor niet aan er om ook als bij door naar uit wordt",
    "pl": "w i na z do się nie to że jest o a jak po co od za ale tak przez dla oraz tym był",
}
#: Share of running words that the list covers in prose, and how a word's share falls with its rank.
COVERAGE, RANK_POWER = 0.38, 0.85
#: Documents farther than these from every reference fail.
MAX_CLASS_DISTANCE, MAX_WORD_DISTANCE = 0.30, 0.43
#: So do those whose two distances, both moderate, together exceed this.
MAX_BOTH = 0.53
#: Documents with fewer characters or words aren't judged by the histogram.
MIN_CHARS, MIN_WORDS = 200, 50
#: Without a reference for its script, a document isn't judged.
MAX_OTHER_LETTERS = 0.4

_SPACE = r"[\x20\x09-\x0D]"
_MARKS = [chr(0x4E00 + i) for i in range(len(next(iter(COMMON_WORDS.values())).split()))]


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once for each row, however often and in whatever lambda body uses it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _repeat_words(words: Column) -> Column:
    """Words inside three-word windows that occur twice or more."""

    def covered(starts: Column) -> Column:
        return F.aggregate(F.transform(starts, lambda s, j: F.least(F.lit(3), F.coalesce(F.get(starts, j + 1), s + 3) - s)), F.lit(0), lambda a, x: a + x)

    def marked(windows: Column) -> Column:
        twice = let(F.sort_array(F.transform(windows, lambda t, i: F.struct(t.alias("t"), i.alias("i")))), lambda s: F.transform(F.filter(s, lambda x, j: (F.when(j > 0, F.get(s, j - 1)["t"]) == x["t"]).eqNullSafe(True) | (F.get(s, j + 1)["t"] == x["t"]).eqNullSafe(True)), lambda x: x["i"]))
        return F.when(F.size(F.array_distinct(windows)) == F.size(windows), F.lit(0)).otherwise(let(F.sort_array(twice), covered))

    def windows_of(hashes: Column) -> Column:
        return let(F.transform(F.slice(hashes, F.lit(1), F.size(hashes) - 2), lambda h, i: F.xxhash64(h, F.get(hashes, i + 1), F.get(hashes, i + 2))), marked)

    return F.when(F.size(words) < 3, F.lit(0)).otherwise(let(F.transform(words, lambda w: F.xxhash64(w)), windows_of)).cast("long")


def _distance(counts: Column, total: Column, shares: list[float]) -> Column:
    """Jensen-Shannon distance of counts / total from the shares."""

    def term(count: Column, q: Column) -> Column:
        def halves(p: Column) -> Column:
            m = (p + q) / 2
            return (F.when(p > 0, p * F.log2(p / m)).otherwise(0.0) + F.when(q > 0, q * F.log2(q / m)).otherwise(0.0)) / 2

        return let(count / total, halves)

    divergence = F.aggregate(F.zip_with(counts, F.array(*[F.lit(float(x)) for x in shares]), term), F.lit(0.0), lambda a, x: a + x)
    return F.sqrt(F.greatest(divergence, F.lit(0.0)))


def _class_distance(shape: Column) -> Column:
    total = (shape["n_chars"] - shape["digit"]).cast("double")
    counts = F.array(*[shape[k].cast("double") for k in ("lower", "upper", "space", "punct", "sign", "letter")])
    nearest = let(counts, lambda c: F.array_min(F.array(*[_distance(c, total, list(v)) for v in CLASS_SHARES.values()])))
    return F.when((shape["n_chars"] - shape["digit"] >= MIN_CHARS) & (shape["letter"] <= MAX_OTHER_LETTERS * shape["n_chars"]), nearest)


def _word_distance(words: Column, shape: Column) -> Column:
    every = sorted({w for listed in COMMON_WORDS.values() for w in listed.split()})

    def one(language: str, known: Column) -> Column:
        listed = COMMON_WORDS[language].split()
        weight = [(r + 1) ** -RANK_POWER for r in range(len(listed))]
        shares = [COVERAGE * w / sum(weight) for w in weight] + [1 - COVERAGE]
        found = F.filter(known, lambda w: w.isin(listed))
        code = F.lit(None).cast("string")
        marks = F.array_join(F.transform(found, lambda w: F.coalesce(*[F.when(w == x, F.lit(k)) for x, k in zip(listed, _MARKS, strict=True)], code)), "")

        def distance(m: Column) -> Column:
            each = [F.length(m) - F.length(F.replace(m, F.lit(k), F.lit(""))) for k in _MARKS]
            counts = F.array(*[x.cast("double") for x in each], (F.size(words) - F.length(m)).cast("double"))
            return _distance(counts, F.size(words).cast("double"), shares)

        return let(marks, distance)

    judged = (F.size(words) >= MIN_WORDS) & (shape["letter"] <= MAX_OTHER_LETTERS * shape["n_chars"])
    return F.when(judged, let(F.filter(words, lambda w: w.isin(every)), lambda known: F.array_min(F.array(*[one(k, known) for k in COMMON_WORDS]))))


def _shape(text: Column) -> Column:
    """Character classes, each counted on what the classes before it have left of the text."""
    steps = [("lower", "[a-z]+"), ("space", _SPACE + "+"), ("upper", "[A-Z]+"), ("digit", "[0-9]+"), ("punct", r"[.,;:!?'\"()\-]+"), ("symbol", r"[#*$%&|<>]+"), ("plain", r"[\x00-\x7F]+")]

    def step(k: int, left: Column, counted: list[Column]) -> Column:
        if k == len(steps):
            named = dict(zip([s[0] for s in steps], counted, strict=True))
            columns = {"n_chars": F.length(text), **{n: named[n] for n in ("lower", "space", "upper", "digit", "punct", "symbol")}, "sign": named["symbol"] + named["plain"], "letter": F.length(left)}
            return F.struct(*[v.cast("long").alias(n) for n, v in columns.items()])
        return let(F.regexp_replace(left, steps[k][1], ""), lambda rest: step(k + 1, rest, [*counted, F.length(left) - F.length(rest)]))

    return step(0, text, [])


def quality(text: Column) -> Column:
    """A struct of all counts, distances and verdicts of one text."""
    lines = lambda t: F.filter(F.split(t, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))

    def of_text(t: Column) -> Column:
        trimmed = F.btrim(t, F.lit(" \t\n\x0b\f\r"))
        words = F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, _SPACE + "+"))
        return let(words, lambda w: let(_shape(t), lambda s: of_words(t, w, s)))

    def of_words(t: Column, w: Column, s: Column) -> Column:
        plain = lambda w: F.lower(F.btrim(w, F.lit(".,;:!?'\"()|")))
        duplicate = let(lines(t), lambda x: F.size(x) - F.size(F.array_distinct(x)))
        counts = F.struct(
            F.size(w).cast("long").alias("n_words"),
            (s["n_chars"] - s["space"]).alias("word_chars"),
            s["symbol"].alias("n_symbols"),
            duplicate.cast("long").alias("n_dup_lines"),
            _repeat_words(w).alias("n_repeat_words"),
            _class_distance(s).alias("class_distance"),
            let(F.transform(w, plain), lambda p: _word_distance(p, s)).alias("word_distance"),
        )
        return let(counts, verdict)

    def verdict(c: Column) -> Column:
        failed = (c["n_words"] < 50) | (100 * c["n_repeat_words"] > 50 * c["n_words"])
        far = (F.coalesce(c["class_distance"], F.lit(0.0)) > MAX_CLASS_DISTANCE) | (F.coalesce(c["word_distance"], F.lit(0.0)) > MAX_WORD_DISTANCE) | (F.coalesce(c["class_distance"] + c["word_distance"], F.lit(0.0)) > MAX_BOTH)
        names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
        return F.struct(*[c[n].alias(n) for n in names], failed.alias("base_failed"), (~failed & ~far).alias("kept"), c["class_distance"].alias("class_distance"), c["word_distance"].alias("word_distance"))

    return let(F.coalesce(text, F.lit("")), of_text)


def with_quality(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and everything `quality` measures, one row for each row of docs."""
    return keyed(docs, id_col, text_col).select("doc_id", quality(F.col("text")).alias("q")).select("doc_id", "q.*")


def keep_good(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs, all columns, without the rows that the rules reject."""
    return docs.where(quality(F.col(text_col))["kept"])


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The distances are rounded; -1 stands where a histogram isn't judged."""
    rounded = lambda c: F.round(F.coalesce(c, F.lit(-1.0)), 6)
    out = with_quality(documents(spark, sf_dir))
    return out.withColumns({c: rounded(F.col(c)) for c in ("class_distance", "word_distance")})


def _sql() -> str:
    """DuckDB SQL for the same rows."""
    distance = "sqrt(greatest(list_sum(list_transform(list_zip({counts}, {shares}), lambda z: (CASE WHEN z[1] > 0 THEN z[1] / {total} * log2(z[1] / {total} / ((z[1] / {total} + z[2]) / 2)) ELSE 0 END + CASE WHEN z[2] > 0 THEN z[2] * log2(z[2] / ((z[1] / {total} + z[2]) / 2)) ELSE 0 END) / 2)), 0))"
    class_distances, word_distances = [], []
    for language, shares in CLASS_SHARES.items():
        class_distances.append(distance.format(counts="classes", shares=[float(x) for x in shares], total="(n_chars - digit)"))
        listed = COMMON_WORDS[language].split()
        weight = [(r + 1) ** -RANK_POWER for r in range(len(listed))]
        each = [COVERAGE * w / sum(weight) for w in weight] + [1 - COVERAGE]
        counts = f"list_append(list_transform({listed}, lambda k: len(list_filter(p, lambda x: x = k))::DOUBLE), len(list_filter(p, lambda x: NOT list_contains({listed}, x)))::DOUBLE)"
        word_distances.append(distance.format(counts=counts, shares=each, total="n_words"))
    without = lambda pattern: f"(length(t) - length(regexp_replace(t, '{pattern}', '', 'g')))::DOUBLE"
    return rf"""
WITH texts AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
parts AS (SELECT doc_id, t, list_filter(regexp_split_to_array(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM texts),
windows AS (SELECT *, CASE WHEN len(w) < 3 THEN [] ELSE list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) END AS tri FROM parts),
starts AS (SELECT doc_id, x, i FROM (SELECT doc_id, unnest(tri) AS x, unnest(range(1, len(tri) + 1)) AS i FROM windows)),
inside AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM (SELECT doc_id, i FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, x) AS c FROM starts) WHERE c > 1), (VALUES (0), (1), (2)) v(k) GROUP BY doc_id),
counted AS (
  SELECT doc_id, w, length(t) AS n_chars, len(w)::BIGINT AS n_words, list_sum(list_transform(w, lambda x: length(x)))::BIGINT AS word_chars, {without("[#*$%&|<>]")}::BIGINT AS n_symbols,
    (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, {without("[a-z]")} AS lo, {without("[A-Z]")} AS up, {without("[0-9]")} AS digit, {without(r"[\x20\x09-\x0D]")} AS sp,
    {without("[.,;:!?''\"()-]")} AS pu, {without(r"[^\x00-\x7F]")} AS letter, list_transform(w, lambda x: lower(trim(x, '.,;:!?''\"()|'))) AS p
  FROM windows),
shaped AS (SELECT *, coalesce(n, 0)::BIGINT AS n_repeat_words, [lo, up, sp, pu, n_chars - letter - lo - up - digit - sp - pu, letter] AS classes FROM counted LEFT JOIN inside USING (doc_id)),
far AS (
  SELECT *, CASE WHEN n_chars - digit >= {MIN_CHARS} AND letter <= {MAX_OTHER_LETTERS} * n_chars THEN least({", ".join(class_distances)}) END AS cd,
    CASE WHEN n_words >= {MIN_WORDS} AND letter <= {MAX_OTHER_LETTERS} * n_chars THEN least({", ".join(word_distances)}) END AS wd,
    n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed
  FROM shaped)
SELECT doc_id, n_words, coalesce(word_chars, 0) AS word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND NOT (coalesce(cd, 0) > {MAX_CLASS_DISTANCE} OR coalesce(wd, 0) > {MAX_WORD_DISTANCE} OR coalesce(cd + wd, 0) > {MAX_BOTH}) AS kept,
  round(coalesce(cd, -1.0), 6) AS class_distance, round(coalesce(wd, -1.0), 6) AS word_distance
FROM far"""


OP6_SQL = _sql()
