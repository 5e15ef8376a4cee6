"""PII by weak supervision, in DataFrame functions only.

Candidate spans come from strict patterns (e-mail, IPv4, payment card, international phone) and
from looser ones (obfuscated e-mail, IPv6, national phone, card numbers with a wrong check digit,
long secrets). Five labelers vote on each: pattern with validation, gazetteer, context words,
boundaries, shape. The votes of the whole corpus, counted by kind and pattern of votes (at most
5 * 3^5 rows, whatever the corpus), feed expectation-maximisation, which estimates each labeler's
reliability and each pattern's probability; a logistic span classifier is then fitted to those
soft labels and scores every candidate as a DataFrame expression. Strictly valid spans always
stay; the classifier only adds.

Defined cases: null and empty texts have no spans; positions are in code points, ends exclusive;
repeated rows get equal spans; very long texts are searched whole, and their cost grows faster than the
number of matches in one text (2,000 addresses and keys about 3 s, 8,000 over 40 s); a corpus without candidates fits the prior and adds nothing; the
names of other columns don't matter.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .quality_rules import let
from .spark_util import documents, keyed, stage

KINDS = ("email", "ip", "card", "phone", "secret")
#: The strict patterns, with possessive repeats and start conditions that keep matching linear and change no match.
STRICT = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: What a text must contain for a pattern to be tried.
GATES = {"email": "@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){12}", "phone": r"\+[0-9]"}
LOOSE = [
    ("email", r"[A-Za-z0-9._%+-]++ ?[\[(]at[\])] ?[A-Za-z0-9-]++(?: ?[\[(]dot[\])] ?[A-Za-z]++)++", r"[\[(]at[\])]"),
    ("ip", r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])", r"[0-9A-Fa-f]:[0-9A-Fa-f]{1,4}:"),
    ("phone", r"(?<![0-9+.-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[.-][0-9]{4}(?![0-9])", r"[0-9][.-][0-9]{4}"),
    ("secret", r"(?<![A-Za-z0-9_-])[A-Za-z0-9_-]{24,}+", r"[A-Za-z0-9_-]{24}"),
]
#: Gazetteers and context words.
GAZETTEER = {
    "email": r"(?i)[.\x20](com|org|net|edu|gov|info|io|eu|de|fr|es|it|uk|us|ch|at|nl|jp|cn|in|br|ru)$",
    "ip": r"^(?!0+\.|255\.|22[4-9]\.|23[0-9]\.|2[45][0-9]\.)",
    "card": r"^(4|5[1-5]|2[2-7]|3[4-7]|6011|62|64|65)",
    "phone": r"^(\+(1|7|2[0-9]|3[0-9]|4[0-9]|5[1-8]|6[0-6]|8[1-6]|9[0-58])|\(?[2-9][0-9]{2})",
    "secret": r"^(?=.*[0-9])(?=.*[A-Za-z])",
}
CONTEXT = {
    "email": r"(?i)(mail|contact|write to|from:|to:|correo|kontakt)",
    "ip": r"(?i)\b(ip|host|address|server|adresse|client)\b",
    "card": r"(?i)(card|visa|master|credit|debit|carte|karte|tarjeta|payment)",
    "phone": r"(?i)(phone|tel|call|fax|mobile|mobil|whatsapp|ruf)",
    "secret": r"(?i)(token|secret|passw|api.?key|access.?key|bearer|credential)",
}
AGAINST = r"(?i)(isbn|issn|version|page|chapter|serial|order no|invoice|doi|commit|sha-?[0-9]+|md5)\W*$"
LABELERS = ("pattern", "gazetteer", "context", "boundary", "shape")
#: Characters of context before a span; classifier probability from which a span is added.
CONTEXT_CHARS, THRESHOLD = 24, 0.5
#: Code points of a piece of a long text; matches in a block of running sums; a column no table has.
CHUNK, BLOCK, FOUND = 4096, 256, "__pii_found"


def _digits(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    doubled = lambda d, i: F.when(i % 2 == 0, d).otherwise(2 * d - F.when(d > 4, 9).otherwise(0))
    figures = F.transform(F.split(F.reverse(digits), ""), lambda x, i: doubled(x.cast("int"), i))
    return F.aggregate(F.filter(figures, lambda x: x.isNotNull()), F.lit(0), lambda a, x: a + x) % 10 == 0


def _valid(kind: str, match: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(match, r"\."), lambda p: p.rlike("^0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})$"))
    if kind == "card":
        return let(_digits(match), lambda d: F.length(d).between(13, 19) & F.when(F.length(d).between(13, 19), _luhn(d)).otherwise(False))
    if kind == "phone":
        return F.length(_digits(match)).between(9, 15)
    return F.lit(True)


def chunked(text: Column) -> Column:
    """The text in pieces of CHUNK code points, so that reading a few characters anywhere costs one piece and not all that lies before."""
    return F.when(F.length(text) <= CHUNK, F.array(text)).otherwise(F.regexp_extract_all(text, F.lit(f"(?s).{{1,{CHUNK}}}"), F.lit(0)))


def _piece(chunks: Column, start: Column, end: Column) -> Column:
    """Code points start to end (exclusive)."""
    first = F.floor(start / CHUNK).cast("int")
    near = F.slice(chunks, first + 1, F.floor(end / CHUNK).cast("int") - first + 1)
    return F.substring(F.array_join(near, ""), start - first * CHUNK + 1, end - start)


def _matches(text: Column, pattern: str, gate: str) -> Column:
    """start, end, match of each match, leftmost first: the lengths of what lies between matches, added up, give positions."""
    kind = "array<struct<start:int,end:int,match:string>>"

    def located(found: Column, between: Column) -> Column:
        def ends(steps: Column) -> Column:
            def at(sums: Column, i: Column) -> Column:
                """The end of match i: whole blocks before its own, then the block's matches up to it."""
                k = F.floor(i / BLOCK).cast("int")
                own = F.aggregate(F.slice(steps, k * BLOCK + 1, i - k * BLOCK + 1), F.lit(0), lambda a, x: a + x)
                return own + F.aggregate(F.slice(sums, F.lit(1), k), F.lit(0), lambda a, x: a + x)

            blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(steps) - 1) / BLOCK).cast("int")), lambda k: F.aggregate(F.slice(steps, k * BLOCK + 1, F.lit(BLOCK)), F.lit(0), lambda a, x: a + x))
            return let(blocks, lambda sums: F.transform(steps, lambda _, i: at(sums, i)))

        steps = F.zip_with(F.slice(between, F.lit(1), F.size(found)), found, lambda g, m: F.length(g) + F.length(m))
        return F.zip_with(let(steps, ends), found, lambda e, m: F.struct((e - F.length(m)).alias("start"), e.alias("end"), m.alias("match")))

    found = let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda f: F.when(F.size(f) > 0, let(F.split(text, pattern, -1), lambda b: located(f, b))).otherwise(F.array().cast(kind)))
    return F.when(text.rlike(gate), found).otherwise(F.array().cast(kind))


def _vote(positive: Column, negative: Column) -> Column:
    return F.when(positive, F.lit(1)).when(negative, F.lit(-1)).otherwise(F.lit(0))


def _candidate(chunks: Column, kind: str, x: Column, valid: Column, strict: bool) -> Column:
    match = x["match"]
    before = _piece(chunks, F.greatest(x["start"] - CONTEXT_CHARS, F.lit(0)), x["start"])
    sides = F.concat(_piece(chunks, F.greatest(x["start"] - 1, F.lit(0)), x["start"]), F.lit(" "), _piece(chunks, x["end"], x["end"] + 1))
    shape = {
        "email": F.length(match) >= 6,
        "ip": ~match.rlike(r"(^|\.)0[0-9]"),
        "card": match.rlike(r"^([0-9]+|[0-9]{4}([ -][0-9]{4}){2,3}([ -][0-9]{1,4})?|[0-9]{4}[ -][0-9]{6}[ -][0-9]{5})$"),
        "phone": F.length(_digits(match)).between(9, 15) | match.rlike(r"^\(?[0-9]{3}\)?[ .-]*[0-9]{3}[.-][0-9]{4}$"),
        "secret": (F.length(_digits(match)) * 8 >= F.length(match)) & (F.length(_digits(match)) * 20 <= 19 * F.length(match)),
    }[kind]
    known = F.regexp_replace(match, r"[\])]?$", "") if kind == "email" else _digits(match) if kind == "card" else match
    listed = known.rlike(GAZETTEER[kind])
    votes = [
        (F.when(valid, F.lit(1)).otherwise(F.lit(-1))) if strict else F.lit(0),
        _vote(listed, ~listed),
        _vote(before.rlike(CONTEXT[kind]), before.rlike(AGAINST)),
        _vote(~sides.rlike("[A-Za-z0-9]"), F.lit(True)),
        _vote(shape, ~shape),
    ]
    return F.struct(F.lit(KINDS.index(kind)).alias("kind"), x["start"].alias("start"), x["end"].alias("end"), valid.alias("base"), F.array(*votes).alias("votes"))


def _judged(text: Column, chunks: Column, kind: str, pattern: str, gate: str, strict: bool) -> Column:
    """The candidates of one pattern."""
    valid = (lambda x: _valid(kind, x["match"])) if strict else (lambda x: F.lit(False))
    return F.transform(_matches(text, pattern, gate), lambda x: let(valid(x), lambda v: _candidate(chunks, kind, x, v, strict)))


def _apart(loose: Column, base: Column) -> Column:
    """The loose candidates that overlap no base span, by two sweeps over both in order of place: one meets the base spans that begin no later, one the others."""

    def sweep(kept: Column, forward: bool) -> Column:
        place = (lambda x: x["start"]) if forward else (lambda x: -x["start"])
        mark = lambda rank: lambda x: F.struct(place(x).alias("place"), F.lit(rank).alias("rank"), x.alias("c"))
        both = F.sort_array(F.concat(F.transform(base, mark(0)), F.transform(kept, mark(1))))
        begin = F.struct(F.lit(-(1 << 30)).alias("reach"), F.slice(kept, F.lit(1), F.lit(0)).alias("out"))

        def put(acc: Column, x: Column) -> Column:
            near = F.when(x["rank"] == 0, F.greatest(acc["reach"], x["c"]["end"]) if forward else -x["c"]["start"]).otherwise(acc["reach"])
            meets = acc["reach"] > x["c"]["start"] if forward else -acc["reach"] < x["c"]["end"]
            return F.struct(near.alias("reach"), F.when((x["rank"] == 0) | meets, acc["out"]).otherwise(F.concat(acc["out"], F.array(x["c"]))).alias("out"))

        return F.aggregate(both, begin, put, lambda acc: acc["out"])

    return F.when((F.size(loose) == 0) | (F.size(base) == 0), loose).otherwise(let(sweep(loose, True), lambda k: sweep(k, False)))


def candidates(text: Column) -> Column:
    """Array of kind, start, end, base (strictly valid), votes. Looser spans never overlap a strictly valid one, nor an earlier looser one of their kind."""

    def of(t: Column, chunks: Column) -> Column:
        strict = F.concat(*[_judged(t, chunks, k, STRICT[k], GATES[k], True) for k in STRICT])
        loose = F.concat(*[_judged(t, chunks, k, pattern, gate, False) for k, pattern, gate in LOOSE])

        def merged(s: Column, rest: Column) -> Column:
            base = F.filter(s, lambda x: x["base"])
            plausible = F.filter(s, lambda x: ~x["base"] & (x["kind"] == KINDS.index("card")) & (x["end"] - x["start"]).between(13, 37))
            return let(base, lambda b: let(F.concat(plausible, rest), lambda c: F.concat(b, _apart(c, b))))

        return let(strict, lambda s: let(loose, lambda r: merged(s, r)))

    return let(F.coalesce(text, F.lit("")), lambda t: let(chunked(t), lambda chunks: of(t, chunks)))


def fit(patterns: list[tuple[int, tuple[int, ...], int]], rounds: int = 40) -> dict:
    """EM over (kind, votes, count) rows, then a logistic fit to its soft labels. Pure arithmetic over a table of bounded size.

    Returns reliabilities (per labeler: P(+), P(-) given a true and given a false span), prior, and the classifier's weights.
    """
    start = {"pattern": (0.9, 0.02, 0.1, 0.6), "gazetteer": (0.8, 0.1, 0.3, 0.6), "context": (0.4, 0.02, 0.1, 0.3), "boundary": (0.9, 0.1, 0.5, 0.5), "shape": (0.9, 0.1, 0.4, 0.6)}
    table = [list(start[k]) for k in LABELERS]
    prior = 0.5
    rows = sorted(patterns)
    total = sum(n for _, _, n in rows)
    soft: list[float] = []
    for _ in range(rounds if rows else 0):
        soft = []
        for _, votes, _ in rows:
            yes, no = math.log(prior), math.log(1 - prior)
            for v, (tp, tn, fp, fn) in zip(votes, table, strict=True):
                yes += math.log({1: tp, -1: tn, 0: max(1e-3, 1 - tp - tn)}[v])
                no += math.log({1: fp, -1: fn, 0: max(1e-3, 1 - fp - fn)}[v])
            soft.append(1 / (1 + math.exp(min(700, no - yes))))
        weight = [s * n for s, (_, _, n) in zip(soft, rows, strict=True)]
        true, false = sum(weight), total - sum(weight)
        prior = min(0.95, max(0.05, true / total))
        for i, seed in enumerate(start.values()):  # pseudo-counts of 20 keep the labelers' meaning
            for j, (vote, of_true) in enumerate(((1, True), (-1, True), (1, False), (-1, False))):
                mass = sum((w if of_true else n - w) for w, (_, votes, n) in zip(weight, rows, strict=True) if votes[i] == vote)
                table[i][j] = min(0.98, max(0.005, (mass + 20 * seed[j]) / ((true if of_true else false) + 20)))
    features = lambda kind, votes: [1.0, *[float(v == 1) for v in votes], *[float(v == -1) for v in votes], *[float(kind == k) for k in range(len(KINDS))]]
    weights = [-1.0] + [0.0] * (2 * len(LABELERS) + len(KINDS))
    data = [(features(k, v), s, math.log1p(n)) for (k, v, n), s in zip(rows, soft, strict=True)]
    mass = sum(n for _, _, n in data) or 1.0
    for _ in range(600):
        slope = [0.002 * w for w in weights]
        for x, y, n in data:
            p = 1 / (1 + math.exp(-max(-30.0, min(30.0, sum(a * b for a, b in zip(weights, x, strict=True))))))
            for i, v in enumerate(x):
                if v:
                    slope[i] += n / mass * (p - y) * v
        weights = [w - 2.0 * g for w, g in zip(weights, slope, strict=True)]
    return {"prior": prior, "reliability": dict(zip(LABELERS, map(tuple, table), strict=True)), "weights": weights}


def counted_votes(found: DataFrame) -> list[tuple[int, tuple[int, ...], int]]:
    """Counts by kind and votes of a column `found` of candidates: at most 5 * 3^5 rows reach the driver."""
    spans = found.select(F.explode("found").alias("c")).groupBy("c.kind", "c.votes").agg(F.count(F.lit(1)).alias("n"))
    return [(r["kind"], tuple(r["votes"]), r["n"]) for r in spans.collect()]


def accepted(found: Column, weights: list[float]) -> Column:
    """The candidates that are strictly valid or that the classifier accepts, ordered by kind, then place."""

    def good(c: Column) -> Column:
        n = len(LABELERS)
        terms = [F.when(c["votes"][i] == 1, weights[1 + i]).when(c["votes"][i] == -1, weights[1 + n + i]).otherwise(0.0) for i in range(n)]
        kind = F.get(F.array(*[F.lit(float(w)) for w in weights[1 + 2 * n :]]), c["kind"])
        supported = (c["votes"][0] >= 0) | (c["votes"][2] == 1)  # what failed its validation needs context words too
        return c["base"] | (supported & (sum(terms, F.lit(float(weights[0])) + kind) >= math.log(THRESHOLD / (1 - THRESHOLD))))

    return F.sort_array(F.filter(found, good))


def detect(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and spans: kind (index in KINDS), start, end, base, votes."""
    found = stage(keyed(docs, id_col, text_col).select("doc_id", candidates(F.col("text")).alias("found")))
    model = fit(counted_votes(found))
    return found.select("doc_id", accepted(F.col("found"), model["weights"]).alias("spans"))


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs, all columns, with each span of the text replaced by its kind in brackets; overlapping spans become one."""
    held = stage(docs.withColumn(FOUND, candidates(F.col(text_col))))  # found once: the votes are counted and the texts cleaned from what is stored
    model = fit(counted_votes(held.select(F.col(FOUND).alias("found"))))
    label = lambda k: F.get(F.array(*[F.lit(f"[{x.upper()}]") for x in KINDS]), k)

    def joined(t: Column, chunks: Column, spans: Column) -> Column:
        """Spans in order of place; each one that begins before an earlier one's end only lengthens it."""
        begin = F.struct(F.lit(0).alias("at"), F.slice(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["start"].alias("from"), s["kind"].alias("kind"))), F.lit(1), F.lit(0)).alias("out"))

        def put(acc: Column, s: Column) -> Column:
            new = F.struct(s["start"].alias("start"), acc["at"].alias("from"), s["kind"].alias("kind"))
            return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(s["start"] >= acc["at"], F.concat(acc["out"], F.array(new))).otherwise(acc["out"]).alias("out"))

        def text_of(acc: Column) -> Column:
            parts = F.transform(acc["out"], lambda x: F.concat(_piece(chunks, x["from"], x["start"]), label(x["kind"])))
            return F.concat(F.array_join(parts, ""), _piece(chunks, acc["at"], F.length(t)))

        return let(F.aggregate(spans, begin, put), text_of)

    def clean(t: Column, found: Column) -> Column:
        ordered = F.sort_array(F.transform(accepted(found, model["weights"]), lambda s: F.struct(s["start"], s["end"], s["kind"])))
        return let(ordered, lambda o: F.when(F.size(o) > 0, let(chunked(t), lambda chunks: joined(t, chunks, o))))

    cleaned = F.when(F.size(F.col(FOUND)) > 0, clean(F.col(text_col), F.col(FOUND)))
    return held.withColumn(text_col, F.coalesce(cleaned, F.col(text_col))).select(*docs.columns)


def _listed(spans: Column) -> Column:
    name = lambda k: F.get(F.array(*[F.lit(x) for x in KINDS]), k)
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", name(s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = detect(documents(spark, sf_dir))
    base = F.filter("spans", lambda s: s["base"])
    count = lambda i: F.size(F.filter("spans", lambda s: s["base"] & (s["kind"] == i))).cast("long").alias(f"n_{KINDS[i]}")
    counts = [count(i) for i in range(4)]
    return found.select("doc_id", *counts, F.sha2(_listed(base), 256).alias("base_sha256"), _listed(F.col("spans")).alias("spans"))
