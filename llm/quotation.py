"""Chat formatting by quotation linking, in DataFrame functions only.

Messages quote others with lines that begin with '>' marks, one for each level. A passage is a run of
lines of one level without blank ones; its lines are joined, so rewrapping changes nothing, normalised
(case, punctuation and repeated white space go) and hashed. Single lines are hashed too, for quotes of a
part of a passage. Each quoted hash is looked up among the unquoted passages and lines of all messages,
where equal ones are represented by the earliest of the same conversation if it comes before the quoting
message, or else by the earliest of all other conversations. The original that most letters of a
message's outermost quotes come from is what it replies to. Threads follow these links to their roots,
and a conversation is ordered by thread, then depth, then turn, with the quotes taken out.

Links are looked up in a table with one row per hash and conversation, and in one with the two least
conversations of each hash, so a line that millions of messages share joins each quote with two rows
only. Roots are found by doubling pointers, whichever way links go; only a link that would close a
ring is cut. Texts are parsed once; lines and passages are stored for all that follows.

Defined cases: a null text has no lines and stays null; an empty one stays empty; passages and lines with
fewer than MIN_LETTERS letters or figures ("yes") identify an original in their own conversation only;
those with none identify nothing; a quote without an original links to nothing; a message without conv_id
or turn is no original and has no link; without any quote a message replies to the turn before it in form
only, that is, it has no link and is its own root; of originals with equally many quoted letters the
earliest (conv_id, turn) is taken; repeated rows of one turn count as one message for links and keep their
rows in the result. The work on a text grows in proportion to its length. Only the four named columns are
read, so others may have any name.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .quality_rules import let
from .spark_util import stage

MIN_LETTERS = 8
#: Turns in one block of an assembled conversation.
BLOCK_TURNS = 1000
_QUOTE = r"^[\x20\t]*(?:>[\x20\t]?)+"


def _normal(text: Column) -> Column:
    return F.trim(F.lower(F.regexp_replace(text, r"[^\p{L}\p{N}]+", " ")))


def parse(text: Column) -> Column:
    """Array of level (0: not quoted) and line (marks removed)."""

    def one(line: Column) -> Column:
        marks = F.regexp_extract(line, _QUOTE, 0)
        level = F.length(marks) - F.length(F.replace(marks, F.lit(">"), F.lit("")))
        return F.struct(level.alias("level"), F.substring(line, F.length(marks) + 1, F.length(line)).alias("line"))

    return F.transform(F.split(F.coalesce(text, F.lit("")), r"\r?\n"), one)


def passages(lines: Column) -> Column:
    """Array of level and normalised text of every run of lines of one level; blank lines end runs and count for nothing."""
    blank = lambda x: F.trim(x["line"]) == ""
    begins = F.filter(F.sequence(F.lit(0), F.size(lines) - 1), lambda i: (i == 0) | blank(F.get(lines, i)) | blank(F.get(lines, i - 1)) | (F.get(lines, i)["level"] != F.get(lines, i - 1)["level"]))

    def runs(at: Column) -> Column:
        def run(start: Column, j: Column) -> Column:
            size = F.coalesce(F.get(at, j + 1), F.size(lines)) - start
            body = F.array_join(F.transform(F.slice(lines, start + 1, size), lambda x: x["line"]), " ")
            return F.struct(F.get(lines, start)["level"].alias("level"), _normal(body).alias("words"))

        return F.transform(at, run)

    return let(begins, runs)


def marks(lines: Column) -> Column:
    """Array of level, key and letters of every passage and every line that has letters or figures."""
    singles = F.transform(lines, lambda x: F.struct(x["level"].alias("level"), _normal(x["line"]).alias("words")))
    both = F.concat(passages(lines), singles)
    keyed = F.transform(both, lambda x: F.struct(x["level"].alias("level"), F.xxhash64(x["words"]).alias("key"), F.length(F.replace(x["words"], F.lit(" "), F.lit(""))).alias("letters")))
    return F.array_distinct(F.filter(keyed, lambda x: x["letters"] > 0))


def _without_quotes(lines: Column) -> Column:
    """Unquoted lines joined again; lines that only introduce a quote ('On ... wrote:') go too."""
    own = F.filter(lines, lambda x, i: (x["level"] == 0) & ~(x["line"].rlike(r"(?i)^\s*(on\b.*wrote|.*\bschrieb|.*\ba écrit|.*\bescribió)\s*:\s*$") & (F.coalesce(F.get(lines, i + 1)["level"], F.lit(0)) > 0)))
    return F.trim(F.array_join(F.transform(own, lambda x: x["line"]), "\n"))


def parsed(messages: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """conv_id, turn, role, text, and p: clean text, number of quoted lines, deepest level, marks. Stored, so that texts are parsed once."""
    chosen = messages.select(F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), F.col(role_col).alias("role"), F.col(text_col).alias("text"))
    whole = let(
        parse(F.col("text")),
        lambda x: F.struct(
            _without_quotes(x).alias("clean"),
            F.size(F.filter(x, lambda y: y["level"] > 0)).cast("long").alias("n_quoted"),
            F.array_max(F.transform(x, lambda y: y["level"])).cast("long").alias("max_level"),
            marks(x).alias("marks"),
        ),
    )
    return stage(chosen.select("*", whole.alias("p")))


def link(texts: DataFrame) -> DataFrame:
    """conv_id, turn, reply_conv, reply_turn, n_linked (keys with an original): what each parsed message with identified quotes replies to."""
    lines = texts.where("conv_id is not null and turn is not null").select("conv_id", "turn", F.explode("p.marks").alias("x")).select("conv_id", "turn", "x.*")
    own = lines.where("level = 0").groupBy("key", "conv_id").agg(F.min("turn").alias("turn"), F.max("letters").alias("letters"))
    long = own.where(F.col("letters") >= MIN_LETTERS)
    two = long.withColumn("rank", F.row_number().over(Window.partitionBy("key").orderBy("conv_id"))).where("rank <= 2")  # whoever quotes, one of them is in another conversation
    nth = [F.min(F.when(F.col("rank") == i, F.struct("conv_id", "turn"))) for i in (1, 2)]
    anywhere = two.groupBy("key").agg(nth[0].alias("first"), nth[1].alias("second"))
    quoted = lines.where("level > 0").groupBy("conv_id", "turn", "key").agg(F.min("level").alias("level"), F.max("letters").alias("letters"))
    near = own.select(F.col("conv_id"), F.col("key"), F.col("turn").alias("near_turn"))
    found = quoted.join(near, ["conv_id", "key"], "left").join(anywhere, "key", "left")
    elsewhere = F.when(F.col("first.conv_id") != F.col("conv_id"), F.col("first")).otherwise(F.col("second"))
    place = F.when(F.col("near_turn") < F.col("turn"), F.struct("conv_id", F.col("near_turn").alias("turn"))).otherwise(elsewhere)
    votes = found.select("conv_id", "turn", "level", "letters", place.alias("place")).where("place is not null").groupBy("conv_id", "turn", "level", "place").agg(F.count(F.lit(1)).alias("n"), F.sum("letters").alias("letters"))
    best = votes.groupBy("conv_id", "turn").agg(F.min(F.struct("level", (-F.col("letters")).alias("less"), "place")).alias("best"), F.sum("n").alias("n_linked"))
    return best.select("conv_id", "turn", F.col("best.place.conv_id").alias("reply_conv"), F.col("best.place.turn").alias("reply_turn"), "n_linked")


def _follow(links: DataFrame) -> tuple[DataFrame, bool]:
    """conv_id, turn, root_conv, root_turn, depth by doubling pointers, and whether rings are left: then `root` is a message with a link for all that lead into one.

    The messages that are reached and have a link themselves only get fewer from round to round; once as many are left as before, each
    of them is reached from one of themselves, so they are exactly the messages on rings.
    """
    now = stage(links.select("conv_id", "turn", F.col("reply_conv").alias("root_conv"), F.col("reply_turn").alias("root_turn"), F.lit(1).cast("long").alias("depth")))
    before = -1
    while True:
        onward = now.select(F.col("conv_id").alias("root_conv"), F.col("turn").alias("root_turn"), F.col("root_conv").alias("next_conv"), F.col("root_turn").alias("next_turn"), F.col("depth").alias("more"))
        jumped = stage(now.join(onward, ["root_conv", "root_turn"], "left"))
        reached = jumped.where("more is not null").select("root_conv", "root_turn").distinct().count()
        if reached in (0, before):
            return now, reached > 0
        before = reached
        now = jumped.select("conv_id", "turn", F.coalesce("next_conv", "root_conv").alias("root_conv"), F.coalesce("next_turn", "root_turn").alias("root_turn"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth"))


def _least_of_rings(links: DataFrame, on_ring: DataFrame) -> DataFrame:
    """conv_id, turn of the least message of each ring, by doubling pointers that carry the least message passed."""
    ring = links.join(on_ring, ["conv_id", "turn"], "left_semi")
    now = stage(ring.select("conv_id", "turn", F.col("reply_conv").alias("far_conv"), F.col("reply_turn").alias("far_turn"), F.struct("conv_id", "turn").alias("least")))
    while True:
        onward = now.select(F.col("conv_id").alias("far_conv"), F.col("turn").alias("far_turn"), F.col("far_conv").alias("next_conv"), F.col("far_turn").alias("next_turn"), F.col("least").alias("other"))
        jumped = now.join(onward, ["far_conv", "far_turn"])
        now = stage(jumped.select("conv_id", "turn", F.col("next_conv").alias("far_conv"), F.col("next_turn").alias("far_turn"), F.least("least", "other").alias("least"), (F.col("other") < F.col("least")).alias("changed")))
        if now.where("changed").isEmpty():
            return now.where("least.conv_id = conv_id and least.turn = turn").select("conv_id", "turn")
        now = now.drop("changed")


def roots(links: DataFrame) -> DataFrame:
    """conv_id, turn, root_conv, root_turn, depth of every linked message. Links that form a ring are cut at its least message, which becomes a root; all others are kept."""
    found, rings = _follow(links)
    if not rings:
        return found
    heads = links.select(F.col("conv_id").alias("root_conv"), F.col("turn").alias("root_turn"))
    lost = stage(found.join(heads, ["root_conv", "root_turn"], "left_semi").select("conv_id", "turn", "root_conv", "root_turn"))
    cut = _least_of_rings(links, lost.select(F.col("root_conv").alias("conv_id"), F.col("root_turn").alias("turn")).distinct())
    again, _ = _follow(links.join(lost, ["conv_id", "turn"], "left_semi").join(cut, ["conv_id", "turn"], "left_anti"))
    return found.join(lost, ["conv_id", "turn"], "left_anti").unionByName(again)


def conversations(messages: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """conv_id, turn, role, clean_text, n_quoted, max_level, reply_conv, reply_turn, root_conv, root_turn, depth.

    Ordering by root_conv, root_turn, depth, turn gives reply-ordered conversations.
    """
    texts = parsed(messages, conv_col, turn_col, role_col, text_col)
    links = stage(link(texts))
    out = texts.join(links.drop("n_linked"), ["conv_id", "turn"], "left").join(roots(links), ["conv_id", "turn"], "left")
    return out.select(
        "conv_id", "turn", "role", F.when(F.col("p.n_quoted") > 0, F.col("p.clean")).otherwise(F.col("text")).alias("clean_text"), F.col("p.n_quoted").alias("n_quoted"), F.col("p.max_level").alias("max_level"),
        "reply_conv", "reply_turn", F.coalesce("root_conv", "conv_id").alias("root_conv"), F.coalesce("root_turn", "turn").alias("root_turn"), F.coalesce("depth", F.lit(0)).cast("long").alias("depth"),
    )


def assembled(linked: DataFrame) -> DataFrame:
    """root_conv, root_turn, depth, conv_id, block, messages: quote-free messages (turn, role, text) in order, in rows that read in the order of their first five columns.

    A thread may hold a third of all messages, so it is a sequence of rows of at most BLOCK_TURNS turns each, not one row. Repeated rows of a turn are kept once if equal.
    """
    block = F.floor(F.col("turn") / BLOCK_TURNS).alias("block")
    message = F.struct("turn", "role", F.col("clean_text").alias("text"))
    return linked.groupBy("root_conv", "root_turn", "depth", "conv_id", block).agg(F.sort_array(F.collect_set(message)).alias("messages"))


def with_replies(messages: DataFrame) -> DataFrame:
    """conv_id, turn, role, text: every message, at ten times its turn, and four answers to it that quote.

    1: it quotes the message. 2: it quotes that answer, so the message is at level 2. 3: it quotes the message with its lines broken anew. 4: it quotes what nobody wrote.
    All answers end with the same line. The given conversations hold no quotes; these are what the linking is run and measured on.
    """
    text, role = F.coalesce("text", F.lit("")), F.coalesce("role", F.lit("someone"))
    quote = lambda t: F.concat(F.lit("> "), F.replace(t, F.lit("\n"), F.lit("\n> ")))
    name = F.concat_ws(" ", F.lit("message"), F.col("turn").cast("string"), F.lit("of conversation"), F.col("conv_id").cast("string"))
    intro = F.concat(F.lit("On "), name, F.lit(" "), role, F.lit(" wrote:\n"))
    answer = lambda n: F.concat(F.lit(f"\n\nAnswer {n} to "), name, F.lit("\nSent from the archive"))
    first = F.concat(intro, quote(text), answer(1))
    rewrapped = F.regexp_replace(text, r"([^\n]{30}[^\n\x20]*)\x20", "$1\n")
    texts = [F.col("text"), first, F.concat(intro, quote(first), answer(2)), F.concat(intro, quote(rewrapped), answer(3)), F.concat(F.lit("> Nobody wrote "), name, answer(4))]
    rows = F.array(*[F.struct((F.col("turn") * 10 + n).alias("turn"), F.col("role").alias("role"), t.alias("text")) for n, t in enumerate(texts)])
    return messages.select("conv_id", F.explode(rows).alias("m")).select("conv_id", "m.*")


def op7_quotation_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return conversations(with_replies(spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")))


_NORMAL = "trim(lower(regexp_replace({}, '[^\\p{{L}}\\p{{N}}]+', ' ', 'g')))"
#: The whole result in SQL; texts are compared themselves instead of their hashes.
ORACLE_SQL = rf"""WITH RECURSIVE base AS (
  SELECT conv_id, turn, role, text, coalesce(text, '') AS t, 'message ' || turn || ' of conversation ' || conv_id AS name, coalesce(role, 'someone') AS who FROM conversations),
firsts AS (SELECT *, 'On ' || name || ' ' || who || ' wrote:' || chr(10) AS intro, chr(10) || chr(10) || 'Answer ' AS answer, ' to ' || name || chr(10) || 'Sent from the archive' AS ending FROM base),
one AS (SELECT *, intro || '> ' || replace(t, chr(10), chr(10) || '> ') || answer || '1' || ending AS r1 FROM firsts),
msg AS (SELECT row_number() OVER () AS id, * FROM (
  SELECT conv_id, turn * 10 AS turn, role, text FROM one
  UNION ALL SELECT conv_id, turn * 10 + 1, role, r1 FROM one
  UNION ALL SELECT conv_id, turn * 10 + 2, role, intro || '> ' || replace(r1, chr(10), chr(10) || '> ') || answer || '2' || ending FROM one
  UNION ALL SELECT conv_id, turn * 10 + 3, role, intro || '> ' || replace(regexp_replace(t, '([^\n]{{30}}[^\n ]*) ', '\1' || chr(10), 'g'), chr(10), chr(10) || '> ') || answer || '3' || ending FROM one
  UNION ALL SELECT conv_id, turn * 10 + 4, role, '> Nobody wrote ' || name || answer || '4' || ending FROM one)),
raw AS (SELECT id, conv_id, turn, unnest(regexp_split_to_array(coalesce(text, ''), '\r?\n')) AS whole, generate_subscripts(regexp_split_to_array(coalesce(text, ''), '\r?\n'), 1) AS i FROM msg),
lines AS (SELECT id, conv_id, turn, i, len(m) - len(replace(m, '>', '')) AS level, substr(whole, len(m) + 1) AS line FROM (SELECT *, regexp_extract(whole, '^[ \t]*(?:>[ \t]?)+', 0) AS m FROM raw)),
seen AS (SELECT *, trim(line) = '' AS blank, lag(level) OVER w AS before, lag(trim(line) = '') OVER w AS was_blank, lead(level) OVER w AS after FROM lines WINDOW w AS (PARTITION BY id ORDER BY i)),
runs AS (SELECT *, sum(CASE WHEN before IS NULL OR before <> level OR blank OR was_blank THEN 1 ELSE 0 END) OVER (PARTITION BY id ORDER BY i) AS run FROM seen),
keys AS (SELECT DISTINCT conv_id, turn, level, k, len(replace(k, ' ', '')) AS letters FROM (
  SELECT conv_id, turn, level, {_NORMAL.format("line")} AS k FROM lines
  UNION ALL SELECT conv_id, turn, level, {_NORMAL.format("string_agg(line, ' ' ORDER BY i)")} FROM runs GROUP BY id, conv_id, turn, level, run) WHERE k <> '' AND conv_id IS NOT NULL AND turn IS NOT NULL),
own AS (SELECT k, conv_id, min(turn) AS turn, max(letters) AS letters FROM keys WHERE level = 0 GROUP BY k, conv_id),
two AS (SELECT *, row_number() OVER (PARTITION BY k ORDER BY conv_id) AS rank FROM own WHERE letters >= {MIN_LETTERS}),
quoted AS (SELECT conv_id, turn, k, min(level) AS level, max(letters) AS letters FROM keys WHERE level > 0 GROUP BY conv_id, turn, k),
found AS (SELECT q.conv_id, q.turn, q.level, q.letters,
    CASE WHEN n.turn < q.turn THEN q.conv_id WHEN a.conv_id <> q.conv_id THEN a.conv_id ELSE b.conv_id END AS reply_conv,
    CASE WHEN n.turn < q.turn THEN n.turn WHEN a.conv_id <> q.conv_id THEN a.turn ELSE b.turn END AS reply_turn
  FROM quoted q LEFT JOIN own n ON n.k = q.k AND n.conv_id = q.conv_id LEFT JOIN two a ON a.k = q.k AND a.rank = 1 LEFT JOIN two b ON b.k = q.k AND b.rank = 2),
votes AS (SELECT conv_id, turn, level, reply_conv, reply_turn, sum(letters) AS letters FROM found WHERE reply_conv IS NOT NULL GROUP BY ALL),
link AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY conv_id, turn ORDER BY level, letters DESC, reply_conv, reply_turn) AS rank FROM votes) WHERE rank = 1),
up(conv_id, turn, root_conv, root_turn, depth) AS (
  SELECT conv_id, turn, reply_conv, reply_turn, 1 FROM link
  UNION ALL SELECT u.conv_id, u.turn, l.reply_conv, l.reply_turn, u.depth + 1 FROM up u JOIN link l ON l.conv_id = u.root_conv AND l.turn = u.root_turn),
root AS (SELECT conv_id, turn, max(depth) AS depth, arg_max(root_conv, depth) AS root_conv, arg_max(root_turn, depth) AS root_turn FROM up GROUP BY conv_id, turn),
clean AS (SELECT id, count(*) FILTER (level > 0) AS n_quoted, max(level) AS max_level,
    coalesce(trim(string_agg(line, chr(10) ORDER BY i) FILTER (level = 0 AND NOT (regexp_matches(line, '(?i)^\s*(on\b.*wrote|.*\bschrieb|.*\ba écrit|.*\bescribió)\s*:\s*$') AND coalesce(after, 0) > 0)), ' '), '') AS clean FROM seen GROUP BY id)
SELECT m.conv_id, m.turn, m.role, CASE WHEN c.n_quoted > 0 THEN c.clean ELSE m.text END AS clean_text, c.n_quoted::BIGINT AS n_quoted, c.max_level::BIGINT AS max_level,
  l.reply_conv, l.reply_turn, coalesce(r.root_conv, m.conv_id) AS root_conv, coalesce(r.root_turn, m.turn) AS root_turn, coalesce(r.depth, 0)::BIGINT AS depth
FROM msg m JOIN clean c ON c.id = m.id LEFT JOIN link l ON l.conv_id = m.conv_id AND l.turn = m.turn LEFT JOIN root r ON r.conv_id = m.conv_id AND r.turn = m.turn"""
