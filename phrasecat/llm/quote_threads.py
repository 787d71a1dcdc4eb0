"""Quotation linking in DataFrame operations only: nested quotes to reply-ordered conversations without quotes.

A message body is cut into passages, runs of lines of one quote level.  Normalised passages are hashed; a quoted
passage is linked to the earliest message of its scope whose own text (or else one line of it) has that hash and
that comes before.  The most recently written message quoted at the shallowest level is the parent; roots and
depths come from pointer doubling, so a chain of n replies takes about log2(n) joins.

Originals are pre-aggregated to one per hash, so a passage that thousands quote multiplies nothing; no group
collects a conversation, chat records hold a bounded number of messages.

Defined results: a null text is empty; blank passages link to nothing; rows that repeat (scope, order) count once, the
smallest (role, text) of them stays; a null scope or order gives a message without links; a quote of a later or
the same message stays unlinked; an empty table gives an empty table; other columns are never read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from phrasecat.llm.shared import stored

BLANK = r"[ \t\n\r\f]+"
MARK = r"^[ \t]*((?:>[ \t]?)+)"
UNKNOWN = "a passage that none of these messages holds"


def normalised(passage: Column) -> Column:
    return F.lower(F.trim(F.regexp_replace(passage, BLANK, " ")))


def passages(body: Column) -> Column:
    """array<struct<level, passage>>: runs of lines of one quote level, in order."""
    lines = F.transform(
        F.split(body, "\n"),
        lambda x: F.struct(
            F.length(F.regexp_replace(F.regexp_extract(x, MARK, 1), "[^>]", "")).alias("level"), F.regexp_replace(x, MARK, "").alias("line")
        ),
    )

    def runs(ls: Column) -> Column:
        begins = F.filter(F.sequence(F.lit(1), F.size(ls)), lambda i: (i == 1) | (F.element_at(ls, i)["level"] != F.element_at(ls, F.greatest(i - 1, F.lit(1)))["level"]))
        ends = F.concat(F.slice(begins, 2, F.greatest(F.size(begins) - 1, F.lit(0))), F.array(F.size(ls) + 1))
        return F.transform(
            F.arrays_zip(begins.alias("b"), ends.alias("e")),
            lambda r: F.struct(
                F.element_at(ls, r["b"])["level"].alias("level"),
                F.array_join(F.transform(F.slice(ls, r["b"], r["e"] - r["b"]), lambda x: x["line"]), "\n").alias("passage"),
            ),
        )

    # evaluated once per row, then used several times
    return F.element_at(F.transform(F.array(lines), runs), 1)


def distinct_messages(messages: DataFrame, scope: str, order: str) -> DataFrame:
    """(scope, sent, role, text), one row per scope and order."""
    m = messages.select(
        F.col(scope).cast("long").alias("scope"), F.col(order).cast("long").alias("sent"), F.struct(F.col("role"), F.coalesce("text", F.lit("")).alias("text")).alias("m")
    )
    return m.groupBy("scope", "sent").agg(F.min("m").alias("m")).select("scope", "sent", "m.role", "m.text")


def manner(scope: Column, sent: Column) -> Column:
    """How a message is rendered, 0 to 5, by a hash that other engines have too."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", scope.cast("string"), sent.cast("string"))), 1, 8), 16, 10).cast("long") % 6


def as_mail(messages: DataFrame) -> DataFrame:
    """Messages as mail clients send them, in six manners by a hash of (scope, order).

    0, 1: the predecessor is quoted, and the one before it below, at level 2; 2: only the one before the predecessor is quoted,
    so that the conversation branches; 3: only the first line of the predecessor; 4: a passage that nobody wrote, then the
    predecessor; 5: nothing.  Predecessors meet by equal keys (scope, order), not by a window over the conversation.
    """
    quoted = lambda c, mark: F.regexp_replace(c, "(?md)^", mark)
    one = messages.select("scope", (F.col("sent") + 1).alias("sent"), F.col("text").alias("one"))
    two = messages.select("scope", (F.col("sent") + 2).alias("sent"), F.col("text").alias("two"))
    both = messages.join(one, ["scope", "sent"], "left").join(two, ["scope", "sent"], "left").withColumn("manner", F.coalesce(manner(F.col("scope"), F.col("sent")), F.lit(5)))
    way = lambda *n: F.col("manner").isin(*n)
    pieces = [
        "text", F.when(way(4) & F.col("one").isNotNull(), F.lit("> " + UNKNOWN + "\n")), F.when(way(0, 1, 4), quoted(F.col("one"), "> ")), F.when(way(3), quoted(F.split("one", "\n")[0], "> ")),
        F.when(way(2), quoted(F.col("two"), "> ")), F.when(way(0, 1), quoted(F.col("two"), ">> ")),
    ]
    return both.select("scope", "sent", "role", F.concat_ws("\n", *pieces).alias("body"))


def linked(mail: DataFrame) -> DataFrame:
    """(scope, sent, role, clean, n_quotes, n_linked, parent) of messages (scope, sent, role, body)."""
    parsed = mail.select("scope", "sent", "role", passages(F.col("body")).alias("parts"))
    parsed = parsed.withColumn("clean", F.trim(F.array_join(F.transform(F.filter("parts", lambda p: p["level"] == 0), lambda p: p["passage"]), "\n")))
    parsed = stored(parsed, "quote-parts")
    own = parsed.filter("scope IS NOT NULL AND sent IS NOT NULL")
    rank_of = lambda text, rank: F.struct(F.xxhash64(text).alias("h"), F.lit(rank).alias("rank"))  # noqa: E731  0: whole text, 1: a line of it
    whole = normalised(F.col("clean"))
    lines = F.filter(F.transform(F.split("clean", "\n"), normalised), lambda x: x != "")
    keys = F.when(whole != "", F.concat(F.array(rank_of(whole, 0)), F.transform(lines, lambda x: rank_of(x, 1)))).otherwise(F.array().cast("array<struct<h:bigint,rank:int>>"))
    originals = own.select("scope", "sent", F.explode(keys).alias("k")).groupBy("scope", "k.h").agg(F.min(F.struct("k.rank", "sent")).alias("o"))
    originals = originals.select("scope", "h", F.col("o.rank").alias("rank"), F.col("o.sent").alias("original"))

    quotes = own.select("scope", "sent", F.posexplode(F.filter("parts", lambda p: p["level"] > 0)).alias("n", "p"))
    quotes = quotes.select("scope", "sent", "n", "p.level", normalised(F.col("p.passage")).alias("text"), F.split("p.passage", "\n")[0].alias("head")).filter("text != ''")
    # a passage is looked up as a whole, and by its first line in case only that is known
    tries = quotes.select("scope", "sent", "n", "level", F.explode(F.array_distinct(F.array(F.xxhash64("text"), F.xxhash64(normalised(F.col("head")))))).alias("h"), F.xxhash64("text").alias("full"))
    found = tries.join(originals, ["scope", "h"], "left").withColumn("hit", F.when(F.col("original") < F.col("sent"), F.struct((F.col("h") != F.col("full")).alias("partial"), "rank", "original")))
    per_quote = found.groupBy("scope", "sent", "n").agg(F.min("level").alias("level"), F.min("hit").alias("hit"))
    best = F.min(F.when(F.col("hit").isNotNull(), F.struct("level", (-F.col("hit.original")).alias("o"))))
    per_message = per_quote.groupBy("scope", "sent").agg(F.count("*").alias("n_quotes"), F.count("hit").alias("n_linked"), best.alias("best"))
    per_message = per_message.select("scope", "sent", "n_quotes", "n_linked", (-F.col("best.o")).alias("parent"))
    joined = parsed.select("scope", "sent", "role", "clean").join(per_message, ["scope", "sent"], "left")
    return joined.fillna(0, ["n_quotes", "n_linked"])


def with_roots(links: DataFrame, most_rounds: int = 64) -> DataFrame:
    """Adds root and depth: each round every open message's ancestor pointer jumps to its ancestor's ancestor.

    A message is settled once its pointer is a root; only open messages are joined, and only scopes that still
    have some stay in the pool they look up, so short conversations leave after two or three rounds.
    """
    links = stored(links, "quote-links")
    pool = links.filter("scope IS NOT NULL AND sent IS NOT NULL").select(
        "scope", "sent", F.coalesce("parent", "sent").alias("root"), F.when(F.col("parent").isNotNull(), 1).otherwise(0).cast("long").alias("depth"), F.col("parent").isNull().alias("final")
    )
    pool = stored(pool, "quote-roots")
    at = pool.filter("final").drop("final")
    for _ in range(most_rounds):
        open_ = pool.filter("NOT final")
        if open_.isEmpty():
            break
        up = pool.select("scope", F.col("sent").alias("root"), F.col("root").alias("next"), F.col("depth").alias("more"), F.col("final").alias("ends"))
        step = open_.join(up, ["scope", "root"]).select("scope", "sent", F.col("next").alias("root"), (F.col("depth") + F.col("more")).alias("depth"), F.col("ends").alias("final"))
        step = stored(step, "quote-roots")
        at = at.union(step.filter("final").drop("final"))
        left = step.filter("NOT final").select("scope").distinct()
        pool = stored(step.union(pool.filter("final")).join(left, "scope", "left_semi"), "quote-pool")
    return links.join(at, ["scope", "sent"], "left").select(
        "scope", "sent", "role", "clean", "n_quotes", "n_linked", "parent", F.coalesce("root", "sent").alias("root"), F.coalesce("depth", F.lit(0).cast("long")).alias("depth")
    )


def threads(mail: DataFrame) -> DataFrame:
    """Messages without quotes, with what they answer; reply order is (scope, root, depth, sent)."""
    return with_roots(linked(mail))


def chat_segments(thread: DataFrame, turns: int = 64) -> DataFrame:
    """Chat records: arrays of at most ``turns`` consecutive messages of a thread in reply order (depth, then order sent).

    ``n_quotes`` and ``n_linked`` are those of the whole thread.  Places come from counts per (thread, depth) before a message and its rank among those of its depth, so the widest
    group is one depth of one thread; an array is never longer than ``turns``.
    """
    per = thread.groupBy("scope", "root", "depth").agg(F.count("*").alias("n"), F.sum("n_quotes").alias("q"), F.sum("n_linked").alias("l"))
    of = Window.partitionBy("scope", "root")
    upto = of.orderBy("depth").rowsBetween(Window.unboundedPreceding, -1)
    before = per.select(*[F.col(c).alias(f"at_{c}") for c in ("scope", "root", "depth")], F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("before"), F.sum("q").over(of).alias("quotes"), F.sum("l").over(of).alias("links"))
    inside = F.row_number().over(Window.partitionBy("scope", "root", "depth").orderBy("sent"))
    same = [F.col(c).eqNullSafe(F.col(f"at_{c}")) for c in ("scope", "root", "depth")]
    placed = thread.withColumn("inside", inside).join(before, same[0] & same[1] & same[2]).withColumn("place", F.col("before") + F.col("inside") - 1)
    turn = F.struct("place", "depth", "sent", "role", "clean")
    records = placed.groupBy("scope", "root", F.expr(f"place div {turns}").alias("segment"))
    return records.agg(F.array_sort(F.collect_list(turn)).alias("turns"), F.first("quotes").alias("n_quotes"), F.first("links").alias("n_linked"))


def formatted(turns: Column) -> Column:
    """The text of a chat record: every message after its role, in reply order, without quotes."""
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit("<|"), F.coalesce(t["role"], F.lit("")), F.lit("|>\n"), normalised(t["clean"]))), "\n")


def conversations(messages: DataFrame, scope: str = "conv_id", order: str = "turn", turns: int = 64) -> DataFrame:
    """Render the messages as quoting mail, then rebuild conversations from the quotes alone: one row per chat record.

    (scope, root_turn, segment, n_messages, deepest, n_quotes, n_linked, turn_order, chat).
    """
    thread = stored(threads(as_mail(distinct_messages(messages, scope, order))), "quote-threads")
    return chat_segments(thread, turns).select(
        F.col("scope").alias(scope), F.col("root").alias("root_turn"), "segment", F.size("turns").cast("long").alias("n_messages"), F.array_max(F.col("turns.depth")).alias("deepest"),
        "n_quotes", "n_linked", F.array_join(F.transform("turns", lambda t: F.coalesce(t["sent"].cast("string"), F.lit(""))), ",").alias("turn_order"), formatted(F.col("turns")).alias("chat"),
    )


def conversation_threads(messages: DataFrame, scope: str = "conv_id", order: str = "turn") -> DataFrame:
    """Render the messages as quoting mail, then rebuild conversations from the quotes alone."""
    out = threads(as_mail(distinct_messages(messages, scope, order)))
    return out.select(
        F.col("scope").alias(scope), F.col("sent").alias(order), "role", F.col("parent").alias("parent_turn"), F.col("root").alias("root_turn"), F.col("depth").alias("reply_depth"),
        F.col("n_quotes"), F.col("n_linked"), F.md5(normalised(F.col("clean"))).alias("clean_md5"),
    )


ORACLE = r"""
WITH RECURSIVE m AS (SELECT conv_id, turn, min({'role': role, 'text': coalesce(text, '')}) AS m FROM conversations GROUP BY conv_id, turn),
t AS (SELECT conv_id, turn, m.role AS role, m.text AS text, CAST('0x' || substr(md5(conv_id || ':' || turn), 1, 8) AS BIGINT) % 6 AS way, lower(trim(regexp_replace(m.text, '[ \t\n\r\f]+', ' ', 'g'), ' ')) AS norm FROM m),
keys AS (SELECT conv_id, turn, 0 AS rank, norm FROM t WHERE norm <> '' UNION ALL
         SELECT conv_id, turn, 1, lower(trim(regexp_replace(l, '[ \t\n\r\f]+', ' ', 'g'), ' ')) FROM (SELECT conv_id, turn, unnest(string_split(trim(text, ' '), chr(10))) AS l FROM t WHERE norm <> '')),
o AS (SELECT conv_id, norm, min({'rank': rank, 'turn': turn}) AS o FROM keys WHERE norm <> '' GROUP BY conv_id, norm),
said AS (SELECT a.conv_id, a.turn, a.way, p.text AS one, q.text AS two FROM t a LEFT JOIN t p ON p.conv_id = a.conv_id AND p.turn = a.turn - 1 LEFT JOIN t q ON q.conv_id = a.conv_id AND q.turn = a.turn - 2),
quo AS (SELECT conv_id, turn, 1 AS level, 2 AS n, CASE WHEN way = 2 THEN two WHEN way = 3 THEN string_split(one, chr(10))[1] WHEN way IN (0, 1, 4) THEN one END AS passage FROM said
        UNION ALL SELECT conv_id, turn, 2, 3, two FROM said WHERE way IN (0, 1)
        UNION ALL SELECT conv_id, turn, 1, 1, 'UNKNOWN' FROM said WHERE way = 4 AND one IS NOT NULL),
q1 AS (SELECT *, lower(trim(regexp_replace(passage, '[ \t\n\r\f]+', ' ', 'g'), ' ')) AS whole, lower(trim(regexp_replace(string_split(passage, chr(10))[1], '[ \t\n\r\f]+', ' ', 'g'), ' ')) AS head FROM quo WHERE passage IS NOT NULL),
q2 AS (SELECT q.conv_id, q.turn, q.level, q.n, min(CASE WHEN f.o.turn < q.turn THEN {'partial': 0, 'rank': f.o.rank, 'turn': f.o.turn} END) AS hit0, min(CASE WHEN h.o.turn < q.turn THEN {'partial': CASE WHEN q.head = q.whole THEN 0 ELSE 1 END, 'rank': h.o.rank, 'turn': h.o.turn} END) AS hit1
       FROM q1 q LEFT JOIN o f ON f.conv_id = q.conv_id AND f.norm = q.whole LEFT JOIN o h ON h.conv_id = q.conv_id AND h.norm = q.head WHERE q.whole <> '' GROUP BY ALL),
q3 AS (SELECT conv_id, turn, level, n, coalesce(hit0, hit1).turn AS original FROM q2),
c AS (SELECT conv_id, turn, count(*) AS n_quotes, count(original) AS n_linked, min(CASE WHEN original IS NOT NULL THEN {'level': level, 'o': -original} END) AS best FROM q3 GROUP BY conv_id, turn),
l AS (SELECT t.conv_id, t.turn, t.role, t.norm, coalesce(c.n_quotes, 0) AS n_quotes, coalesce(c.n_linked, 0) AS n_linked, -c.best.o AS parent FROM t LEFT JOIN c USING (conv_id, turn)),
r AS (SELECT conv_id, turn, turn AS root, 0 AS depth FROM l WHERE parent IS NULL
      UNION ALL SELECT l.conv_id, l.turn, r.root, r.depth + 1 FROM l JOIN r ON l.conv_id = r.conv_id AND l.parent = r.turn),
p AS (SELECT l.*, r.root, r.depth, row_number() OVER (PARTITION BY conv_id, r.root ORDER BY r.depth, turn) - 1 AS place FROM l JOIN r USING (conv_id, turn)),
s AS (SELECT conv_id, root, CAST(sum(n_quotes) AS BIGINT) AS n_quotes, CAST(sum(n_linked) AS BIGINT) AS n_linked FROM p GROUP BY conv_id, root)
SELECT p.conv_id, p.root AS root_turn, CAST(place // 64 AS BIGINT) AS segment, count(*) AS n_messages, CAST(max(depth) AS BIGINT) AS deepest, any_value(s.n_quotes) AS n_quotes, any_value(s.n_linked) AS n_linked,
       string_agg(CAST(turn AS VARCHAR), ',' ORDER BY place) AS turn_order, string_agg('<|' || coalesce(role, '') || '|>' || chr(10) || norm, chr(10) ORDER BY place) AS chat
FROM p JOIN s ON s.conv_id = p.conv_id AND s.root = p.root GROUP BY p.conv_id, p.root, place // 64
""".replace("UNKNOWN", UNKNOWN)
