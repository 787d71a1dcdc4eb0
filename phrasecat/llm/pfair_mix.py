"""Mixing sources to target weights by Pfair scheduling, in DataFrame operations only.

Time is cut into slots, one block of documents each.  With integer weights a_s that sum to the period P, block j
(from 0) of source s may run from slot floor(j P / a_s) and must have run by slot ceil((j + 1) P / a_s).  In each slot
the released block with the earliest deadline runs (ties: the smaller source name).  On one processor that
meets every window, so after any number of slots each source is less than one block from its exact share.

Weights are taken as given, only divided by their greatest common divisor: no share is rounded.  The schedule repeats
every P slots, so one period is simulated (a fold over P slots of counters, in one row whose size depends on sources
and weights, not on documents) and every document finds its slot by arithmetic.  A period above ``MAX_PERIOD`` slots is
an error, never a rounding; the default weights grow as square roots, so their period does too.
A document's number within its source comes from counts per (source, hash range) and a ranking inside each
range, so no source is gathered in one task.  Sources end when their documents do; no row is dropped or repeated.

Defined results: a null source is the source ''; the order inside a source is by md5 of doc_id, then doc_id; repeated rows
take places of their own; null texts and extra columns pass through; an empty table gives an empty table.  Weights of a
source given twice add up; documents of a source whose weight is missing, null, zero or negative stay, outside of the
mixture: their slot, release, deadline and position are null.  Weights are cast to whole numbers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

BLOCK_DOCS = 8
MAX_PERIOD = 1 << 22  # slots of one period, 4 bytes each: the schedule sent to the tasks is at most 16 MB
CHUNK = 256  # slots simulated before they are appended to the schedule
RANGE_ROWS = 2_000  # documents of a hash range, about


def order_hash(doc_id: Column) -> Column:
    """32 bits of the id's md5, the same in every engine."""
    return F.conv(F.substring(F.md5(F.coalesce(doc_id.cast("string"), F.lit(""))), 1, 8), 16, 10).cast("long")


def default_weights(docs: DataFrame) -> DataFrame:
    """(source, weight): the square root of each source's documents, so that large sources yield to small ones."""
    return docs.groupBy(F.coalesce("source", F.lit("")).alias("source")).agg(F.floor(F.sqrt(F.count("*"))).cast("long").alias("weight"))


def period(weights: DataFrame) -> DataFrame:
    """(source, a, p, slots): each source's share a of the period p, and the slots of its a blocks in one period."""
    clean = weights.groupBy(F.coalesce("source", F.lit("")).alias("source")).agg(F.sum(F.col("weight").cast("long")).alias("weight")).filter("weight > 0")
    one = clean.agg(F.array_sort(F.collect_list(F.struct("source", "weight"))).alias("s"))
    euclid = "aggregate(sequence(1, 92), struct(g AS u, x.weight AS v), (z, i) -> if(z.v = 0, z, struct(z.v AS u, z.u % z.v AS v)), z -> z.u)"
    one = one.withColumn("g", F.expr(f"aggregate(s, 0L, (g, x) -> {euclid})")).withColumn("a", F.expr("transform(s, x -> x.weight div g)"))
    one = one.withColumn("p", F.expr("aggregate(a, 0L, (x, y) -> x + y)")).filter("p > 0")
    one = one.withColumn("p", F.expr(f"if(p <= {MAX_PERIOD}, p, raise_error(concat('a period of ', p, ' slots is too long: give weights with a smaller sum')))"))
    # q, c and n are lambda variables, so that what they hold is evaluated once and not wherever it is used
    ready = "if(v < element_at(q.a, i + 1) AND (v * q.p) div element_at(q.a, i + 1) <= t, struct(((v + 1) * q.p + element_at(q.a, i + 1) - 1) div element_at(q.a, i + 1) AS d, i AS i), null)"
    pick = f"array_min(filter(transform(x.done, (v, i) -> {ready}), y -> y IS NOT NULL)).i"
    step = f"element_at(transform(array({pick}), c -> struct(transform(x.done, (v, i) -> if(i = c, v + 1, v)) AS done, array_append(x.slots, c) AS slots)), 1)"
    none = "cast(array() AS array<int>)"
    chunk = f"aggregate(sequence(o * {CHUNK}L, least(o * {CHUNK}L + {CHUNK - 1}, q.p - 1)), struct(w.done AS done, {none} AS slots), (x, t) -> {step})"
    joined = f"element_at(transform(array({chunk}), n -> struct(n.done AS done, concat(w.slots, n.slots) AS slots)), 1)"
    order = f"aggregate(sequence(0L, (q.p - 1) div {CHUNK}), struct(transform(q.a, x -> 0L) AS done, {none} AS slots), (w, o) -> {joined}).slots"
    one = one.withColumn("order", F.expr(f"element_at(transform(array(struct(a AS a, p AS p)), q -> {order}), 1)"))
    slots = one.select("p", "a", "s", F.posexplode("order").alias("slot", "i")).groupBy("i").agg(
        F.first("p").alias("p"), F.first(F.expr("element_at(a, i + 1)")).alias("a"), F.first(F.expr("element_at(s, i + 1).source")).alias("source"), F.array_sort(F.collect_list("slot")).alias("slots")
    )
    return slots.select("source", "a", "p", "slots")


def numbered(docs: DataFrame) -> DataFrame:
    """(row, mix_source, mix_number): each document as one struct, and its place, from 0, within its source.

    Packed like that, columns of the documents can't clash with ours.
    """
    total = docs.count()
    bits = max(0, min(31, (max(1, total // RANGE_ROWS) - 1).bit_length()))
    keyed = docs.select(F.struct(*docs.columns).alias("row"), F.coalesce("source", F.lit("")).alias("mix_source"), order_hash(F.col("doc_id")).alias("mix_hash"))
    keyed = keyed.withColumn("mix_range", F.shiftright("mix_hash", 32 - bits))
    counts = keyed.groupBy("mix_source", "mix_range").agg(F.count("*").alias("n"))
    upto = Window.partitionBy("mix_source").orderBy("mix_range").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.select("mix_source", "mix_range", F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("before"))
    inside = Window.partitionBy("mix_source", "mix_range").orderBy("mix_hash", "row.doc_id")
    ranked = keyed.withColumn("in_range", F.row_number().over(inside))
    return ranked.join(before, ["mix_source", "mix_range"]).select("row", "mix_source", (F.col("before") + F.col("in_range") - 1).alias("mix_number"))


MADE = ("mix_slot", "mix_release", "mix_deadline", "mix_position")


def mixed(docs: DataFrame, weights: DataFrame | None = None, block_docs: int = BLOCK_DOCS) -> DataFrame:
    """All columns of ``docs`` with mix_slot, mix_release, mix_deadline and mix_position (columns of these names are replaced).

    ``weights``: (source, weight).  Order by the position to read the mixture.
    """
    docs = docs.drop(*MADE)
    plan = period(default_weights(docs) if weights is None else weights).withColumnRenamed("source", "mix_source")
    at = numbered(docs).withColumn("mix_block", F.expr(f"mix_number div {block_docs}"))
    # one row a source, MAX_PERIOD slots in all: sent to every task, so a hot source meets nothing in one place
    at = at.join(F.broadcast(plan), "mix_source", "left")
    slot = F.expr("(mix_block div a) * p + element_at(slots, cast(mix_block % a AS int) + 1)")
    return at.select(
        "row.*",
        slot.alias("mix_slot"),
        F.expr("(mix_block * p) div a").alias("mix_release"),
        F.expr("((mix_block + 1) * p + a - 1) div a").alias("mix_deadline"),
        (slot * block_docs + F.expr(f"mix_number % {block_docs}")).alias("mix_position"),
    )


def oracle(block_docs: int = BLOCK_DOCS) -> str:
    return f"""
WITH RECURSIVE n AS (SELECT coalesce(source, '') AS source, CAST(floor(sqrt(count(*))) AS BIGINT) AS w FROM documents GROUP BY 1),
a AS (SELECT source, w AS a FROM n),
l AS (SELECT list(source ORDER BY source) AS s, list(a ORDER BY source) AS a, CAST(sum(a) AS BIGINT) AS p FROM a),
sim AS (SELECT CAST(0 AS BIGINT) AS t, list_transform(a, lambda x: CAST(0 AS BIGINT)) AS done, CAST(NULL AS BIGINT) AS pick FROM l
        UNION ALL
        SELECT t + 1, list_transform(done, lambda v, i: CASE WHEN i = c THEN v + 1 ELSE v END), c
        FROM (SELECT t, done, list_min(list_filter(list_transform(l.a, lambda x, i: CASE WHEN done[i] < x AND (done[i] * l.p) // x <= t
                     THEN (((done[i] + 1) * l.p + x - 1) // x) * 100000 + i END), lambda y: y IS NOT NULL)) % 100000 AS c FROM sim, l WHERE t < l.p)),
pat AS (SELECT l.s[pick] AS source, t - 1 AS slot, l.a[pick] AS a, l.p AS p, row_number() OVER (PARTITION BY pick ORDER BY t) - 1 AS k FROM sim, l WHERE pick IS NOT NULL),
d AS (SELECT doc_id, coalesce(source, '') AS source, row_number() OVER (PARTITION BY coalesce(source, '') ORDER BY CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT), doc_id) - 1 AS num FROM documents),
b AS (SELECT d.*, a.a, l.p, num // {block_docs} AS block FROM d JOIN a USING (source), l)
SELECT b.doc_id, b.source, CAST((block // b.a) * b.p + slot AS BIGINT) AS mix_slot, CAST((block * b.p) // b.a AS BIGINT) AS mix_release,
       CAST(((block + 1) * b.p + b.a - 1) // b.a AS BIGINT) AS mix_deadline, CAST(((block // b.a) * b.p + slot) * {block_docs} + num % {block_docs} AS BIGINT) AS mix_position
FROM b JOIN pat ON pat.source = b.source AND pat.k = b.block % b.a
"""
