"""Corpora built from the given tables: device logs, tickets, documents, pages, and the given-topic model."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phrasecat.functions.textprep import strip_tags
from phrasecat.sources.io import read_table

#: Fixed values of the log corpus: parts, actors, and for each category its sentences; categories share parts and wording.
PARTS = ("power supply", "fan tray", "line card", "uplink port", "route processor", "storage volume", "session manager", "license daemon")
ACTORS = ("operator", "auditor", "scheduler", "provisioning agent", "field engineer", "monitoring probe")
CATEGORIES = {
    "alert": ("{part} temperature threshold crossed on slot {slot}, immediate action required", "{part} redundancy lost on slot {slot}, immediate action required", "chassis alarm raised for {part}, immediate action required by {actor}"),
    "status": ("{part} state changed to up on slot {slot}", "{part} state changed to down on slot {slot}", "heartbeat received from {part}, state unchanged on slot {slot}"),
    "info": ("session of {actor} opened on {part} from console", "session of {actor} closed on {part} after idle timeout", "scheduled backup of {part} completed for {actor}"),
    "notice": ("configuration commit of {part} completed by {actor}", "configuration commit of {part} scheduled by {actor}", "firmware image of {part} verified on slot {slot}"),
    "debug": ("trace buffer of {part} flushed on slot {slot}", "poll loop of {part} entered on slot {slot} with default timeout", "message queue of {part} drained on slot {slot}, poll loop idle"),
    "error": ("request to {part} failed on slot {slot}, retry scheduled", "checksum mismatch on {part}, request failed for {actor}", "configuration commit of {part} failed, rollback started by {actor}"),
    "warning": ("{part} utilisation threshold crossed on slot {slot}", "request to {part} slow on slot {slot}, retry scheduled", "session of {actor} on {part} refused, login limit reached"),
    "emergency": ("{part} not responding on slot {slot}, system going down", "system going down, halt requested by {actor} on {part}", "memory exhausted on {part}, system going down"),
}
RARE, RARE_LINES = "emergency", 10

#: The category of an event without the rare one, in SQL of any engine over event_type and k (0 to 99).
CATEGORY_SQL = """CASE event_type WHEN 'view' THEN 'status' WHEN 'purchase' THEN 'alert' WHEN 'click' THEN 'info'
 WHEN 'signup' THEN CASE WHEN k < 50 THEN 'notice' ELSE 'debug' END
 WHEN 'error' THEN CASE WHEN k < 40 THEN 'error' WHEN k < 42 THEN 'warning' WHEN k < 70 THEN 'info' ELSE 'alert' END END"""


def line_sql(mode: str) -> str:
    """The log line as SQL of any engine, over label, sentence, part, slot and actor (numbers); ``keyword`` puts the category in front."""

    def words(sentence: str) -> str:
        pick = {"{part}": ("part", PARTS), "{actor}": ("actor", ACTORS)}
        pieces = []
        for piece in re.split(r"({part}|{actor}|{slot})", sentence):
            if piece in pick:
                column, values = pick[piece]
                pieces.append(f"CASE {column} " + " ".join(f"WHEN {i} THEN '{v}'" for i, v in enumerate(values)) + " END")
            elif piece:
                pieces.append("CAST(slot AS STRING)" if piece == "{slot}" else f"'{piece}'")
        return " || ".join(f"({x})" for x in pieces)

    cases = " ".join(f"WHEN label = '{c}' AND sentence = {i} THEN " + (f"'{c}: ' || " if mode == "keyword" else "") + words(x) for c, sentences in CATEGORIES.items() for i, x in enumerate(sentences))
    return f"CASE {cases} END"


def log_lines(events: DataFrame, mode: str = "keyword", rare: DataFrame | None = None) -> DataFrame:
    """(doc_id, text, label, ts, site) of events, batch or stream; ``rare``: the event_ids of the rare category."""
    k = F.coalesce(F.get_json_object("props", "$.k").try_cast("int"), F.lit(0))
    h = F.conv(F.substring(F.md5(F.col("event_id").cast("string")), 1, 8), 16, 10).cast("long")
    drawn = events.withColumn("k", k).withColumn("h", h).withColumn("label", F.expr(CATEGORY_SQL))
    if rare is not None:
        drawn = drawn.join(F.broadcast(rare.select("event_id", F.lit(RARE).alias("named"))), "event_id", "left").withColumn("label", F.coalesce("named", "label"))
    drawn = drawn.withColumn("sentence", F.col("h") % 3).withColumn("part", F.shiftright("h", 3) % 8).withColumn("actor", F.shiftright("h", 8) % 6).withColumn("slot", F.col("k") % 10)
    return drawn.select(F.col("event_id").alias("doc_id"), F.expr(line_sql(mode)).alias("text"), "label", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("site"))


def event_logs(spark: SparkSession, sf_dir: str, mode: str = "keyword") -> DataFrame:
    """Log lines of events in eight categories that share their wording, one of them of RARE_LINES lines (the first errors)."""
    events = read_table(spark, sf_dir, "events")
    first = events.filter("event_type = 'error'").select("event_id").orderBy("event_id").limit(RARE_LINES)
    return log_lines(events, mode, first)


def tickets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as tickets: texts in turn order, the first user turn as description."""
    c = read_table(spark, sf_dir, "conversations", ["conv_id", "turn", "role", "text"])
    # an explicit number: a few MB of tickets would be coalesced into one task, which then cuts all their texts into words
    c = c.repartition(max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism), "conv_id")
    notes = F.array_sort(F.collect_list(F.struct("turn", "text")))
    out = c.groupBy(F.col("conv_id").alias("doc_id")).agg(notes.alias("notes"), F.min_by("text", F.when(F.col("role") == "user", F.col("turn"))).alias("description"))
    return out.select("doc_id", F.array_join(F.col("notes.text"), "\n").alias("text"), "description", F.size("notes").cast("long").alias("n_notes"))


def order_tickets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Urgent and high orders as tickets: one sentence per line item, orders without lines included."""
    orders = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_orderpriority"]).filter(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"))
    lines = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_quantity"])
    parts = read_table(spark, sf_dir, "part", ["p_partkey", "p_name", "p_type"])
    said = lines.join(parts, lines.l_partkey == parts.p_partkey).select(
        "l_orderkey", "l_linenumber", F.concat_ws(" ", "p_name", F.lower("p_type"), F.lit("quantity"), F.col("l_quantity").cast("decimal(18,2)").cast("string")).alias("line")
    )
    joined = orders.join(said, orders.o_orderkey == said.l_orderkey, "left")
    notes = F.array_sort(F.collect_list(F.when(F.col("line").isNotNull(), F.struct("l_linenumber", "line"))))
    out = joined.groupBy("o_orderkey", "o_orderpriority").agg(notes.alias("notes"))
    return out.select(F.col("o_orderkey").alias("doc_id"), F.array_join(F.col("notes.line"), ". ").alias("text"), F.col("o_orderpriority").alias("label"), F.size("notes").cast("long").alias("n_notes"))


def page_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "pages", ["page_id", "html"]).select(F.col("page_id").alias("doc_id"), strip_tags(F.col("html")).alias("text"))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "documents", ["doc_id", "text", "lang", "source"]).withColumn("label", F.col("lang"))


def given_topics(docs: DataFrame) -> DataFrame:
    """(doc_id, topic, prob): the language's rank as a hard topic, so that later stages have exact SQL twins."""
    ranks = docs.select("lang").distinct().agg(F.array_sort(F.collect_list("lang")).alias("l"))
    place = F.array_position("l", F.col("lang")).cast("int") - 1
    return docs.select("doc_id", "lang").join(F.broadcast(ranks)).select("doc_id", place.alias("topic"), F.lit(1.0).alias("prob"))
