"""Queries: the surrounding relational operators, over the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from phrasecat.functions import sqlfuncs
from phrasecat.operators import relational as R
from phrasecat.oracles import sql as S
from phrasecat.oracles.text import coded, docs, query, r6
from phrasecat.sources import logline
from phrasecat.sources.io import read_table


def events(spark, d, *cols):
    e = read_table(spark, d, "events", list(cols) or None)
    return e.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in e.columns else e  # the files hold time without a zone


# filters


@query("SELECT doc_id, n_chars FROM documents WHERE n_chars < 200 AND lang = 'en'")
def filter_short_texts(spark, d):
    return read_table(spark, d, "documents", ["doc_id", "n_chars", "lang"]).filter("n_chars < 200 AND lang = 'en'").select("doc_id", "n_chars")


@query("SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderpriority IN ('1-URGENT', '2-HIGH')")
def filter_priority_tickets(spark, d):
    return read_table(spark, d, "orders", ["o_orderkey", "o_orderpriority"]).filter(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"))


@query(r"SELECT doc_id FROM documents WHERE regexp_matches(text, '#{2,}|\*{2,}|&{2,}')")
def filter_regex_markers(spark, d):
    return docs(spark, d).filter(F.col("text").rlike(r"#{2,}|\*{2,}|&{2,}")).select("doc_id")


@query("SELECT d.doc_id, l.quality IS NOT DISTINCT FROM l.toxic AS same FROM documents d LEFT JOIN labels l USING (doc_id)")
def filter_null_safe(spark, d):
    return docs(spark, d).select("doc_id").join(read_table(spark, d, "labels"), "doc_id", "left").select("doc_id", F.col("quality").eqNullSafe(F.col("toxic")).alias("same"))


@query("SELECT event_id FROM events WHERE ts >= (SELECT min(ts) FROM events) AND ts < (SELECT min(ts) FROM events) + INTERVAL 6 DAY")
def filter_six_days(spark, d):
    e = events(spark, d, "event_id", "ts")
    start = e.agg(F.min("ts").alias("t0"))
    return e.join(F.broadcast(start), (e.ts >= start.t0) & (e.ts < start.t0 + F.expr("INTERVAL 6 DAYS"))).select("event_id")


# joins


@query("SELECT doc_id, lang, quality, toxic FROM documents JOIN labels USING (doc_id)")
def join_labels(spark, d):
    return read_table(spark, d, "documents", ["doc_id", "lang"]).join(read_table(spark, d, "labels"), "doc_id").select("doc_id", "lang", "quality", "toxic")


@query("SELECT n_name, r_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY n_name, r_name")
def join_broadcast(spark, d):
    n, r = read_table(spark, d, "nation"), read_table(spark, d, "region")  # 25 and 5 rows at every scale
    s = read_table(spark, d, "supplier", ["s_suppkey", "s_nationkey"])
    joined = s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
    return joined.groupBy("n_name", "r_name").agg(F.count("*").alias("suppliers"))


@query("SELECT o_orderkey, count(l_orderkey) AS lines FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def join_left_outer(spark, d):
    o, li = read_table(spark, d, "orders", ["o_orderkey"]), read_table(spark, d, "lineitem", ["l_orderkey"])
    counts = li.groupBy("l_orderkey").agg(F.count("*").alias("lines"))  # aggregated before the join
    return o.join(counts, o.o_orderkey == counts.l_orderkey, "left").select("o_orderkey", F.coalesce("lines", F.lit(0).cast("long")).alias("lines"))


@query("SELECT coalesce(d.doc_id, p.page_id) AS id, d.doc_id IS NULL AS only_page, p.page_id IS NULL AS only_doc FROM documents d FULL JOIN pages p ON d.doc_id = p.page_id")
def join_full_outer(spark, d):
    a, b = read_table(spark, d, "documents", ["doc_id"]), read_table(spark, d, "pages", ["page_id"])
    return a.join(b, a.doc_id == b.page_id, "full").select(F.coalesce("doc_id", "page_id").alias("id"), F.col("doc_id").isNull().alias("only_page"), F.col("page_id").isNull().alias("only_doc"))


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def join_semi(spark, d):
    c, o = read_table(spark, d, "customer", ["c_custkey"]), read_table(spark, d, "orders", ["o_custkey", "o_orderpriority"]).filter("o_orderpriority = '1-URGENT'")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi")


@query("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE doc_id IS NOT NULL)")
def join_anti(spark, d):
    return read_table(spark, d, "documents", ["doc_id"]).join(read_table(spark, d, "labels", ["doc_id"]), "doc_id", "left_anti")


@query(f"WITH {S.codes(32)}, h AS (SELECT DISTINCT code FROM codes) SELECT CAST(bit_count(xor(x.code, y.code)) AS INTEGER) AS distance, count(*) AS pairs FROM h x JOIN h y ON x.code < y.code GROUP BY 1")
def join_theta(spark, d):
    c = coded(spark, d).select("code").distinct()
    a, b = c.select(F.col("code").alias("a")), c.select(F.col("code").alias("b"))
    return a.join(b, F.col("a") < F.col("b")).groupBy(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))).alias("distance")).agg(F.count("*").alias("pairs"))


@query(
    "SELECT a.event_id, b.event_id AS r_event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.event_type = 'error' AND a.event_type <> 'error' AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000"
)
def join_range(spark, d):
    e = events(spark, d, "event_id", "user_id", "ts", "event_type")
    return R.near_in_time(e.filter("event_type != 'error'"), e.filter("event_type = 'error'").drop("event_type"), "user_id", "ts", 3600).select("event_id", "r_event_id")


@query(
    """SELECT p.event_id, (SELECT arg_max(e.event_id, (e.ts, e.event_id)) FROM events e WHERE e.user_id = p.user_id AND e.event_type = 'error' AND e.ts < p.ts) AS last_error
FROM events p WHERE p.event_type = 'purchase'"""
)
def join_as_of(spark, d):
    e = events(spark, d, "event_id", "user_id", "ts", "event_type")
    err = e.filter("event_type = 'error'").groupBy("user_id", "ts").agg(F.max("event_id").alias("error_id"))
    return R.as_of(e.filter("event_type = 'purchase'").select("event_id", "user_id", "ts"), err, "user_id", "ts", "error_id").select("event_id", F.col("last_").alias("last_error"))


@query("SELECT r_name, t.n_name FROM region r, LATERAL (SELECT n_name FROM nation n WHERE n.n_regionkey = r.r_regionkey ORDER BY n_name LIMIT 2) t")
def join_lateral(spark, d):
    r, n = read_table(spark, d, "region"), read_table(spark, d, "nation")
    best = n.filter(F.col("n_regionkey") == F.col("r_regionkey").outer()).orderBy("n_name").limit(2).select("n_name")
    return r.lateralJoin(best).select("r_name", "n_name")


# aggregates


@query("SELECT lang, count(DISTINCT source) AS sources, count(*) FILTER (n_chars > 2000) AS long_docs, max_by(doc_id, n_chars * 1000000 + doc_id) AS longest, min(n_chars) AS shortest FROM documents GROUP BY lang")
def agg_mixed(spark, d):
    t = read_table(spark, d, "documents", ["doc_id", "lang", "source", "n_chars"])
    return t.groupBy("lang").agg(
        F.count_distinct("source").alias("sources"), F.count_if(F.col("n_chars") > 2000).alias("long_docs"), F.max_by("doc_id", F.col("n_chars") * 1_000_000 + F.col("doc_id")).alias("longest"), F.min("n_chars").alias("shortest")
    )


@query("SELECT lang, round(quantile_cont(n_chars, 0.5), 6) AS median, round(quantile_cont(n_chars, 0.9), 6) AS p90 FROM documents GROUP BY lang")
def agg_percentile(spark, d):
    return read_table(spark, d, "documents", ["lang", "n_chars"]).groupBy("lang").agg(F.percentile("n_chars", F.lit(0.5)).alias("median"), F.percentile("n_chars", F.lit(0.9)).alias("p90")).select("lang", *r6("median", "p90"))


@query("SELECT conv_id, string_agg(role, '>' ORDER BY turn, role) AS roles, count(*) AS turns FROM conversations GROUP BY conv_id")
def agg_ordered_list(spark, d):
    c = read_table(spark, d, "conversations", ["conv_id", "turn", "role"]).groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role"))).alias("t"), F.count("*").alias("turns"))
    return c.select("conv_id", F.array_join(F.col("t.role"), ">").alias("roles"), "turns")


def _sets(kind: str, clause: str):
    def run(spark, d):
        t = read_table(spark, d, "documents", ["doc_id", "lang", "source"]).join(read_table(spark, d, "labels", ["doc_id", "quality"]), "doc_id")
        t.createOrReplaceTempView("phrasecat_labelled")
        return spark.sql(f"SELECT lang, source, quality, count(*) AS n, grouping_id(lang, source, quality) AS gid FROM phrasecat_labelled GROUP BY {clause}")

    run.__name__ = f"agg_{kind}"
    gid = "CAST(grouping_id(lang, source, quality) AS BIGINT)"
    query(f"SELECT lang, source, quality, count(*) AS n, {gid} AS gid FROM documents JOIN labels USING (doc_id) GROUP BY {clause}")(run)


_sets("grouping_sets", "GROUPING SETS ((lang, source, quality), (lang), (source), ())")
_sets("cube", "CUBE (lang, source, quality)")
_sets("rollup", "ROLLUP (lang, source, quality)")


@query("SELECT source, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'es') AS es, count(*) FILTER (lang = 'fr') AS fr FROM documents GROUP BY source")
def agg_pivot(spark, d):
    return read_table(spark, d, "documents", ["source", "lang"]).groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).count().fillna(0)


@query("SELECT doc_id, 'quality' AS what, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def agg_unpivot(spark, d):
    return read_table(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "what", "value")


@query("SELECT l_returnflag, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem GROUP BY l_returnflag")
def agg_salted(spark, d):
    return R.salted_sum(read_table(spark, d, "lineitem", ["l_returnflag", "l_linenumber", "l_orderkey"]), "l_returnflag", "l_linenumber")


@query("SELECT o_orderpriority, count(*) AS n FROM orders GROUP BY o_orderpriority HAVING count(*) > 10")
def agg_having(spark, d):
    return read_table(spark, d, "orders", ["o_orderpriority"]).groupBy("o_orderpriority").agg(F.count("*").alias("n")).filter("n > 10")


@query()
def agg_sketches(spark, d):
    t = read_table(spark, d, "documents", ["lang", "source", "n_chars"])
    return t.groupBy("lang").agg(F.approx_count_distinct("source").alias("sources"), F.percentile_approx("n_chars", 0.5).alias("median"), F.expr("approx_top_k(source, 3)").alias("frequent"))


# windows


@query(
    """SELECT event_id, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id), v AS (PARTITION BY user_id ORDER BY event_type)"""
)
def window_ranking(spark, d):
    w, v = Window.partitionBy("user_id").orderBy("ts", "event_id"), Window.partitionBy("user_id").orderBy("event_type")
    return events(spark, d, "event_id", "user_id", "ts", "event_type").select(
        "event_id", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("quarter"),
        F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"),
    )


@query(
    """SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after2, epoch_us(ts) - epoch_us(lag(ts) OVER w) AS gap_us, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER w AS second
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"""
)
def window_analytic(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return events(spark, d, "event_id", "user_id", "ts").select(
        "event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after2"), (F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(w))).alias("gap_us"),
        F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(w).alias("second"),
    )


@query(
    """SELECT event_id, count(*) FILTER (event_type = 'error') OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS last10,
count(*) FILTER (event_type = 'error') OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS last_day FROM events"""
)
def window_frames(spark, d):
    hit = F.when(F.col("event_type") == "error", 1)
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-9, 0)
    day = Window.partitionBy("user_id").orderBy(F.unix_micros("ts")).rangeBetween(-86_400_000_000, 0)
    return events(spark, d, "event_id", "user_id", "ts", "event_type").select("event_id", F.count(hit).over(rows).alias("last10"), F.count(hit).over(day).alias("last_day"))


@query(
    """SELECT user_id, session, count(*) AS n FROM (SELECT user_id, CAST(sum(CASE WHEN gap IS NULL OR gap > 43200000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS session
FROM (SELECT *, epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS gap FROM events)) GROUP BY user_id, session"""
)
def window_sessions(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(w))
    e = events(spark, d, "event_id", "user_id", "ts").withColumn("gap", gap)
    s = e.withColumn("session", F.sum(F.when(F.col("gap").isNull() | (F.col("gap") > 43_200_000_000), 1).otherwise(0)).over(w))
    return s.groupBy("user_id", "session").agg(F.count("*").alias("n"))


# order, limits, sets, subqueries


@query("SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20 OFFSET 5")
def sort_top_k(spark, d):
    return read_table(spark, d, "documents", ["doc_id", "n_chars"]).orderBy(F.desc("n_chars"), "doc_id").offset(5).limit(20)


@query("SELECT source, doc_id, n_chars, rank FROM (SELECT source, doc_id, n_chars, CAST(row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS INTEGER) AS rank FROM documents) WHERE rank <= 3")
def sort_top_k_per_group(spark, d):
    return R.top_k_per_group(read_table(spark, d, "documents", ["source", "doc_id", "n_chars"]), ["source"], [F.desc("n_chars"), F.col("doc_id")], 3)


VOCAB = "v AS (SELECT lang, unnest(list_distinct(regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+'))) AS word FROM documents)"


def _vocab(spark, d, lang):
    from phrasecat.functions.textprep import words_of

    return docs(spark, d).filter(F.col("lang") == lang).select(F.explode(words_of(F.col("text"))).alias("word")).distinct()


@query(f"WITH {VOCAB} SELECT word FROM v WHERE lang = 'en' INTERSECT SELECT word FROM v WHERE lang = 'fr'")
def set_intersect(spark, d):
    return _vocab(spark, d, "en").intersect(_vocab(spark, d, "fr"))


@query(f"WITH {VOCAB} SELECT word FROM v WHERE lang = 'es' EXCEPT SELECT word FROM v WHERE lang = 'fr'")
def set_except(spark, d):
    return _vocab(spark, d, "es").exceptAll(_vocab(spark, d, "fr"))


@query("SELECT doc_id AS id, 'document' AS kind FROM documents UNION ALL SELECT item_id, 'benchmark' FROM benchmark UNION ALL SELECT page_id, 'page' FROM pages")
def set_union(spark, d):
    part = lambda t, c, k: read_table(spark, d, t, [c]).select(F.col(c).alias("id"), F.lit(k).alias("kind"))
    return part("documents", "doc_id", "document").unionByName(part("benchmark", "item_id", "benchmark")).unionByName(part("pages", "page_id", "page"))


@query("SELECT doc_id FROM documents WHERE n_chars > (SELECT avg(n_chars) FROM documents)")
def subquery_scalar(spark, d):
    read_table(spark, d, "documents", ["doc_id", "n_chars"]).createOrReplaceTempView("phrasecat_docs")
    return spark.sql("SELECT doc_id FROM phrasecat_docs WHERE n_chars > (SELECT avg(n_chars) FROM phrasecat_docs)")


RECURSIVE = """WITH RECURSIVE first AS (SELECT source, lang, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY source, lang),
r(source, lang, n, x) AS (SELECT source, lang, CAST(1 AS BIGINT), chars FROM first UNION ALL SELECT source, lang, n + 1, x * 2 FROM r WHERE n < 20) SELECT source, lang, n, x FROM r"""


@query(RECURSIVE)
def subquery_recursive(spark, d):
    """Doubling by recursion, twenty steps from each group of the documents table."""
    return spark.sql(RECURSIVE.replace("FROM documents", "FROM {documents}"), documents=read_table(spark, d, "documents", ["source", "lang", "n_chars"]))


# scalars and the SQL surface


@query(
    """SELECT event_id, CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, epoch_us(ts) AS us, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, round(ln(abs(value) + 1), 6) AS lv, round(pow(value / 10, 2), 4) AS p2,
upper(event_type) AS up, CAST(levenshtein(event_type, 'error') AS INTEGER) AS lev, md5(event_type) AS h, CAST(bit_count(user_id) AS INTEGER) AS bc, CAST(user_id % 7 AS BIGINT) AS m7 FROM events"""
)
def scalar_mixed(spark, d):
    return events(spark, d).select(
        "event_id", F.date_trunc("day", "ts").alias("day"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.from_json("props", "k int")["k"].alias("k"), F.round(F.log(F.abs("value") + 1), 6).alias("lv"),
        F.round(F.pow(F.col("value") / 10, 2), 4).alias("p2"), F.upper("event_type").alias("up"), F.levenshtein("event_type", F.lit("error")).alias("lev"), F.md5("event_type").alias("h"), F.bit_count("user_id").alias("bc"),
        F.pmod("user_id", F.lit(7)).cast("long").alias("m7"),
    )


ITEM_WORDS = "w AS (SELECT item_id, regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+') AS ws FROM benchmark)"


@query(
    f"""WITH {ITEM_WORDS} SELECT item_id, CAST(len(ws) AS INTEGER) AS n, CAST(len(list_distinct(ws)) AS INTEGER) AS distinct_words, array_to_string(list_slice(ws, 1, 3), '-') AS head,
CAST(len(list_filter(ws, lambda x: length(x) > 3)) AS INTEGER) AS longish, CAST(list_sum(list_transform(ws, lambda x: length(x))) AS BIGINT) AS letters FROM w"""
)
def scalar_arrays(spark, d):
    from phrasecat.functions.textprep import words_of

    w = read_table(spark, d, "benchmark").select("item_id", words_of(F.col("text")).alias("ws"))
    return w.select(
        "item_id", F.size("ws").alias("n"), F.size(F.array_distinct("ws")).alias("distinct_words"), F.array_join(F.slice("ws", 1, 3), "-").alias("head"), F.size(F.filter("ws", lambda x: F.length(x) > 3)).alias("longish"),
        F.aggregate("ws", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("letters"),
    )


@query(
    f"""WITH {ITEM_WORDS}, p AS (SELECT a.item_id AS a, b.item_id AS b, list_distinct(a.ws) AS x, list_distinct(b.ws) AS y FROM w a JOIN w b ON b.item_id = a.item_id + 1)
SELECT a, b, round(CAST(len(list_intersect(x, y)) AS DOUBLE) / len(list_distinct(list_concat(x, y))), 6) AS j FROM p"""
)
def scalar_jaccard(spark, d):
    from phrasecat.functions.textprep import words_of

    w = read_table(spark, d, "benchmark").select("item_id", words_of(F.col("text")).alias("ws"))
    n = w.select((F.col("item_id") - 1).alias("a"), F.col("item_id").alias("b"), F.col("ws").alias("vs"))
    return w.join(n, w.item_id == n.a).select("a", "b", F.round(R.jaccard(F.col("ws"), F.col("vs")), 6).alias("j"))


@query("SELECT a.doc_id, CAST(bit_count(xor(a.doc_id, CAST(a.n_chars AS BIGINT))) AS INTEGER) AS d FROM documents a")
def sql_hamming_function(spark, d):
    sqlfuncs.register(spark)
    read_table(spark, d, "documents", ["doc_id", "n_chars"]).createOrReplaceTempView("phrasecat_docs")
    return spark.sql("SELECT doc_id, hamming(doc_id, n_chars) AS d FROM phrasecat_docs")


@query(f"WITH {S.phrases('benchmark', key='item_id')} SELECT doc_id AS item_id, CAST(pos AS INTEGER) AS pos, phrase FROM phr")
def sql_split_phrases(spark, d):
    sqlfuncs.register(spark)
    read_table(spark, d, "benchmark").createOrReplaceTempView("phrasecat_items")
    return spark.sql("SELECT item_id, p.pos, p.phrase FROM phrasecat_items, LATERAL split_phrases(text) p")


@query("SELECT event_id AS doc_id, event_type || ' handler unit ' || (user_id % 17) || ' took ' || (event_id * 37 % 1000) || ' ms' AS text, event_type AS label FROM events")
def source_logline(spark, d):
    """Events written as log lines in the shared folder, read back by the Python data source."""
    logline.register(spark)
    return logline.load(events(spark, d, "event_id", "user_id", "event_type"))
