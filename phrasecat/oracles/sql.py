"""Pieces of DuckDB SQL that the queries' twins are put together from."""

from __future__ import annotations

from phrasecat.functions.textprep import LANGUAGES, stopwords
from phrasecat.sources.corpora import CATEGORY_SQL, RARE, RARE_LINES, line_sql

TOKEN = r"[\p{L}\p{N}]+|[^\p{L}\p{N} ]"


def listed(words) -> str:
    return ", ".join("'" + w.replace("'", "''") + "'" for w in words)


def phrases(source: str = "documents", languages: tuple[str, ...] = LANGUAGES, key: str = "doc_id", text: str = "text") -> str:
    """CTEs marked, phr(doc_id, pos, phrase): candidate phrases with their places."""
    return f"""marked AS (SELECT {key} AS doc_id, list_transform(regexp_extract_all(lower(coalesce({text}, '')), '{TOKEN}'),
  lambda t: CASE WHEN t IN ({listed(stopwords(languages))}) OR NOT regexp_matches(t, '^[\\p{{L}}\\p{{N}}]') THEN chr(1) ELSE t END) AS m FROM {source}),
cut AS (SELECT doc_id, list_filter(list_transform(string_split(array_to_string(m, ' '), chr(1)), lambda p: trim(p, ' ')), lambda p: p <> '') AS r FROM marked),
phr AS (SELECT doc_id, unnest(r) AS phrase, generate_subscripts(r, 1) - 1 AS pos FROM cut)"""


STATS = """pw AS (SELECT doc_id, pos, string_split(phrase, ' ') AS ws FROM phr),
each AS (SELECT doc_id, ws, unnest(ws) AS word FROM pw),
stats AS (SELECT doc_id, word, count(*) AS freq, CAST(sum(len(ws)) AS BIGINT) AS deg FROM each GROUP BY doc_id, word)"""


def scores(metric: str) -> str:
    """CTEs ws, ps(doc_id, phrase, n_occ, s_intra)."""
    value = {"ratio": "CAST(deg AS DOUBLE) / freq", "degree": "CAST(deg AS DOUBLE)", "frequency": "CAST(freq AS DOUBLE)"}[metric]
    return f"""ws AS (SELECT doc_id, word, {value} AS ws FROM stats),
occ AS (SELECT doc_id, phrase, count(*) AS n_occ FROM phr GROUP BY doc_id, phrase),
ow AS (SELECT doc_id, phrase, n_occ, unnest(string_split(phrase, ' ')) AS word FROM occ),
ps AS (SELECT doc_id, phrase, any_value(n_occ) AS n_occ, sum(ws) AS s_intra FROM ow JOIN ws USING (doc_id, word) GROUP BY doc_id, phrase)"""


def event_logs(mode: str) -> str:
    """A query for the log lines (doc_id, text, label)."""
    return f"""SELECT event_id AS doc_id, {line_sql(mode)} AS text, label FROM (SELECT event_id, k % 10 AS slot, h % 3 AS sentence, (h >> 3) % 8 AS part, (h >> 8) % 6 AS actor,
  CASE WHEN event_id IN (SELECT event_id FROM events WHERE event_type = 'error' ORDER BY event_id LIMIT {RARE_LINES}) THEN '{RARE}' ELSE {CATEGORY_SQL} END AS label
  FROM (SELECT *, coalesce(TRY_CAST(json_extract_string(props, '$.k') AS INTEGER), 0) AS k, CAST('0x' || substr(md5(CAST(event_id AS VARCHAR)), 1, 8) AS BIGINT) AS h FROM events))"""


def bits(column: str, weight: str, n_bits: int, key: str = "doc_id") -> str:
    """The SELECT list of votes and the code expression over halves h0, h1."""
    vote = ", ".join(f"sum(CASE WHEN (h{b // 32} >> {b % 32}) & 1 = 1 THEN {weight} ELSE -{weight} END) AS v{b}" for b in range(n_bits))
    total = " + ".join(f"CASE WHEN v{b} > 0 THEN CAST({1 << b} AS HUGEINT) ELSE 0 END" for b in range(n_bits))
    halves = ", ".join(f"CAST('0x' || substr(md5({column}), {8 * i + 1}, 8) AS BIGINT) AS h{i}" for i in range(-(-n_bits // 32)))
    signed = f"CAST(CASE WHEN {total} >= 9223372036854775808 THEN {total} - 18446744073709551616 ELSE {total} END AS BIGINT)" if n_bits > 62 else f"CAST({total} AS BIGINT)"
    return halves, vote, signed


def codes(n_bits: int = 32, source: str = "documents", metric: str = "degree") -> str:
    """CTEs down to codes(doc_id, code) of scored phrases, by md5."""
    halves, vote, total = bits("phrase", "w", n_bits)
    return f"""{phrases(source)}, {STATS}, {scores(metric)},
hv AS (SELECT doc_id, CAST(round(s_intra * 1000000) AS BIGINT) AS w, {halves} FROM ps),
votes AS (SELECT doc_id, {vote} FROM hv GROUP BY doc_id),
coded AS (SELECT doc_id, {total} AS code FROM votes),
codes AS (SELECT d.doc_id, coalesce(code, 0) AS code FROM (SELECT doc_id FROM {source}) d LEFT JOIN coded USING (doc_id))"""


def single_link(bits_: int) -> str:
    """CTEs hist, near, reach, clusters(code, cluster): components of codes within ``bits_``, named by their least code."""
    return f"""hist AS (SELECT code, count(*) AS weight FROM codes GROUP BY code),
near AS (SELECT a.code AS a, b.code AS b FROM hist a JOIN hist b ON a.code <> b.code AND bit_count(xor(a.code, b.code)) <= {bits_}),
reach AS (SELECT code, code AS r FROM hist UNION SELECT reach.code, near.b FROM reach JOIN near ON near.a = reach.r),
clusters AS (SELECT code, min(r) AS cluster FROM reach GROUP BY code),
assigned AS (SELECT doc_id, code, cluster FROM codes JOIN clusters USING (code))"""


SILHOUETTE = """dist AS (SELECT x.doc_id, x.cluster, y.cluster AS c2, avg(bit_count(xor(x.code, y.code))) AS m FROM assigned x JOIN assigned y ON x.doc_id <> y.doc_id GROUP BY ALL),
ab AS (SELECT doc_id, cluster, max(CASE WHEN c2 = cluster THEN m END) AS a, min(CASE WHEN c2 <> cluster THEN m END) AS b FROM dist GROUP BY doc_id, cluster),
pts AS (SELECT doc_id, cluster, a, b, CASE WHEN b IS NULL THEN NULL WHEN a IS NULL THEN 0.0 WHEN greatest(a, b) = 0 THEN 0.0 ELSE (b - a) / greatest(a, b) END AS s FROM ab)"""
