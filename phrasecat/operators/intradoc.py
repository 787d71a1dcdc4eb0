"""Phase 1: candidate phrases and their scores from word statistics inside each document.

A word's degree is the sum of the lengths of the phrases it stands in, over its occurrences: its frequency plus its
co-occurrences with every other position, without any pair table.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from phrasecat.functions.textprep import LANGUAGES, breaks, mark_breaks, phrase_runs, stopwords, token_stream, words_of


@dataclass(frozen=True)
class DelimiterSpec:
    """What ends a phrase, and the guards on phrases."""

    languages: tuple[str, ...] = LANGUAGES
    markers: tuple[str, ...] = ()
    number_policy: str = "keep"
    min_word_len: int = 1
    max_phrase_words: int | None = None

    @property
    def stops(self) -> tuple[str, ...]:
        return stopwords(self.languages)


def runs(text: Column, spec: DelimiterSpec) -> Column:
    """A text's candidate phrases in order; over-long ones are chopped into pieces of the greatest length allowed."""
    found = phrase_runs(mark_breaks(token_stream(text), spec.stops, spec.markers, spec.number_policy, spec.min_word_len))
    if spec.max_phrase_words:
        n = spec.max_phrase_words
        pieces = F.transform(found, lambda p: F.regexp_extract_all(p, F.lit(rf"(?:[^ ]+(?: |$)){{1,{n}}}"), F.lit(0)))
        found = F.transform(F.flatten(pieces), lambda p: F.trim(p))
    return found


def candidates(corpus: DataFrame, spec: DelimiterSpec = DelimiterSpec()) -> DataFrame:
    """(doc_id, pos, phrase, words): every occurrence; a map over rows, no shuffle."""
    out = corpus.select("doc_id", F.posexplode(runs(F.col("text"), spec)).alias("pos", "phrase"))
    return out.withColumn("words", F.split("phrase", " "))


def kept_words(corpus: DataFrame, spec: DelimiterSpec = DelimiterSpec()) -> DataFrame:
    """(doc_id, word): every occurrence of the words that stand in candidate phrases, without making the phrases."""
    return corpus.select("doc_id", F.explode(words_of("text")).alias("word")).filter(~breaks(F.col("word"), spec.stops, spec.markers, spec.number_policy, spec.min_word_len))


def word_stats(phrases: DataFrame, distinct_only: bool = False) -> DataFrame:
    """(doc_id, word, freq, deg)."""
    each = phrases.select("doc_id", "words", F.explode("words").alias("word"))
    degree = F.size(F.filter("words", lambda x: x != F.col("word"))) + 1 if distinct_only else F.size("words")
    return each.groupBy("doc_id", "word").agg(F.count("*").alias("freq"), F.sum(degree.cast("long")).alias("deg"))


def word_scores(stats: DataFrame, metric: str = "ratio") -> DataFrame:
    """(doc_id, word, ws): degree per frequency, degree, or frequency."""
    score = {"ratio": F.col("deg") / F.col("freq"), "degree": F.col("deg").cast("double"), "frequency": F.col("freq").cast("double")}[metric]
    return stats.select("doc_id", "word", score.alias("ws"))


def phrase_scores(phrases: DataFrame, ws: DataFrame) -> DataFrame:
    """(doc_id, phrase, words, n_occ, s_intra): a phrase's score is the sum of its words' scores."""
    each = phrases.groupBy("doc_id", "phrase").agg(F.count("*").alias("n_occ"))
    words = each.select("doc_id", "phrase", "n_occ", F.explode(F.split("phrase", " ")).alias("word"))
    out = words.join(ws, ["doc_id", "word"]).groupBy("doc_id", "phrase").agg(F.first("n_occ").alias("n_occ"), F.sum("ws").alias("s_intra"))
    return out.select("doc_id", "phrase", F.split("phrase", " ").alias("words"), "n_occ", "s_intra")


def scored(corpus: DataFrame, spec: DelimiterSpec = DelimiterSpec(), metric: str = "ratio") -> DataFrame:
    """Phase 1 in relational form, partitioned once by doc_id."""
    phrases = candidates(corpus, spec)
    return phrase_scores(phrases, word_scores(word_stats(phrases), metric))


def score_in_row(corpus: DataFrame, spec: DelimiterSpec = DelimiterSpec(), metric: str = "ratio") -> DataFrame:
    """The same scores without a shuffle: phrases are cut by built-in functions, counted per row batch in Arrow.

    The path for large corpora; a document is held once by its task.
    """
    kind = dict(corpus.dtypes)["doc_id"]
    schema = pa.schema([("doc_id", pa.int64()), ("phrase", pa.string()), ("n_occ", pa.int64()), ("s_intra", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, phrase, n_occ, score = [], [], [], []
            for doc, found in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                times = Counter(found)
                freq: Counter[str] = Counter()
                deg: Counter[str] = Counter()
                cut = {p: p.split(" ") for p in times}
                for p, n in times.items():
                    words = cut[p]
                    for w, k in Counter(words).items():
                        freq[w] += n * k
                        deg[w] += n * k * len(words)
                ws = {w: deg[w] / freq[w] if metric == "ratio" else float(deg[w] if metric == "degree" else freq[w]) for w in freq}
                for p, n in times.items():
                    ids.append(doc)
                    phrase.append(p)
                    n_occ.append(n)
                    score.append(sum(ws[w] for w in cut[p]))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(phrase, pa.string()), pa.array(n_occ, pa.int64()), pa.array(score, pa.float64())], schema=schema)

    cut = corpus.select(F.col("doc_id").cast("long").alias("doc_id"), runs(F.col("text"), spec).alias("runs"))
    out = cut.mapInArrow(run, "doc_id long, phrase string, n_occ long, s_intra double")
    return out.select(F.col("doc_id").cast(kind).alias("doc_id"), "phrase", F.split("phrase", " ").alias("words"), "n_occ", "s_intra")


def top_candidates(scores: DataFrame, n: int | None = None, frac: float | None = None) -> DataFrame:
    """Each document's best phrases, ties by phrase."""
    by = Window.partitionBy("doc_id").orderBy(F.desc("s_intra"), "phrase")
    ranked = scores.withColumn("rank", F.row_number().over(by))
    if frac is not None:
        ranked = ranked.withColumn("of", F.count("*").over(Window.partitionBy("doc_id"))).filter(F.col("rank") <= F.ceil(F.col("of") * frac)).drop("of")
    return ranked.filter(F.col("rank") <= n) if n is not None else ranked


def length_bias(scores: DataFrame) -> DataFrame:
    """Mean score by phrase length: long phrases win, which is why later phases refine."""
    return scores.groupBy(F.size("words").cast("long").alias("len")).agg(F.avg("s_intra").alias("avg_s"), F.count("*").alias("n"))
