"""Bag-of-words baselines: plain and with domain knowledge; stemming, stem completion, unit vectors, exact clustering."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from phrasecat.baselines import euclid
from phrasecat.functions.textprep import LANGUAGES, masked, stopwords, words_of
from phrasecat.operators import pairs
from phrasecat.sources.io import settle

#: Suffixes the simple stemmer cuts, longest first, from words of at least five letters.
SUFFIXES = ("ements", "ement", "ations", "ation", "ments", "ment", "ingly", "edly", "ings", "ions", "ing", "ion", "ies", "ed", "ly", "es", "en", "s")


def suffix_stem(word: Column) -> Column:
    """The word without its longest listed suffix, at least three letters kept."""
    return F.regexp_replace(word, "^(.{3,}?)(" + "|".join(SUFFIXES) + ")$", "$1")


def porter(word: str) -> str:
    """The published five-step English suffix stripper, for lower-case ASCII words; others stay."""
    if len(word) < 3 or not (word.isascii() and word.isalpha()):
        return word

    def kinds(w: str) -> str:
        out = ""
        for i, ch in enumerate(w):
            out += "v" if ch in "aeiou" or (ch == "y" and i and out[i - 1] == "c") else "c"
        return out

    def measure(w: str) -> int:
        return kinds(w).count("vc")

    def short_end(w: str) -> bool:
        return len(w) > 2 and kinds(w)[-3:] == "cvc" and w[-1] not in "wxy"

    def swap(w: str, rules: tuple, least: int) -> str:
        for old, new in rules:
            if w.endswith(old):
                return w[: len(w) - len(old)] + new if measure(w[: len(w) - len(old)]) > least else w
        return w

    w = word
    for old, new in (("sses", "ss"), ("ies", "i"), ("ss", "ss"), ("s", "")):
        if w.endswith(old):
            w = w[: len(w) - len(old)] + new
            break
    if w.endswith("eed"):
        w = w[:-1] if measure(w[:-3]) > 0 else w
    else:
        for old in ("ed", "ing"):
            if w.endswith(old) and "v" in kinds(w[: -len(old)]):
                w = w[: -len(old)]
                if w.endswith(("at", "bl", "iz")):
                    w += "e"
                elif len(w) > 1 and w[-1] == w[-2] and kinds(w)[-1] == "c" and w[-1] not in "lsz":
                    w = w[:-1]
                elif measure(w) == 1 and short_end(w):
                    w += "e"
                break
    if w.endswith("y") and "v" in kinds(w[:-1]):
        w = w[:-1] + "i"
    # The suffix pairs of steps two and three
    w = swap(w, (("ational", "ate"), ("tional", "tion"), ("enci", "ence"), ("anci", "ance"), ("izer", "ize"), ("abli", "able"), ("alli", "al"), ("entli", "ent"), ("eli", "e"), ("ousli", "ous"), ("ization", "ize"), ("ation", "ate"), ("ator", "ate"), ("alism", "al"), ("iveness", "ive"), ("fulness", "ful"), ("ousness", "ous"), ("aliti", "al"), ("iviti", "ive"), ("biliti", "ble")), 0)
    w = swap(w, (("icate", "ic"), ("ative", ""), ("alize", "al"), ("iciti", "ic"), ("ical", "ic"), ("ful", ""), ("ness", "")), 0)
    # The suffixes of step four
    for old in ("ement", "ance", "ence", "able", "ible", "ment", "ant", "ent", "ism", "ate", "iti", "ous", "ive", "ize", "ion", "al", "er", "ic", "ou"):
        if w.endswith(old):
            rest = w[: len(w) - len(old)]
            if measure(rest) > 1 and (old != "ion" or rest[-1:] in ("s", "t")):
                w = rest
            break
    if w.endswith("e") and (measure(w[:-1]) > 1 or (measure(w[:-1]) == 1 and not short_end(w[:-1]))):
        w = w[:-1]
    return w[:-1] if w.endswith("ll") and measure(w) > 1 else w


def porter_column(word: Column) -> Column:
    @F.pandas_udf("string")
    def stem(words: pd.Series) -> pd.Series:
        return words.map(porter)

    return stem(word)


def words(corpus: DataFrame, clean: str = "plain", synonyms: dict[str, str] | None = None, languages: tuple[str, ...] = LANGUAGES) -> DataFrame:
    """(doc_id, word, n): without stop words, punctuation and numbers; ``domain`` also masks mail boxes, hosts, phones and markers and folds synonyms."""
    text = F.coalesce("text", F.lit(""))
    each = corpus.select("doc_id", F.explode(words_of(masked(text) if clean == "domain" else text)).alias("word"))
    each = each.filter(~F.col("word").isin(*stopwords(languages)) & ~F.col("word").rlike(r"\p{N}"))
    if clean == "domain" and synonyms:
        fold = F.create_map(*[F.lit(x) for kv in sorted(synonyms.items()) for x in kv])
        each = each.withColumn("word", F.coalesce(F.try_element_at(fold, F.col("word")), F.col("word")))
    return each.groupBy("doc_id", "word").agg(F.count("*").alias("n"))


def stems(bag: DataFrame, kind: str = "suffix") -> DataFrame:
    """(word, stem, total) over the distinct vocabulary, so the stemmer runs once a word."""
    vocab = bag.groupBy("word").agg(F.sum("n").alias("total"))
    return vocab.withColumn("stem", suffix_stem(F.col("word")) if kind == "suffix" else porter_column(F.col("word"))).select("word", "stem", "total")


def complete_stems(stemmed: DataFrame) -> DataFrame:
    """(stem, completed): the stem's most frequent original word, ties by word."""
    by = Window.partitionBy("stem").orderBy(F.desc("total"), "word")
    return stemmed.withColumn("r", F.row_number().over(by)).filter("r = 1").select("stem", F.col("word").alias("completed"))


def bow(corpus: DataFrame, clean: str = "plain", kind: str = "suffix", synonyms: dict[str, str] | None = None) -> DataFrame:
    """(doc_id, term, x): stemmed and completed terms, vectors of unit length."""
    bag = settle(words(corpus, clean, synonyms), "bag")  # read by every step below
    stemmed = settle(stems(bag, kind), "stems")
    names = stemmed.join(complete_stems(stemmed), "stem").select("word", F.col("completed").alias("term"))
    terms = settle(bag.join(names, "word").groupBy("doc_id", "term").agg(F.sum("n").alias("n")), "terms")
    norm = terms.groupBy("doc_id").agg(F.sqrt(F.sum((F.col("n") * F.col("n")).cast("double"))).alias("norm"))
    return terms.join(norm, "doc_id").select("doc_id", "term", (F.col("n") / F.col("norm")).alias("x"))


def pair_distances(vectors: DataFrame) -> DataFrame:
    """(a, b, d): Euclidean distances of unit vectors of documents a < b that share a term (all others are at sqrt 2)."""
    return pairs.dots(vectors, "term", "x").select("a", "b", F.sqrt(F.greatest(F.lit(0.0), 2 - 2 * F.col("dot"))).alias("d"))


def average_linkage(distance: np.ndarray, ks: list[int]) -> dict[int, np.ndarray]:
    """Labels of the flat clusterings with k clusters, from a full distance matrix."""
    return euclid.flat(len(distance), euclid.merges(distance.astype(float).copy(), np.ones(len(distance))), ks)


def silhouette_of(distance: np.ndarray, label: np.ndarray) -> float:
    """Mean silhouette; singletons score 0."""
    k = label.max() + 1
    member = np.eye(k)[label]
    n = member.sum(0)
    total = distance @ member
    own = total[np.arange(len(label)), label] / np.maximum(n[label] - 1, 1)
    mean = total / n
    mean[np.arange(len(label)), label] = np.inf
    other = mean.min(1)
    s = np.where(n[label] > 1, (other - own) / np.maximum(np.maximum(own, other), 1e-300), 0.0)
    return float(s.mean())


def clustered(vectors: DataFrame | euclid.Vectors, ks: list[int]) -> DataFrame:
    """(k, silhouette, doc_id, cluster): exact average linkage on Euclidean distances, for any number of documents."""
    v = vectors if isinstance(vectors, euclid.Vectors) else euclid.Vectors(vectors)
    labels = euclid.flat(len(v.ids), euclid.dendrogram(v), ks) if len(v.ids) else {}
    ks = sorted(labels)
    scores = dict(zip(ks, euclid.silhouettes(v, [labels[k] for k in ks]), strict=True)) if ks else {}
    if v is not vectors:
        v.close()
    # a row per document goes back, the clusterings side by side
    table = pa.table({"doc_id": pa.array(v.ids, pa.int64()), **{f"c{k}": pa.array(labels[k] + 1, pa.int32()) for k in ks}})
    wide = v.spark.createDataFrame(table, ", ".join(["doc_id long", *(f"c{k} int" for k in ks)]))
    made = [F.struct(F.lit(k).alias("k"), F.lit(scores[k]).alias("silhouette"), F.col(f"c{k}").alias("cluster")) for k in ks]
    each = F.array(*made) if made else F.lit(None).cast("array<struct<k:int,silhouette:double,cluster:int>>")
    return wide.select("doc_id", F.explode(each).alias("x")).select("x.k", "x.silhouette", "doc_id", "x.cluster")


def judged(vectors: DataFrame | euclid.Vectors, assigned: DataFrame) -> DataFrame:
    """(method, k, in_words): silhouettes of given clusterings (method, k, doc_id, cluster) in the space of these vectors."""
    v = vectors if isinstance(vectors, euclid.Vectors) else euclid.Vectors(vectors)
    names, labels, found = [], [], []
    for m, k in sorted(map(tuple, assigned.select("method", "k").distinct().collect())):  # a few
        got = assigned.filter((F.col("method") == m) & (F.col("k") == k)).select("doc_id", "cluster").toArrow()
        ids, cluster = got["doc_id"].to_numpy(), got["cluster"].to_numpy()
        known = np.isin(ids, v.ids)
        if known.any():
            label = np.full(len(v.ids), -1)
            label[np.searchsorted(v.ids, ids[known])] = np.unique(cluster[known], return_inverse=True)[1]
            names.append((m, int(k)))
            labels.append(label)
    if labels:
        found = euclid.silhouettes(v, labels)
    if v is not vectors:
        v.close()
    rows = [(m, k, s if x.max() else None) for (m, k), x, s in zip(names, labels, found, strict=True)]
    return v.spark.createDataFrame(rows, "method string, k int, in_words double")
