"""The experiment workloads on the given tables, each a report as a DataFrame.

All run at the published settings (PipelineSpec's defaults: 100 sweeps, 100 walk steps with a stop at a change below 1e-9).  A
corpus is fitted once per session and setting; reports on the same fit share its settled tables.
"""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from phrasecat.baselines import ablations, bow, euclid
from phrasecat.operators import evaluate, hac, silhouette, simhash
from phrasecat.plans import pipeline as P
from phrasecat.sources import corpora
from phrasecat.sources.io import read_table, settle
from phrasecat.topicmodel.model import TopicSpec

PUBLISHED = P.PipelineSpec()
#: A short run for unit tests.
QUICK = P.PipelineSpec(sweeps=6, burn_in=3, rank_iters=20, topics=TopicSpec(num_topics=5))
LOG_CUT, TICKET_CUT = 0.37, 0.2
KS = (4, 5, 6, 7, 8, 9, 10)

CORPORA = {
    "logs-keyword": lambda s, d: corpora.event_logs(s, d, "keyword"),
    "logs-masked": lambda s, d: corpora.event_logs(s, d, "masked"),
    "tickets": corpora.tickets,
    "order-tickets": corpora.order_tickets,
    "documents": corpora.documents,
    "pages": corpora.page_text,
}
_FITS: dict = {}


def fitted(spark: SparkSession, sf_dir: str, name: str, spec: P.PipelineSpec = PUBLISHED) -> tuple[DataFrame, P.Result]:
    """The corpus and its run, once per session, tables and setting."""
    key = (spark.sparkContext.applicationId, sf_dir, name, spec)
    if key not in _FITS:
        corpus = CORPORA[name](spark, sf_dir)
        _FITS[key] = corpus, P.run(corpus, spec)
    return _FITS[key]


def cells_of(result: P.Result, truth: DataFrame) -> DataFrame:
    return settle(evaluate.contingency(result.assigned, truth), "cells")


def log_accuracy(spark: SparkSession, sf_dir: str, mode: str = "masked", spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """Logs against their categories at the log cut-off: accuracy with cluster count and the majority class's share."""
    logs, result = fitted(spark, sf_dir, f"logs-{mode}", spec.with_(cut=LOG_CUT))
    return evaluate.accuracy(cells_of(result, logs)).withColumn("mode", F.lit(mode))


#: Categories that the published table counts together.
LABEL_GROUPS = {"alert": "alert+status", "status": "alert+status", "notice": "notice+debug", "debug": "notice+debug"}


def log_group_table(spark: SparkSession, sf_dir: str, spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """The accuracy table by groups of categories (clusters belong to their majority's group), with its Overall row."""
    logs, result = fitted(spark, sf_dir, "logs-masked", spec.with_(cut=LOG_CUT))
    cells = cells_of(result, logs)
    grouped = reduce(lambda c, kv: F.when(F.col("label") == kv[0], kv[1]).otherwise(c), LABEL_GROUPS.items(), F.col("label"))
    # a group's right clusters are those whose majority is one of its categories; every category belongs to a group, found or not
    owned = evaluate.majority(cells).withColumn("grp", grouped).select("grp", "cluster")
    members = cells.select("label").distinct().withColumn("grp", grouped)
    groups = members.join(owned, "grp", "left").select("grp", "cluster", "label")
    return evaluate.group_table(cells, groups, "label")


def log_rare_class(spark: SparkSession, sf_dir: str, spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """Is any cluster a class of ten lines' own?  Of each category: its lines, and of how many clusters it is the majority."""
    logs, result = fitted(spark, sf_dir, "logs-masked", spec.with_(cut=LOG_CUT))
    return evaluate.label_report(cells_of(result, logs))


def cut_sweep(spark: SparkSession, sf_dir: str, cuts: tuple[float, ...] = (0.1, 0.2, 0.3, 0.37, 0.45, 0.5), spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """Clusters, accuracy and silhouette by cut-off from one dendrogram: nothing before it runs again."""
    logs, result = fitted(spark, sf_dir, "logs-masked", spec.with_(cut=LOG_CUT))
    hist = settle(simhash.histogram(result.codes), "codes")
    tree = settle(hac.dendrogram(hist, spec.linkage, spec.n_bits), "dendrogram")
    rows = []
    for cut in cuts:
        assigned = settle(hac.assign(result.codes, hac.cut_distance(hist, tree, cut)), "assigned")
        acc = evaluate.accuracy(settle(evaluate.contingency(assigned, logs), "cells")).select("accuracy", "clusters", "majority_share")
        s = silhouette.average(silhouette.points(assigned, spec.n_bits)).select("silhouette")
        rows.append(acc.crossJoin(F.broadcast(s)).select(F.lit(cut).alias("cut"), "clusters", "accuracy", "majority_share", "silhouette"))  # one row each
    return reduce(DataFrame.union, rows)


def method_silhouettes(spark: SparkSession, sf_dir: str, name: str = "tickets", ks: tuple[int, ...] = KS, spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """(method, k, silhouette, in_codes, in_words) of two bag-of-words models and the pipeline.

    ``silhouette`` is in the method's own space, as published; ``in_codes`` and ``in_words`` judge all methods in one space: Hamming
    on the pipeline's codes, and Euclidean on the plain model's unit vectors.
    """
    corpus, result = fitted(spark, sf_dir, name, spec.with_(cut=TICKET_CUT))
    plain = euclid.Vectors(bow.bow(corpus, "plain"))
    codes = result.codes.select("doc_id", "code")
    hist = settle(simhash.histogram(codes), "codes")
    tree = settle(hac.dendrogram(hist, spec.linkage, spec.n_bits), "dendrogram")
    made = {
        "bow": bow.clustered(plain, list(ks)),
        "bow_domain": bow.clustered(bow.bow(corpus, "domain"), list(ks)),
        "pipeline": reduce(DataFrame.union, [hac.assign(codes, hac.cut_k(hist, tree, k)).select(F.lit(k).alias("k"), F.lit(None).cast("double").alias("silhouette"), "doc_id", "cluster") for k in ks]),
    }
    rows = settle(reduce(DataFrame.union, [df.select(F.lit(m).alias("method"), "k", "silhouette", "doc_id", F.col("cluster").cast("int").alias("cluster")) for m, df in made.items()]), "methods")
    own = rows.groupBy("method", "k").agg(F.first("silhouette").alias("own"))
    words = bow.judged(plain, rows)
    plain.close()
    inside = []
    for m in made:
        for k in ks:
            mine = rows.filter((F.col("method") == m) & (F.col("k") == k)).join(codes, "doc_id").select("doc_id", "code", "cluster")
            inside.append(silhouette.average(silhouette.points(mine, spec.n_bits)).select(F.lit(m).alias("method"), F.lit(k).alias("k"), F.col("silhouette").alias("in_codes")))
    both = own.join(reduce(DataFrame.union, inside), ["method", "k"]).join(words, ["method", "k"], "left")
    return settle(both.select("method", "k", F.coalesce("own", "in_codes").alias("silhouette"), "in_codes", "in_words"), "silhouettes")


def gains(scores: DataFrame) -> DataFrame:
    """(k, domain_over_plain, pipeline_over_plain, pipeline_over_domain): relative gains per k, in each method's own space."""
    a = evaluate.improvement(scores, "bow_domain", "bow").withColumnRenamed("gain", "domain_over_plain")
    b = evaluate.improvement(scores, "pipeline", "bow").withColumnRenamed("gain", "pipeline_over_plain")
    return a.join(b, "k").join(evaluate.improvement(scores, "pipeline", "bow_domain").withColumnRenamed("gain", "pipeline_over_domain"), "k")


def scored(spark: SparkSession, sf_dir: str, name: str = "tickets", spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """The silhouettes of a corpus, once per session."""
    key = (spark.sparkContext.applicationId, sf_dir, name, spec, "silhouettes")
    if key not in _FITS:
        _FITS[key] = method_silhouettes(spark, sf_dir, name, spec=spec)
    return _FITS[key]


def document_categories(spark: SparkSession, sf_dir: str, spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """Documents against language, source, quality and toxicity, with phrase and word codes from one fit."""
    docs, result = fitted(spark, sf_dir, "documents", spec.with_(cut=TICKET_CUT))
    labels = read_table(spark, sf_dir, "labels")
    truth = {
        "lang": docs.select("doc_id", F.col("lang").alias("label")), "source": docs.select("doc_id", F.col("source").alias("label")),
        "quality": labels.select("doc_id", F.col("quality").cast("string").alias("label")), "toxic": labels.select("doc_id", F.col("toxic").cast("string").alias("label")),
    }
    rows = []
    for unit in ("phrase", "word"):
        codes = result.codes if unit == "phrase" else settle(simhash.with_empty(P.code_features(result.features, spec.with_(feature_unit="word")), docs), "doc-codes")
        assigned = result.assigned if unit == "phrase" else settle(hac.assign(codes, P.clusters_of(codes, spec.with_(cut=TICKET_CUT))), "assigned")
        for name, t in truth.items():
            rows.append(evaluate.accuracy(settle(evaluate.contingency(assigned, t), "cells")).withColumn("unit", F.lit(unit)).withColumn("truth", F.lit(name)))
    return reduce(DataFrame.union, rows)


def order_ticket_priorities(spark: SparkSession, sf_dir: str, spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """Tickets made of orders against their priority, by the sampled linkage (their codes pass the bound of an exact dendrogram)."""
    tickets, result = fitted(spark, sf_dir, "order-tickets", spec.with_(cut=TICKET_CUT, linkage="sampled-average"))
    return evaluate.accuracy(cells_of(result, tickets))


def near_copies(spark: SparkSession, sf_dir: str, every: tuple[int, ...] = (0, 50, 20, 10, 5), cut: float = TICKET_CUT, n_bits: int = 32) -> DataFrame:
    """(every, documents, distance, unrelated, within): what the codes do to copies of all documents that lost every n-th word (0: none).

    ``distance``: mean Hamming distance of original and copy as a share of bits; ``unrelated``: that of neighbours by id;
    ``within``: share of copies within the cut.
    """
    from phrasecat.operators import intradoc

    docs = corpora.documents(spark, sf_dir).select("doc_id", "text")

    def coded(d: DataFrame) -> DataFrame:
        return settle(simhash.with_empty(simhash.codes(ablations.intradoc_only(intradoc.score_in_row(d)), n_bits), d).select("doc_id", "code"), "copies")

    plain, rows = coded(docs), []
    by_id = plain.select((F.col("doc_id") + 1).alias("doc_id"), F.col("code").alias("other"))
    far = plain.join(by_id, "doc_id").agg(F.avg(simhash.hamming(F.col("code"), F.col("other")) / n_bits).alias("unrelated"))
    for n in every:
        words = F.split(F.coalesce("text", F.lit("")), " ")
        copy = docs if not n else docs.withColumn("text", F.array_join(F.filter(words, lambda w, i: (i + 1) % n != 0), " "))
        d = simhash.hamming(F.col("code"), F.col("other")) / n_bits
        pairs = plain.join(coded(copy).withColumnRenamed("code", "other"), "doc_id")
        rows.append(pairs.agg(F.lit(n).alias("every"), F.count("*").alias("documents"), F.avg(d).alias("distance"), F.avg((d <= cut).cast("double")).alias("within")))
    return reduce(DataFrame.union, rows).crossJoin(F.broadcast(far)).select("every", "documents", "distance", "unrelated", "within")


def embedding_categories(spark: SparkSession, sf_dir: str, cuts: tuple[float, ...] = (0.2, 0.37, 0.45), n_bits: int = 32) -> DataFrame:
    """Given dense vectors through the same codes, clusters and measures: accuracy against their labels by cut-off."""
    vectors = read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("doc_id"), "embedding", F.col("label").cast("string").alias("label"))
    codes = settle(simhash.dense_codes(vectors, "embedding", n_bits), "doc-codes")
    hist = settle(simhash.histogram(codes), "codes")
    tree = settle(hac.dendrogram(hist, "average", n_bits), "dendrogram")
    rows = []
    for cut in cuts:
        cells = settle(evaluate.contingency(hac.assign(codes, hac.cut_distance(hist, tree, cut)), vectors), "cells")
        rows.append(evaluate.accuracy(cells).withColumn("cut", F.lit(cut)))
    return reduce(DataFrame.union, rows)


def convergence(spark: SparkSession, sf_dir: str, spec: P.PipelineSpec = PUBLISHED) -> DataFrame:
    """(stage, step, value): log likelihood by sweep, L1 change by walk step, of the log run."""
    _, result = fitted(spark, sf_dir, "logs-masked", spec.with_(cut=LOG_CUT))
    rows = [("log_likelihood", i, float(v)) for i, v in enumerate(result.trace)] + [("rank_change", i, float(v)) for i, v in enumerate(result.rank_trace)]
    return spark.createDataFrame(rows, "stage string, step int, value double")


def sampled_agreement(spark: SparkSession, sf_dir: str, sample: int = 100, cut: float = 0.3) -> DataFrame:
    """The sampled linkage against the exact one on the codes of all log lines: the indices, exact clusters as labels."""
    _, result = fitted(spark, sf_dir, "logs-masked", PUBLISHED.with_(cut=LOG_CUT))
    hist = settle(simhash.histogram(result.codes), "codes")
    exact = hac.assign(result.codes, hac.cut_distance(hist, settle(hac.dendrogram(hist), "dendrogram"), cut))
    near = hac.assign(result.codes, hac.sampled_clusters(hist, cut, sample=sample))
    cells = settle(evaluate.contingency(settle(near, "assigned"), exact.select("doc_id", F.col("cluster").cast("string").alias("label"))), "cells")
    sizes = cells.agg(F.count_distinct("cluster").alias("sampled_clusters"), F.count_distinct("label").alias("exact_clusters"))
    return evaluate.external_indices(cells).crossJoin(F.broadcast(sizes))  # one row each


def stage_costs(spark: SparkSession, sf_dir: str, name: str = "logs-masked", spec: P.PipelineSpec = QUICK) -> DataFrame:
    """(stage, rows, seconds): the cost counters of a run, every stage's rows observed while its table is written."""
    rows: list[tuple] = []
    began = time.perf_counter()
    P.run(CORPORA[name](spark, sf_dir), spec, costs=rows)
    rows.append(("whole run", None, time.perf_counter() - began))
    return spark.createDataFrame([(s, None if n is None else int(n), float(t)) for s, n, t in rows], "stage string, rows long, seconds double")
