"""The whole path from text to category, as functions, saved stages, and a Spark ML estimator."""

from __future__ import annotations

import json
import time
from dataclasses import asdict, dataclass, field, replace

from pyspark.ml import Estimator, Model
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from phrasecat.baselines import ablations
from phrasecat.operators import categorize, hac, intradoc, phraserank, silhouette, simhash, wordrank
from phrasecat.operators.bits import bit_counts, to_clusters
from phrasecat.operators.intradoc import DelimiterSpec
from phrasecat.sources.io import save_stage, settle
from phrasecat.topicmodel import gibbs
from phrasecat.topicmodel import model as M


@dataclass(frozen=True)
class PipelineSpec:
    """All options with their defaults; what the published description leaves open is an option here."""

    delimiters: DelimiterSpec = field(default_factory=DelimiterSpec)
    metric: str = "ratio"
    topics: M.TopicSpec = field(default_factory=M.TopicSpec)
    sweeps: int = 100
    burn_in: int = 50
    engine: str = "blocked"  # blocked, collapsed, stale, em, none (features are the intra-document scores)
    min_df: int = 1
    vocab_rule: str = "majority"
    damping: float = 0.85
    rank_iters: int = 100
    tol: float | None = 1e-9
    cooc: str = "documents"
    dangling: str = "leak"
    membership: str = "hard"
    n_bits: int = 32
    hash: str = "xxhash64"
    feature_unit: str = "phrase"  # or word
    tf_weight: bool = False
    linkage: str = "average"  # average, complete, single; sampled-average and sampled-complete are approximate, for any number of codes
    cut: float = 0.37
    density_threshold: float = 0.25
    top_k: int = 5
    freq_unit: str = "documents"
    max_codes: int | None = None  # an exact dendrogram refuses more, if given
    sample: int = hac.SAMPLE  # codes of the sampled linkages' dendrograms

    def with_(self, **changes) -> PipelineSpec:
        return replace(self, **changes)


@dataclass
class Result:
    phrases: DataFrame
    features: DataFrame
    codes: DataFrame
    clusters: DataFrame
    assigned: DataFrame
    report: DataFrame
    annotation: DataFrame
    state: M.State | None = None
    word_rank: DataFrame | None = None
    trace: list[float] = field(default_factory=list)
    rank_trace: list[float] = field(default_factory=list)


class Counted:
    """Settles stages; with a list to fill, also observes their rows while they are written, and takes the time."""

    def __init__(self, costs: list | None = None):
        self.costs = costs

    def __call__(self, df: DataFrame, stage: str) -> DataFrame:
        if self.costs is None:
            return settle(df, stage)
        seen, began = Observation(stage), time.perf_counter()
        out = settle(df.observe(seen, F.count(F.lit(1)).alias("rows")), stage)
        self.costs.append((stage, seen.get["rows"], time.perf_counter() - began))
        return out


def fit_topics(bag: DataFrame, spec: PipelineSpec) -> tuple[M.State, DataFrame, list[float]]:
    """Counts, (doc_id, topic, prob), and the trace of the chosen engine."""
    t = spec.topics
    if spec.engine == "em":
        state, trace = M.fit_em(bag, t, spec.sweeps)
        return state, M.doc_topics(bag, state, t), trace
    if spec.engine == "blocked":
        return gibbs.fit_blocked(bag, t, spec.sweeps, spec.burn_in)
    if spec.engine == "collapsed":
        return gibbs.fit_collapsed(bag, t, spec.sweeps, spec.burn_in)
    return gibbs.fit_stale(bag, t, max(1, spec.sweeps // 2))


def hardened(doc_topic: DataFrame) -> DataFrame:
    best = doc_topic.groupBy("doc_id").agg(F.max(F.struct("prob", (-F.col("topic")).alias("neg"))).alias("m"))
    return best.select("doc_id", (-F.col("m.neg")).alias("topic"), F.lit(1.0).alias("prob"))


def features_of(corpus: DataFrame, spec: PipelineSpec, stage: Counted, result: Result) -> Result:
    """Phases 1 to 3: phrase scores and final features (doc_id, phrase, score, n_occ)."""
    scores = stage(intradoc.score_in_row(corpus, spec.delimiters, spec.metric), "phrases")
    if spec.engine == "none":
        return replace(result, phrases=scores, features=ablations.intradoc_only(scores))
    bag = scores.select("doc_id", "n_occ", F.explode("words").alias("word")).groupBy("doc_id", "word").agg(F.sum("n_occ").alias("n"))
    bag = stage(M.frequent(bag, spec.min_df) if spec.min_df > 1 else bag, "bag")
    state, doc_topic, trace = fit_topics(bag, spec)
    doc_topic = stage(doc_topic, "topics")
    table = stage(M.topic_words(state, spec.topics, spec.vocab_rule), "topic-words")
    members = hardened(doc_topic) if spec.membership == "hard" else doc_topic
    moved: list[float] = []
    ranked = wordrank.rank_implicit(bag, members, table, spec.damping, spec.rank_iters, spec.tol, spec.cooc, spec.dangling, moved)
    ranked = stage(ranked, "word-rank")
    return replace(result, phrases=scores, features=phraserank.rank(scores, ranked, members, spec.tf_weight), state=state, word_rank=ranked, trace=trace, rank_trace=moved)


def code_features(features: DataFrame, spec: PipelineSpec) -> DataFrame:
    if spec.feature_unit == "word":
        features = features.select("doc_id", F.explode(F.split("phrase", " ")).alias("phrase"), "score", "n_occ")
        features = features.groupBy("doc_id", "phrase").agg(F.sum("score").alias("score"), F.sum("n_occ").alias("n_occ"))
    # votes are exact integers: scores are scaled by the document's largest, which leaves every sign as it was
    top = features.groupBy("doc_id").agg(F.max("score").alias("top"))
    scaled = features.join(top, "doc_id").select("doc_id", "phrase", F.when(F.col("top") > 0, F.col("score") / F.col("top")).otherwise(0.0).alias("score"))
    return simhash.codes(scaled, spec.n_bits, spec.hash)


def clusters_of(codes: DataFrame, spec: PipelineSpec) -> DataFrame:
    """(code, cluster) at the cut, by the linkage that is named; none is replaced by another because of size."""
    hist = settle(simhash.histogram(codes), "codes")
    if spec.linkage == "single":
        return hac.single_link_components(hist, spec.cut, spec.n_bits)
    if spec.linkage.startswith("sampled-"):
        return hac.sampled_clusters(hist, spec.cut, spec.linkage.removeprefix("sampled-"), spec.n_bits, spec.sample)
    return hac.cut_distance(hist, settle(hac.dendrogram(hist, spec.linkage, spec.n_bits, spec.max_codes), "dendrogram"), spec.cut)


def categorised(phrases: DataFrame, codes: DataFrame, clusters: DataFrame, spec: PipelineSpec) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Assignment, report and annotation of a clustering of saved codes; nothing before the codes runs again."""
    assigned = settle(hac.assign(codes, clusters), "assigned")
    decided = categorize.decide(silhouette.density(silhouette.points(assigned, spec.n_bits)), spec.density_threshold)
    report = settle(categorize.report(decided, categorize.topic_phrases(phrases, assigned, spec.top_k, spec.freq_unit)), "report")
    return assigned, report, categorize.annotate(assigned, report)


def run(corpus: DataFrame, spec: PipelineSpec = PipelineSpec(), save_to: str | None = None, version: str = "1", costs: list | None = None) -> Result:
    """The whole path; ``costs`` is filled with (stage, rows, seconds)."""
    stage = Counted(costs)
    result = features_of(corpus, spec, stage, Result(*[None] * 7))
    features = stage(result.features, "features")
    codes = stage(simhash.with_empty(code_features(features, spec), corpus), "doc-codes")
    if save_to:
        save_stage(codes, save_to, "codes", version)
        save_stage(result.phrases, save_to, "phrases", version)
    clusters = stage(clusters_of(codes, spec), "clusters")
    assigned, report, annotation = categorised(result.phrases, codes, clusters, spec)
    return replace(result, features=features, codes=codes, clusters=clusters, assigned=assigned, report=report, annotation=annotation)


class PhraseCategorizer(Estimator):
    """Fits on a corpus (doc_id, text); the model annotates new documents with frozen parameters."""

    def __init__(self, spec: PipelineSpec = PipelineSpec()):
        super().__init__()
        self.spec = spec

    def _fit(self, dataset: DataFrame) -> PhraseCategorizerModel:
        return PhraseCategorizerModel(self.spec, run(dataset, self.spec))


class PhraseCategorizerModel(Model):
    def __init__(self, spec: PipelineSpec, result: Result):
        super().__init__()
        self.spec, self.result = spec, result
        protos = bit_counts(result.assigned, spec.n_bits)
        self.prototypes = settle(protos, "prototypes")

    def save(self, path: str) -> None:
        """The options and the tables that ``transform`` needs, each as Parquet under ``path`` (which must not exist)."""
        r, spark = self.result, self.prototypes.sparkSession
        tables = {"assigned": r.assigned, "report": r.report}
        numbers = {}
        if r.state is not None:
            tables |= {"state-words": r.state.words, "word-rank": r.word_rank}
            numbers = {"docs_in": r.state.docs_in, "topic_tokens": r.state.topic_tokens, "jargon_tokens": r.state.jargon_tokens, "vocabulary": r.state.vocabulary}
        for name, df in tables.items():
            df.write.mode("errorifexists").parquet(f"{path}/{name}")
        meta = json.dumps({"spec": asdict(self.spec), "state": numbers})
        spark.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("errorifexists").text(f"{path}/options")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> PhraseCategorizerModel:
        meta = json.loads(spark.read.text(f"{path}/options").first()[0])
        options = meta["spec"]
        lists = options["delimiters"]
        lists = {k: tuple(v) if isinstance(v, list) else v for k, v in lists.items()}
        spec = PipelineSpec(**options | {"delimiters": DelimiterSpec(**lists), "topics": M.TopicSpec(**options["topics"])})
        read = lambda name: spark.read.parquet(f"{path}/{name}")
        result = Result(None, None, None, None, read("assigned"), read("report"), None)
        if meta["state"]:
            result = replace(result, state=M.State(read("state-words"), None, **meta["state"]), word_rank=read("word-rank"))
        return cls(spec, result)

    def codes(self, dataset: DataFrame) -> DataFrame:
        """Codes of new documents: phrases, fold-in of topics, phrase ranks, votes."""
        scores = intradoc.score_in_row(dataset, self.spec.delimiters, self.spec.metric)
        if self.result.state is None:
            return code_features(ablations.intradoc_only(scores), self.spec)
        bag = scores.select("doc_id", "n_occ", F.explode("words").alias("word")).groupBy("doc_id", "word").agg(F.sum("n_occ").alias("n"))
        topics = M.fold_in(bag, self.result.state, self.spec.topics, "hard" if self.spec.membership == "hard" else "posterior")
        return code_features(phraserank.rank(scores, self.result.word_rank, topics, self.spec.tf_weight), self.spec)

    def _transform(self, dataset: DataFrame) -> DataFrame:
        """(doc_id, code, cluster, distance, kind, labels): the nearest cluster by mean Hamming distance."""
        coded = simhash.with_empty(self.codes(dataset), dataset)
        near = nearest(coded, self.prototypes, self.spec.n_bits)
        kind = F.when(F.col("is_categorical"), "category").otherwise("topic")
        labels = F.when(F.col("is_categorical"), F.array(F.concat(F.lit("cluster "), F.col("cluster").cast("string")))).otherwise(F.transform("top_phrases", lambda x: x["phrase"]))
        named = self.result.report.select("cluster", kind.alias("kind"), labels.alias("labels"))
        return near.join(named, "cluster").select("doc_id", "code", "cluster", "distance", "kind", "labels")


def nearest(coded: DataFrame, prototypes: DataFrame, n_bits: int) -> DataFrame:
    """(doc_id, code, cluster, distance): the cluster of least mean distance, found once per code."""
    each = coded.select("code").distinct().withColumn("cluster", F.lit(None).cast("long"))
    kind = dict(prototypes.dtypes)["cluster"]
    far = to_clusters(each, prototypes, n_bits).select("code", F.col("near").cast(kind).alias("cluster"), (F.col("distance") / n_bits).alias("distance"))
    return coded.select("doc_id", "code").join(far, "code").select("doc_id", "code", "cluster", "distance")
