from __future__ import annotations

import datetime
import shutil

import numpy as np
import pytest
from pyspark.sql import functions as F

from phrasecat.baselines import ablations, bow
from phrasecat.operators import evaluate, simhash
from phrasecat.operators import relational as R
from phrasecat.plans import pipeline as P
from phrasecat.plans import workloads as W
from phrasecat.sources import corpora, io, logline
from phrasecat.streaming import live

SMALL = W.QUICK.with_(sweeps=2, burn_in=1, rank_iters=5, topics=W.TopicSpec(num_topics=2))


def test_pipeline_annotates_every_document_once(spark, sf, tmp_path):
    logs = corpora.event_logs(spark, sf, "keyword")
    result = P.run(logs, SMALL, str(tmp_path), "v1")
    assert result.annotation.count() == result.annotation.select("doc_id").distinct().count() == logs.count()
    saved = io.load_stage(spark, str(tmp_path), "codes", "v1")
    again = P.clusters_of(saved.select("doc_id", "code"), SMALL.with_(cut=0.37))
    pairs = lambda df: {(r.code, r.cluster) for r in df.collect()}
    assert pairs(again) == pairs(result.clusters)
    model = P.PhraseCategorizerModel(SMALL, result)
    out = model.transform(logs.limit(50))
    assert out.count() == 50 and set(out.columns) == {"doc_id", "code", "cluster", "distance", "kind", "labels"}


def test_empty_and_odd_corpora(spark):
    rows = [(1, None), (2, ""), (3, "the of and"), (4, "pump failed. valve stuck"), (5, "pump failed. valve stuck")]
    c = spark.createDataFrame(rows, "doc_id long, text string")
    result = P.run(c, SMALL)
    codes = {r.doc_id: (r.code, r.is_empty) for r in result.codes.collect()}
    assert codes[1] == codes[2] == codes[3] == (0, True) and codes[4] == codes[5] and not codes[4][1]
    assert P.PhraseCategorizer(SMALL.with_(engine="none", linkage="single")).fit(c).transform(c).count() == 5
    assert {r.word for r in ablations.word_graph(c, 1, iters=2).collect()} == {"pump", "failed", "valve", "stuck"}


@pytest.mark.parametrize("engine", ["em", "collapsed", "stale"])
def test_other_engines(spark, sf, engine):
    c = spark.read.parquet(f"{sf}/benchmark.parquet").select(F.col("item_id").alias("doc_id"), "text")
    result = P.run(c, SMALL.with_(engine=engine, membership="posterior"))
    assert result.annotation.count() == 40


def test_log_workload(spark, sf):
    r = {x["mode"]: x for m in ("keyword",) for x in W.log_accuracy(spark, sf, m, SMALL).collect()}
    assert r["keyword"].accuracy > r["keyword"].majority_share and r["keyword"].documents == 1000


def test_bag_of_words(spark):
    c = spark.createDataFrame([(1, "Connections connected, a@b.com 12 ### connecting!"), (2, "connected pump"), (3, None)], "doc_id long, text string")
    plain, domain = bow.words(c), bow.words(c, "domain", {"pump": "valve"})
    assert {r.word for r in plain.filter("doc_id = 1").collect()} >= {"connections", "com"} and "com" not in {r.word for r in domain.collect()}
    assert {r.word for r in domain.filter("doc_id = 2").collect()} == {"connected", "valve"}
    done = {r.stem: r.completed for r in bow.complete_stems(bow.stems(plain)).collect()}
    assert done["connect"] == "connected"
    v = bow.bow(c)
    assert all(r.n == pytest.approx(1) for r in v.groupBy("doc_id").agg(F.sum(F.col("x") * F.col("x")).alias("n")).collect())
    # Words and stems as published for the stemmer
    for word, stem in {"caresses": "caress", "ponies": "poni", "cats": "cat", "agreed": "agre", "plastered": "plaster", "motoring": "motor", "hopping": "hop", "filing": "file", "happy": "happi", "relational": "relat", "triplicate": "triplic", "hopefulness": "hope", "adjustable": "adjust", "controlling": "control", "rate": "rate", "roll": "roll"}.items():
        assert bow.porter(word) == stem


def test_flat_clusters_and_silhouette_in_memory():
    x = np.array([[0.0], [0.1], [5.0], [5.2], [9.0]])
    d = np.abs(x - x.T)
    got = bow.average_linkage(d, [2, 3])
    assert got[3].tolist() == [0, 0, 1, 1, 2] and len(set(got[2])) == 2
    by_hand = (1 - 0.1 / 5.1, 1 - 0.1 / 5.0, 1 - 0.2 / 4.0, 1 - 0.2 / 3.8, 0.0)  # the last is a singleton
    assert bow.silhouette_of(d, np.array([0, 0, 1, 1, 2])) == pytest.approx(sum(by_hand) / 5)


def test_range_and_as_of_joins(spark, sf):
    e = spark.read.parquet(f"{sf}/events.parquet")
    err, rest = e.filter("event_type = 'error'").select("event_id", "user_id", "ts"), e.filter("event_type = 'click'").select("event_id", "user_id", "ts")
    fast = {(r.event_id, r.r_event_id) for r in R.near_in_time(rest, err, "user_id", "ts", 7200).collect()}
    a, b = rest.collect(), err.collect()
    assert fast == {(x.event_id, y.event_id) for x in a for y in b if x.user_id == y.user_id and abs((x.ts - y.ts).total_seconds()) <= 7200}
    last = {r.event_id: r.last_ for r in R.as_of(rest, err, "user_id", "ts", "event_id").collect()}
    for x in a:
        before = [y for y in b if y.user_id == x.user_id and y.ts < x.ts]
        assert last[x.event_id] == (max(before, key=lambda y: y.ts).event_id if before else None)
    plan = R.near_in_time(rest, err, "user_id", "ts", 7200)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


@pytest.fixture
def event_files(spark, sf, tmp_path):
    src = tmp_path / "in"
    spark.read.parquet(f"{sf}/events.parquet").select([F.col(f.name).cast(f.dataType) for f in live.EVENTS]).repartition(4).write.parquet(str(src))
    return str(src)


def drained(df, name, mode, checkpoint, **kw):
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.table(name)


def test_windows_equal_the_batch(spark, sf, event_files, tmp_path):
    stream = live.windowed_counts(live.event_stream(spark, event_files, 10), "tumbling", "400 days")
    got = drained(stream, "tumbling_counts", "complete", str(tmp_path / "c1"))
    batch = spark.read.parquet(event_files).groupBy(F.window("ts", "1 day"), "event_type").count()
    assert {(r.start, r.event_type, r.n) for r in got.collect()} == {(r.window.start, r.event_type, r["count"]) for r in batch.collect()}


def test_repeats_are_dropped(spark, event_files, tmp_path):
    twice = str(tmp_path / "twice")
    spark.read.parquet(event_files).union(spark.read.parquet(event_files)).repartition(3).write.parquet(twice)
    got = drained(live.without_repeats(live.event_stream(spark, twice, 10), "400 days"), "once", "append", str(tmp_path / "c2"))
    assert got.count() == spark.read.parquet(event_files).count()


def test_interval_join_equals_the_batch(spark, event_files, tmp_path):
    got = drained(live.errors_then_clicks(live.event_stream(spark, event_files, 10), "2 days", "400 days"), "pairs", "append", str(tmp_path / "c3"))
    e = spark.read.parquet(event_files)
    a = e.filter("event_type = 'error'").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("event_id").alias("e0"))
    want = e.filter("event_type = 'click'").join(a, F.expr("user_id = u AND ts >= t0 AND ts <= t0 + INTERVAL 2 DAYS"))
    assert {(r.event_id, r.error_id) for r in got.collect()} == {(r.event_id, r.e0) for r in want.collect()}


def test_frozen_model_scores_a_stream(spark, sf, event_files, tmp_path):
    logs = corpora.event_logs(spark, sf, "keyword")
    model = P.PhraseCategorizerModel(SMALL.with_(engine="none"), P.run(logs, SMALL.with_(engine="none")))
    out = str(tmp_path / "scored")
    live.score_to(live.log_lines(live.event_stream(spark, event_files, 2)), model, out, str(tmp_path / "c4")).awaitTermination()
    logs = live.log_lines(spark.read.parquet(event_files))
    got = spark.read.parquet(out)
    assert got.count() == 1000
    batch = {(r.doc_id, r.cluster) for r in model.transform(logs).collect()}
    assert {(r.doc_id, r.cluster) for r in got.collect()} == batch
    live.score_to(live.log_lines(live.event_stream(spark, event_files, 2)), model, out, str(tmp_path / "c4")).awaitTermination()
    assert spark.read.parquet(out).count() == 1000
    shutil.rmtree(out)


def test_running_bits(spark, tmp_path):
    rows = [(1, 3), (1, 1), (2, 7), (1, 0)]
    src = str(tmp_path / "codes")
    spark.createDataFrame(rows, "cluster long, code long").coalesce(1).write.parquet(src)
    stream = spark.readStream.schema("cluster long, code long").parquet(src)
    got = {r.cluster: (r.n, r.spread) for r in drained(live.running_bits(stream), "bits", "update", str(tmp_path / "c5")).collect()}
    pairs = [bin(a ^ b).count("1") for a, b in ((3, 1), (3, 0), (1, 0))]
    assert got[1] == (3, pytest.approx(sum(pairs) / 3)) and got[2] == (1, 0.0)


def test_drift_is_told(spark, tmp_path):
    src = str(tmp_path / "codes")
    rows = [(1, 7)] * 30 + [(2, (i * 2654435761) % (1 << 32)) for i in range(30)] + [(3, 0), (3, (1 << 32) - 1)]
    spark.createDataFrame(rows, "cluster long, code long").coalesce(1).write.parquet(src)
    stream = spark.readStream.schema("cluster long, code long").parquet(src)
    got = {r.cluster: r.drift for r in drained(live.running_bits(stream), "drift", "update", str(tmp_path / "c8")).collect()}
    assert got == {1: False, 2: True, 3: False}  # the third is far apart, but of two members


def events_file(spark, path, rows):
    spark.createDataFrame(rows, live.EVENTS).coalesce(1).write.mode("append").parquet(path)


def test_rows_later_than_the_watermark_are_left_out(spark, tmp_path):
    src, at = str(tmp_path / "in"), lambda *x: datetime.datetime(2024, 1, *x)
    row = lambda i, t: (i, t, 1, "view", 1.0, "{}")
    out = str(tmp_path / "out")

    def run():
        counts = live.windowed_counts(live.event_stream(spark, src, 10), "tumbling", "1 hour")
        counts.writeStream.format("parquet").outputMode("append").option("checkpointLocation", str(tmp_path / "c7")).trigger(availableNow=True).start(out).awaitTermination()
        return spark.read.parquet(out)

    events_file(spark, src, [row(1, at(1, 10)), row(2, at(2, 12))])
    run()
    # the watermark stands at day 2, 11:00: day 1 is closed, day 2 still open
    events_file(spark, src, [row(3, at(1, 11)), row(4, at(2, 11, 30)), row(5, at(4, 0))])
    got = {r.start.day: r.n for r in run().collect()}
    assert got.get(2) == 2 and got.get(1, 1) == 1


def test_a_restart_in_mid_stream_loses_and_repeats_nothing(spark, tmp_path):
    src, out, check = (str(tmp_path / x) for x in ("in", "out", "check"))
    rows = [(i, datetime.datetime(2024, 1, 1, i % 24), i % 5, "view", 1.0, '{"k": %d}' % (i % 90)) for i in range(60)]
    logs = live.log_lines(spark.createDataFrame(rows, live.EVENTS))
    model = P.PhraseCategorizerModel(SMALL.with_(engine="none"), P.run(logs, SMALL.with_(engine="none")))
    for part in (rows[:20], rows[20:40], rows[40:]):
        events_file(spark, src, part)
        live.score_to(live.log_lines(live.event_stream(spark, src, 1)), model, out, check).awaitTermination()
    got = [r.doc_id for r in spark.read.parquet(out).collect()]
    assert sorted(got) == list(range(60))


def test_a_saved_model_is_the_same_model(spark, sf, tmp_path):
    logs = corpora.event_logs(spark, sf, "masked")
    model = P.PhraseCategorizer(SMALL).fit(logs)
    model.save(str(tmp_path / "model"))
    again = P.PhraseCategorizerModel.load(spark, str(tmp_path / "model"))
    assert again.spec == model.spec
    rows = lambda m: {(r.doc_id, r.code, r.cluster, r.kind, tuple(r.labels)) for r in m.transform(logs).collect()}
    assert rows(again) == rows(model)


def test_experiments_report_what_they_say(spark, sf):
    """Every workload at a short setting: shapes, totals and the ordering that must hold at any setting."""
    groups = {r.grp: r for r in W.log_group_table(spark, sf, SMALL).collect()}
    assert set(groups) == {"alert+status", "notice+debug", "info", "error", "warning", "emergency", "Overall"}
    assert groups["Overall"].accurate + groups["Overall"].inaccurate == 1000 and groups["emergency"].accurate + groups["emergency"].inaccurate == 10
    rare = {r.label: r for r in W.log_rare_class(spark, sf, SMALL).collect()}
    assert sum(r.documents for r in rare.values()) == 1000 and rare["emergency"].documents == 10
    sweep = W.cut_sweep(spark, sf, (0.1, 0.37, 0.5), SMALL).orderBy("cut").collect()
    assert sweep[0].clusters > sweep[1].clusters >= sweep[2].clusters and sweep[0].accuracy >= sweep[1].accuracy >= sweep[2].accuracy
    assert {(r.stage, r.step) for r in W.convergence(spark, sf, SMALL).collect()} >= {("log_likelihood", 0), ("log_likelihood", 1), ("rank_change", 0)}
    scores = W.scored(spark, sf, "tickets", SMALL).collect()
    assert {(r.method, r.k) for r in scores} == {(m, k) for m in ("bow", "bow_domain", "pipeline") for k in W.KS}
    assert all(r.silhouette == (r.in_codes if r.method == "pipeline" else r.silhouette) and -1 <= r.in_codes <= 1 for r in scores)
    assert all(r.silhouette == pytest.approx(r.in_words) for r in scores if r.method == "bow")
    own = {(r.method, r.k): r.silhouette for r in scores}
    table = W.gains(W.scored(spark, sf, "tickets", SMALL)).collect()
    assert len(table) == 7 and all(r.pipeline_over_domain == pytest.approx(own["pipeline", r.k] / own["bow_domain", r.k] - 1) for r in table)
    best = evaluate.best_k(W.scored(spark, sf, "tickets", SMALL), "pipeline", "bow_domain").first()
    assert best.gain == pytest.approx(max(r.pipeline_over_domain for r in table))
    costs = {r.stage: r for r in W.stage_costs(spark, sf, spec=SMALL).collect()}
    assert costs["doc-codes"].rows == 1000 and costs["whole run"].seconds > sum(r.seconds for r in costs.values() if r.rows is not None) * 0.5


def test_document_and_order_workloads(spark, sf):
    rows = W.document_categories(spark, sf, SMALL).collect()
    assert {(r.unit, r.truth) for r in rows} == {(u, t) for u in ("phrase", "word") for t in ("lang", "source", "quality", "toxic")}
    assert all(r.accuracy >= r.majority_share for r in rows)  # a cluster's majority is never worse than the corpus's
    order = W.order_ticket_priorities(spark, sf, SMALL).first()
    assert order.documents == corpora.order_tickets(spark, sf).count()
    copies = W.near_copies(spark, sf).orderBy("every").collect()
    assert copies[0].distance == 0 and [r.every for r in copies] == [0, 5, 10, 20, 50]
    assert all(a.distance > b.distance for a, b in zip(copies[1:], copies[2:], strict=False)) and all(r.distance < r.unrelated for r in copies)
    vectors = W.embedding_categories(spark, sf).collect()
    assert len(vectors) == 3 and all(r.documents == 500 for r in vectors)


def test_published_arithmetic(spark):
    # Published silhouettes of three methods at 4 and 8 clusters, and the gains they give
    scores = spark.createDataFrame([("bow", 4, 0.035), ("bow", 8, 0.028), ("bow_domain", 4, 0.043), ("bow_domain", 8, 0.033), ("pipeline", 4, 0.076), ("pipeline", 8, 0.091)], "method string, k int, silhouette double")
    got = {r.k: (round(100 * r.domain_over_plain, 1), round(100 * r.pipeline_over_domain, 1)) for r in W.gains(scores).collect()}
    assert got == {4: (22.9, 76.7), 8: (17.9, 175.8)}


def test_logline_source(spark, tmp_path):
    logline.register(spark)
    batch = spark.read.format("logline").option("rows", 100).option("parts", 3).load()
    assert batch.count() == 100 and batch.select("label").distinct().count() == 5
    got = drained(spark.readStream.format("logline").option("rows", 100).option("rowsPerBatch", 100).load(), "lines", "append", str(tmp_path / "c6"))
    assert {tuple(r) for r in got.collect()} <= {tuple(r) for r in batch.collect()}


def test_readers(spark, tmp_path):
    df = spark.createDataFrame([(1, "a b", "x", None, 2)], io.CORPUS)
    for fmt in ("parquet", "json", "csv", "orc"):
        df.write.format(fmt).save(str(tmp_path / fmt))
        assert io.read_corpus(spark, str(tmp_path / fmt), fmt).first() == df.first()
    (tmp_path / "t.txt").write_text("one\ntwo\n")
    assert {r.text for r in io.read_corpus(spark, str(tmp_path / "t.txt"), "text").collect()} == {"one", "two"}
    assert io.as_corpus(df, "doc_id", "text").columns == ["doc_id", "text", "label", "ts", "site"]


def test_equal_texts_have_equal_codes(spark, sf):
    d = corpora.documents(spark, sf)
    codes = simhash.codes(ablations.intradoc_only(P.features_of(d, SMALL.with_(engine="none"), P.Counted(), P.Result(*[None] * 7)).phrases))
    assert d.join(codes, "doc_id").groupBy("text").agg(F.count_distinct("code").alias("n")).filter("n > 1").count() == 0
