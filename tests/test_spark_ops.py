"""Counting options, training data, planning, streams and stores on Spark."""

import random

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from approxsub.functions import filters, sqlreg
from approxsub.functions.distance import batch_distances, dsub
from approxsub.functions.filters import Filter
from approxsub.functions.kernel import Strings
from approxsub.models import store, wildcard
from approxsub.models.estimators import Constant, Recurrent
from approxsub.operators import counting, training
from approxsub.plans.planner import Approx, ApproxQuery
from approxsub.sources import corpus
from approxsub.streaming import streams
from approxsub.workloads import experiments

STRINGS = ["jill biden", "joseph biden", "joseph biden", "", None, "jöhn", "a" * 90 + "joe" + "b" * 90]
QUERIES = ["jo", "joe", "john", "joe", None]


@pytest.fixture(scope="module")
def tables(spark):
    s = spark.createDataFrame([(k, x) for k, x in enumerate(STRINGS)], "sid long, s string")
    return s, spark.createDataFrame([(q,) for q in QUERIES], "q string")


def want(keys, cap, strings=STRINGS):
    return sorted((k, d, sum(dsub(k, s) <= d for s in strings if s is not None)) for k in keys for d in range(cap + 1))


def got(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("method", counting.METHODS)
def test_every_counter(tables, method):
    s, q = tables
    assert got(counting.count(s, q, method, cap=2)) == want(["jo", "joe", "john"], 2)
    assert got(counting.count(s, q, method, cap=1, mode="prefix")) == want(["j", "jo", "joe", "joh", "john"], 1)


def test_options_give_equal_counts(tables):
    s, q = tables
    one = want(["jo", "joe", "john"], 2)
    assert got(counting.count(s, q, cap=2, fold=True)) == one
    assert got(counting.count(s.repartition(5), q, cap=2, shards=3)) == one
    assert got(counting.count_long(s, q, cap=2, width=20)) == one
    assert got(counting.count(s, q, cap=2, distinct=True)) == want(["jo", "joe", "john"], 2, list({x for x in STRINGS if x is not None}))


def test_refusals_and_empty_sides(spark, tables):
    s, q = tables
    for bad in (lambda: counting.count(s, q, "none"), lambda: counting.count(s, q, cap=-1), lambda: counting.count(s.drop("s"), q), lambda: counting.count(s, q.withColumn("q", F.lit(""))), lambda: counting.count(s, q, mode="x")):
        with pytest.raises(ValueError):
            bad()
    assert got(counting.count(s.where("false"), q, cap=1)) == [(k, d, 0) for k in ("jo", "joe", "john") for d in (0, 1)]
    assert counting.count(s, q.where("false"), cap=1).count() == 0


def test_plan_has_one_final_shuffle_of_sums(tables):
    s, q = tables
    plan = counting.count(s, q, cap=2)._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_invariants(spark, sf):
    s, q = corpus.strings(spark, sf, "film"), corpus.queries(spark, sf, "film", 20)
    rows = counting.count(s, q, cap=3, mode="prefix").collect()
    c = {(r["key"], r["delta"]): r["c"] for r in rows}
    total = s.count()
    for (k, d), v in c.items():
        assert d == 0 or c[k, d - 1] <= v
        assert len(k) == 1 or v <= c[k[:-1], d]
        assert d < len(k) or v == total
    pre = training.prefix_augmented(q, counting.count(s, q, cap=3, mode="prefix")).collect()
    assert all(len(r["cards"]) == len(r["q"]) and r["cards"][-1] == c[r["q"], r["delta"]] for r in pre)


def test_split_keeps_queries_together(tables):
    s, q = tables
    parts = training.split(training.base(counting.count(s, q, cap=2))).groupBy("q").agg(F.countDistinct("part").alias("n")).collect()
    assert all(r["n"] == 1 for r in parts)


def test_planner_does_not_change_results(spark, tables):
    s, _ = tables
    model = Constant(2).fit([("a", d, 3) for d in range(3)])
    asked = [Approx("s", "joe", 1), Approx("s", "den", 1), Approx("s", "biden", 1), Approx("s", "jo", 0)]
    plain = sorted(x for x in STRINGS if x and all(dsub(p.q, x) <= p.delta for p in asked))
    for estimator in (None, model.estimate):
        made = ApproxQuery([F.length("s") > 2], asked, estimator, 7).apply(s)
        assert sorted(r["s"] for r in made.collect()) == plain


def test_store(spark, tmp_path):
    m = Recurrent(1, units=4, char_dim=3, dist_dim=2)
    m._start(["ab"])
    store.save(spark, m.params, str(tmp_path / "m"))
    back = store.load(spark, str(tmp_path / "m"))
    assert all(abs(back[k] - v).max() < 1e-6 for k, v in m.params.items())


@pytest.fixture(scope="module")
def event_files(spark, sf, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("events") / "in")
    events = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    cut = events.select(F.unix_micros("ts").alias("t")).approxQuantile("t", [0.25, 0.5, 0.75], 0.0)
    # one file after another, so that the stream meets them in the order of their times
    for a, b in zip([None, *cut], [*cut, None]):
        t = F.unix_micros("ts")
        part = events.where((F.lit(True) if a is None else t > a) & (F.lit(True) if b is None else t <= b))
        part.coalesce(1).write.mode("append").parquet(folder)
    return folder, events


def drain(df, mode, tmp_path, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None
    return df.sparkSession.table(name)


KEYS = ["click", "view", "purch"]


def test_stream_counts_equal_batch(spark, event_files, tmp_path):
    folder, events = event_files
    live = streams.running_counts(streams.source(spark, folder), KEYS, 1)
    assert got(drain(live, "complete", tmp_path, "running")) == got(streams.running_counts(events, KEYS, 1))


def test_label_table_grows_to_the_batch_counts(spark, event_files, tmp_path):
    folder, events = event_files
    table = streams.LabelTable(str(tmp_path / "labels"))
    streams.keep_labels(streams.source(spark, folder), KEYS, 1, table, str(tmp_path / "cp")).awaitTermination(120)
    assert got(table.read(spark).select("key", "delta", "c")) == got(streams.running_counts(events, KEYS, 1))


def test_stream_dedup(spark, event_files, tmp_path):
    folder, events = event_files
    live = streams.deduplicated(streams.source(spark, folder)).select("event_id")
    assert drain(live, "append", tmp_path, "dedup").count() == events.select("event_id").distinct().count()


def test_windows_close_behind_the_watermark(spark, event_files, tmp_path):
    folder, events = event_files
    live = streams.windowed_counts(streams.source(spark, folder), KEYS, 0)
    closed = {tuple(r) for r in drain(live, "append", tmp_path, "tumbling").collect()}
    every = {tuple(r) for r in streams.windowed_counts(events, KEYS, 0).collect()}
    assert closed and closed <= every


def test_retraction_returns_to_the_counts_before(spark, event_files):
    _, events = event_files
    one = events.withColumn("weight", F.lit(1).cast("long"))
    gone = events.where("event_id % 3 = 0").withColumn("weight", F.lit(-1).cast("long"))
    back = events.where("event_id % 3 = 0").withColumn("weight", F.lit(1).cast("long"))
    assert got(streams.running_counts(one.union(gone).union(back), KEYS, 1)) == got(streams.running_counts(events, KEYS, 1))


def test_drift_state(spark, tmp_path, event_files):
    folder, events = event_files
    errors = streams.source(spark, folder).select(F.col("event_type").alias("key"), (F.col("value") / 10).alias("qerr"))
    last = {}
    for r in drain(streams.drift(errors, 5.0), "update", tmp_path, "drift").collect():
        if r["n"] >= last.get(r["key"], (0,))[0]:
            last[r["key"]] = (r["n"], round(r["avg_qerr"], 6))
    plain = streams.drift_batch(events.select(F.col("event_type").alias("key"), (F.col("value") / 10).alias("qerr")), 5.0).collect()
    assert last == {r["key"]: (r["n"], round(r["avg_qerr"], 6)) for r in plain}


def test_dna_holds_whole_texts(spark):
    texts = ["short", "x" * 225, "y" * 226, "aé\n😀z. " * 500, "", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = [(k, a // 225, "".join("ACGT"[ord(c) % 4] for c in t[a : a + 225])) for k, t in enumerate(texts) if t for a in range(0, len(t), 225)]
    assert got(corpus.dna(df)) == want


def test_sentences_keep_long_ones(spark):
    texts = ["one. two\nthree " + "w " * 400 + ". ", "no stop " * 5000, "", None]
    df = spark.createDataFrame([(k, "en", "a", t) for k, t in enumerate(texts)], "doc_id long, lang string, source string, text string")
    want = sorted((k, s.strip(" ")) for k, t in enumerate(texts) if t for s in t.replace("\n", ".").split(".") if s.strip(" "))
    assert got(corpus.sentences(df).select("doc_id", "s")) == want


@pytest.mark.parametrize("method", counting.METHODS)
def test_one_very_long_string_among_short_ones(spark, method):
    strings = ["jo 😀e", "john b", "x" * 3000 + "jöe" + "y" * 3000] + [f"{k} jon" for k in range(40)]
    s, q = spark.createDataFrame([(x,) for x in strings], "s string"), spark.createDataFrame([("joe n",), ("o 😀e",), ("john b",)], "q string")
    assert got(counting.count(s, q, method, cap=1)) == want(["joe n", "john b", "o 😀e"], 1, strings)


@pytest.mark.parametrize("method", experiments.FULL)
def test_full_labels_take_every_mention_up_to_three(spark, tmp_path, method):
    texts = ["the quick brown fox. a lazy dog sleeps", "a quack brawn fix jumps over"]
    spark.createDataFrame([(k, "en", "a", t) for k, t in enumerate(texts)], "doc_id long, lang string, source string, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([("the quick brown fox jumps. over a lazy dog",)], "text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    words = "the quick brown fox jumps over a lazy dog".split()
    asked = {w for w in words + [f"{a} {b}" for a, b in zip(words, words[1:])] if len(w) > 1}
    made = experiments.QUERIES[f"wk_label_full_base_ency_{method}"](spark, str(tmp_path))
    assert got(made) == want(asked, 3, [s.strip() for t in texts for s in t.split(".")])


def test_gram_estimator_is_in_the_runs_up_to_three(spark, monkeypatch):
    monkeypatch.setattr(experiments, "instances", lambda *a, **k: None)
    monkeypatch.setattr(experiments, "summary_model", lambda *a, **k: None)
    monkeypatch.setattr(experiments, "trials", lambda spark, data, jobs, summaries=None: [experiments.Done(j, 0.0, 0, 0, 0, 0.0, np.ones(1)) for j in jobs])
    rows = experiments.wk_delta(spark, "").collect()
    assert {r.cap for r in rows if r.estimator == "wgram"} == {1, 2, 3} and {r.cap for r in rows if r.estimator == "rnn_packed"} == {1, 2, 3, 4, 5}


@pytest.mark.parametrize("method", ("gram", "piece"))
def test_filters_move_no_strings(spark, tables, method):
    """One shuffle, of sums; and every pair is either verified or dropped."""
    s, q = tables
    plan = counting.count(s, q, method, cap=1)._jdf.queryExecution().executedPlan().toString()
    moved = [line for line in plan.splitlines() if "Exchange" in line and "Broadcast" not in line]
    assert len(moved) == 1 and "span" in moved[0] and "Join" not in plan
    got_ = counting.stats(s, q, method, cap=1).first()
    free = len(Filter.of(["jo", "joe", "john"], 1, method).free)
    assert got_["verified"] + got_["pruned"] == (3 - free) * 6
    assert got(counting.approx_pairs(s, q, cap=1, method=method)) == got(counting.approx_pairs(s, q, cap=1))


def test_filters_survive_colliding_grams(monkeypatch):
    """Where all grams have one number, a filter drops little and counts stay right."""
    rng = random.Random(3)
    texts = ["".join(rng.choice("abcd") for _ in range(rng.randrange(30))) for _ in range(80)]
    keys = sorted({"".join(rng.choice("abcde") for _ in range(rng.randrange(1, 12))) for _ in range(30)})
    plain = [counting.Plan.of(counting.Keys(keys, keys, "base"), 2, m).run(Strings.of(texts), None) for m in ("trie", "piece")]
    monkeypatch.setattr(filters, "gram_hashes", lambda flat, n: np.full(max(len(flat) - n + 1, 0), 5, np.uint64))
    plain.append(counting.Plan.of(counting.Keys(keys, keys, "base"), 2, "piece").run(Strings.of(texts), None))
    totals = [sum(t.hits for t in made) for made in plain]
    assert (totals[0] == totals[1]).all() and (totals[0] == totals[2]).all()


def test_batched_distances_equal_the_tables(spark):
    rng = random.Random(4)
    rows = [("".join(rng.choice("abcé") for _ in range(rng.randrange(1, 9))), "".join(rng.choice("abcé") for _ in range(rng.randrange(12))), rng.randrange(4)) for _ in range(200)]
    rows += [("ab", None, 1), ("x" * 300, "y" * 20, 250), ("x" * 300, "x" * 290, 250)]
    found = batch_distances(*(pd.Series([r[k] for r in rows]) for k in range(2))), batch_distances(*(pd.Series([r[k] for r in rows]) for k in range(3)))
    for (q, s, cap), plain, capped in zip(rows, *found):
        d = None if s is None else dsub(q, s)
        assert plain == d and capped == (d if d is not None and d <= cap else None)
    sqlreg.register(spark)
    got_ = spark.createDataFrame(rows[:201], "q string, s string, d int").selectExpr("q", "s", "d", "approx_contains(s, q, d) AS held", "dsub(q, s) AS n").collect()
    assert all(r.held is None and r.n is None if r.s is None else (r.held == (dsub(r.q, r.s) <= r.d) and r.n == dsub(r.q, r.s)) for r in got_)


def test_streams_give_what_their_batch_forms_give(spark, sf, tmp_path):
    events = streams.source(spark, sf, pattern="events.parquet")
    batch = spark.read.parquet(f"{sf}/events.parquet")
    one = streams.result(streams.windowed_counts(events, ["click", "view"], 1), str(tmp_path), "complete")
    assert got(one) == got(streams.windowed_counts(batch, ["click", "view"], 1))


def test_counts_for_an_array_of_queries(tables):
    s, _ = tables
    assert got(counting.approx_match_counts(s, ["jo", "john", "jo"], 1)) == want(["jo", "john"], 1)


def test_question_marks_are_characters(spark):
    rows = spark.createDataFrame([("why?",), ("why!",), ("wh?",), ("what",)], "s string")
    for q in ("y?", "why?", "h?"):
        for k in (0, 1):
            assert wildcard.exact_union(rows, q, k).first()["c"] == sum(dsub(q, r.s) <= k for r in rows.collect())
    grams = {r.g: r.c for r in wildcard.gram_table(rows, n_max=2, cap=1, sig=0).collect()}
    assert grams["y" + wildcard.LITERAL] == 1 and grams["y?"] == 2
    model = wildcard.WildcardEstimator(1, n_max=3, sig=0, min_count=1).fit(rows)
    assert model.estimate(["y?", "y!"], [0, 0]).tolist() == [1.0, 1.0]


def test_trials_fit_each_job_and_keep_parts_apart(spark, sf):
    data = {"film": experiments.instances(spark, sf, "film", cap=1)}
    parts = [{r[0] for r in data["film"].base[p]} for p in ("train", "valid", "test")]
    assert not parts[0] & parts[1] and not parts[0] & parts[2] and not parts[1] & parts[2]
    jobs = [experiments.Job((k, seed), "film", k, 1, (("epochs", 2), ("seed", seed))) for k in ("rnn_packed", "slots_base") for seed in (1, 2)]
    done = experiments.trials(spark, data, jobs)
    assert sorted(t.job.name for t in done) == sorted(j.name for j in jobs)
    assert all(len(t.test) == len(data["film"].base["test"]) and t.test.min() >= 1 and t.valid >= 1 for t in done)
    assert {len(data["film"].share(p).base["train"]) for p in (20, 100)} != {len(data["film"].base["train"])}


def test_dna_letters(spark, monkeypatch):
    """The letters as built-in expressions write them, one array function a character, and no such expression in the plan."""
    texts = ["", None, "a", "é\n\u4e2d\U0001f600?", "x" * 225, "y\n" * 113, "\U0001f600z" * 300, "ab" * 5000]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    parts = docs.select("doc_id", F.posexplode(F.regexp_extract_all("text", F.lit("(?s).{1,225}"), F.lit(0))).alias("chunk", "part"))
    letter = F.transform(F.split("part", ""), lambda c: F.substring(F.lit("ACGT"), F.ascii(c) % 4 + 1, F.lit(1)))
    want = sorted(map(tuple, parts.select("doc_id", "chunk", F.array_join(letter, "").alias("s")).collect()))
    made = corpus.dna(docs)
    assert sorted(map(tuple, made.collect())) == want and made.dtypes == [("doc_id", "bigint"), ("chunk", "int"), ("s", "string")]
    assert "transform" not in made._jdf.queryExecution().toString()
    monkeypatch.setattr(corpus, "DNA_CHARS", 3)
    rows = [t for t in enumerate(texts) if t[1]]
    batch = pa.RecordBatch.from_arrays([pa.array([k for k, _ in rows]), pa.array([t for _, t in rows])], names=["doc_id", "text"])
    assert [r for one in corpus._dna(iter([batch])) for r in zip(*(c.to_pylist() for c in one.columns))] == want
