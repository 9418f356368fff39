"""The experiments: labelling time, ablation, accuracy, trade-offs, packed learning, and what moves each measure.

Labels are counted by Spark over whole string sets. Models are fitted on labels, a bounded number of queries, in Spark
tasks: one task a model, so seeds, settings and kinds train side by side. Timed runs report wall seconds of this machine,
so those queries have no SQL twin. Settings are chosen on validation error alone; test errors come from three seeds.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ..functions import metrics
from ..models.estimators import Constant, PerThreshold, Recurrent, Slots, q_error, size_bytes
from ..models.wildcard import WildcardEstimator
from ..operators import counting, training
from ..sources import corpus
from . import sqltext

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
COUNTERS = ("nested", "gram", "piece", "trie", "sorted", "bits")
#: Queries taken for the labelling queries that have twins or are slow, percent of each role's candidates.
RATE = {"ency": 1.0, "film": 1.0, "biblio": 4.0, "dna": 0.5}
#: Largest threshold of the queries with twins, and of the experiments (the default threshold).
CAP, FULL_CAP = 2, 3
#: The whole query sets go through the counters that bear them: all but nested on ``ency``; on ``dna``, whose four letters
#: leave little to filter or prune, only the bit planes.
FULL = ("gram", "piece", "trie", "sorted", "bits")
FULL_OF = {"film": (*FULL, "nested"), "biblio": (*FULL, "nested"), "ency": FULL, "dna": ("bits",)}
RATES = (1, 5, 10, 20, 40, 60, 80, 100)
#: Cells of full tables that a timed run of a counter without sharing, and of one with it, may need; beyond them the run is
#: left out, as a time-out would, and its seconds are null.
BUDGET, SHARED_BUDGET = 2e10, 4e10
#: Part of the budgets that a run may take where a role is labelled at every rate.
A_RATE = 0.25
#: Queries that models learn from and are tested on, at most about (a documented bound; chosen by a hash of the query).
LEARN_QUERIES = 600
#: One setting for all experiments, and the rates that validation chooses from.
SIZES = {"units": 32, "char_dim": 16, "epochs": 20, "patience": 5, "dec_layers": 3, "batch": 64}
LEARNING_RATES = (0.01, 0.003)
SEEDS = (1, 2, 3)
#: Salts the split, so that no query's part is that of earlier runs, whose test errors were seen.
SPLIT = "second"


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return add


def role(spark: SparkSession, d: str, name: str, percent: float | None = None) -> tuple[DataFrame, DataFrame]:
    return corpus.strings(spark, d, name), corpus.queries(spark, d, name, RATE[name] if percent is None else percent)


for _role in corpus.ROLES:
    for _method in COUNTERS:
        for _mode in ("base", "prefix"):
            _twin = None
            if _role == "biblio" or _role == "film" and _mode == "base":
                _make = sqltext.by_recurrence if _role == "biblio" else sqltext.by_definition
                _twin = _make(sqltext.STRINGS[_role], sqltext.queries(_role, RATE[_role]), CAP, *((_mode,) if _role == "biblio" else ()))
            query(f"wk_label_{_mode}_{_role}_{_method}", _twin)(lambda spark, d, r=_role, m=_method, mode=_mode: counting.count(*role(spark, d, r), m, cap=CAP, mode=mode, fold=True))


for _role in corpus.ROLES:
    for _method in FULL_OF[_role]:
        for _mode in ("base", "prefix"):
            query(f"wk_label_full_{_mode}_{_role}_{_method}")(lambda spark, d, r=_role, m=_method, mode=_mode: counting.count(*role(spark, d, r, 100.0), m, cap=FULL_CAP, mode=mode, fold=True))


def timed(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def affordable(strings: DataFrame, queries: DataFrame | None, method: str, mode: str, part: float = 1.0, cells: Row | None = None) -> bool:
    """Whether a counter's full tables stay within a part of its budget. The bit planes always run. ``cells`` are the closed
    forms of the two sets, where the caller has them."""
    if method == "bits":
        return True
    cells = cells or counting.closed_forms(strings, queries).first()
    return cells["share_only"] <= part * SHARED_BUDGET if method in ("trie", "sorted", "share_only") else cells[f"nested_{mode}"] <= part * BUDGET


def label_rates(spark: SparkSession, d: str, name: str) -> DataFrame:
    """Seconds by counter, kind of data and share of the queries, and how many times faster the bit planes are."""
    rows = []
    strings, asked = role(spark, d, name, 100.0)
    strings, asked = strings.repartition(spark.sparkContext.defaultParallelism).persist(), asked.persist()
    strings.count(), asked.count()
    for mode in ("base", "prefix"):
        for rate in RATES:
            part = corpus.sample(asked, "q", rate)
            if part.isEmpty():
                continue
            took = {m: timed(counting.count(strings, part, m, cap=FULL_CAP, mode=mode)) if affordable(strings, part, m, mode, A_RATE) else None for m in reversed(COUNTERS)}
            rows += [(mode, m, rate, took[m], took[m] / took["bits"] if took[m] else None) for m in COUNTERS]
    strings.unpersist()
    asked.unpersist()
    return _frame(spark, rows, "mode string, counter string, rate int, seconds double, times_bits double")


for _role in corpus.ROLES:
    query("wk_label_rates" if _role == "film" else f"wk_label_rates_{_role}")(lambda spark, d, r=_role: label_rates(spark, d, r))


@query("wk_table3")
def wk_table3(spark, d):
    """Sorted against trie and bit planes: all roles, all queries and both kinds of data, with the trie's speed-up over the
    sorted list; ``equal``: all counts that were made agree. A role over the budget has seconds of the bit planes alone."""
    rows = []
    for r in corpus.ROLES:
        s, q = role(spark, d, r, 100.0)
        s = s.repartition(spark.sparkContext.defaultParallelism).persist()
        s.count()
        for mode in ("base", "prefix"):
            methods = [m for m in ("bits", "trie", "sorted") if affordable(s, q, m, mode)]
            made = {m: counting.count(s, q, m, cap=FULL_CAP, mode=mode).persist() for m in methods}
            took = {m: timed(made[m]) for m in methods}
            equal = all(made["bits"].exceptAll(made[m]).isEmpty() for m in methods[1:]) if methods[1:] else None
            rows.append((r, mode, took.get("sorted"), took.get("trie"), took["bits"], took["sorted"] / took["trie"] if "trie" in took else None, equal))
            for m in methods:
                made[m].unpersist()
        s.unpersist()
    return _frame(spark, rows, "role string, mode string, sorted_s double, trie_s double, bits_s double, speed_up double, equal boolean")


@query("wk_ablation")
def wk_ablation(spark, d):
    """Cells and seconds without sharing, without pruning, without both, and with both, on all queries. Where a run is over
    ``BUDGET``, the cells of full tables are those of the closed forms, and other figures are null."""
    rows = []
    for r in ("biblio", "dna"):
        s, q = role(spark, d, r, 100.0)
        s, q = s.repartition(spark.sparkContext.defaultParallelism).persist(), q.persist()
        full = counting.closed_forms(s, q).first()
        for m in ("nested", "share_only", "prune_only", "trie"):
            for mode in ("base", "prefix"):
                known = full["share_only"] if m == "share_only" else full[f"nested_{mode}"] if m == "nested" else None
                if affordable(s, q, m, mode):
                    began = time.perf_counter()
                    got = counting.stats(s, q, m, cap=FULL_CAP, mode=mode).first()
                    rows.append((r, m, mode, int(got["cells"]), int(got["physical"]), time.perf_counter() - began, int(full[f"nested_{mode}"])))
                else:
                    rows.append((r, m, mode, known, None, None, int(full[f"nested_{mode}"])))
        s.unpersist()
        q.unpersist()
    out = _frame(spark, rows, "role string, method string, mode string, cells long, physical long, seconds double, full long")
    return out.withColumn("avoided", metrics.cells_avoided(F.col("cells"), F.col("full"))).drop("full")


@dataclass
class Data:
    """Instances of one role, split by query."""

    base: dict[str, list]
    prefix: dict[str, list]
    label_s: float

    def upto(self, cap: int) -> Data:
        """The instances of thresholds up to ``cap``."""
        cut = lambda parts: {p: [r for r in rows if r[1] <= cap] for p, rows in parts.items()}
        return Data(cut(self.base), cut(self.prefix), self.label_s)

    def share(self, percent: int) -> Data:
        """The same with fewer training queries."""
        names = sorted({r[0] for r in self.base["train"]})
        kept = set(names[: max(1, len(names) * percent // 100)] if percent < 100 else names)
        cut = lambda parts: {**parts, "train": [r for r in parts["train"] if r[0] in kept]}
        return Data(cut(self.base), cut(self.prefix), self.label_s)


def learning_queries(spark: SparkSession, d: str, name: str, percent: float = 100.0) -> DataFrame:
    """About ``LEARN_QUERIES`` of a role's queries at most, and of those ``percent``."""
    asked = corpus.queries(spark, d, name, 100.0)
    share = min(1.0, LEARN_QUERIES / max(asked.count(), 1)) * percent / 100
    return asked.where(corpus.bucket(F.concat(F.lit(SPLIT), "q"), 4) < int(round(65536 * share)))


def instances(spark: SparkSession, d: str, name: str, *, percent: float = 100.0, cap: int = FULL_CAP, method: str = "bits") -> Data:
    s, q = corpus.strings(spark, d, name), learning_queries(spark, d, name, percent).persist()
    began = time.perf_counter()
    counts = counting.count(s, q, method, cap=cap, mode="prefix", fold=True)
    rows = training.split(training.prefix_augmented(q, counts), salt=SPLIT).orderBy("q", "delta").collect()
    seconds = time.perf_counter() - began
    prefix = {p: [(r["q"], r["delta"], list(r["cards"])) for r in rows if r["part"] == p] for p in ("train", "valid", "test")}
    base = {p: [(a, b, c[-1]) for a, b, c in v] for p, v in prefix.items()}
    q.unpersist()
    return Data(base, prefix, seconds)


def unroll(rows: list) -> list:
    return [(q[: t + 1], delta, c) for q, delta, cards in rows for t, c in enumerate(cards)]


def fitted(data: Data, kind: str, cap: int = FULL_CAP, **sizes):
    """A trained estimator: rnn_base, rnn_conventional, rnn_packed, slots_base, slots_prefix, perthr or constant."""
    p = SIZES | sizes
    small = {k: p[k] for k in ("units", "epochs", "patience", "batch", "rate", "seed") if k in p}
    if kind.startswith("rnn"):
        model = Recurrent(cap, char_dim=p["char_dim"], dec_layers=p["dec_layers"], **small)
        if kind == "rnn_packed":
            return model.fit_packed(data.prefix["train"], data.base["valid"])
        rows = data.base["train"] if kind == "rnn_base" else unroll(data.prefix["train"])
        return model.fit_conventional(rows, data.base["valid"])
    if kind.startswith("slots"):
        rows = data.base["train"] if kind == "slots_base" else unroll(data.prefix["train"])
        return Slots(cap, **small).fit(rows, data.base["valid"])
    if kind == "perthr":
        return PerThreshold(cap, buckets=128, **small).fit(data.prefix["train"], data.base["valid"])
    return Constant(cap).fit(data.base["train"])


def summary_model(spark: SparkSession, d: str, name: str, cap: int = FULL_CAP) -> WildcardEstimator:
    return summary(cap).fit(corpus.strings(spark, d, name))


def summary(cap: int) -> WildcardEstimator:
    return WildcardEstimator(cap, n_max=3, sig=8, min_count=2)


def bytes_of(model) -> int:
    return model.size_bytes() if isinstance(model, WildcardEstimator) else size_bytes(model.params)


def errors(model, rows: list) -> np.ndarray:
    return q_error(model.estimate([r[0] for r in rows], [r[1] for r in rows]), np.array([r[2] for r in rows], float))


@dataclass
class Job:
    """One model to fit, or a summary to ask (``model``), on instances kept under ``data``."""

    name: tuple
    data: str
    kind: str
    cap: int = FULL_CAP
    sizes: tuple = ()


@dataclass
class Done:
    job: Job
    seconds: float
    epochs: int
    steps: int
    bytes: int
    valid: float
    test: np.ndarray


def trials(spark: SparkSession, data: dict[str, Data], jobs: list[Job], summaries: dict[str, WildcardEstimator] | None = None) -> list[Done]:
    """Fits and tests every job, each in a task of its own; a lost task is run again from the broadcast instances. Jobs of
    kind wgram ask the summary of their data. What comes back is an error for each test instance."""
    usable = [j for j in jobs if all(data[j.data].base[p] for p in ("train", "valid", "test"))]
    shipped = spark.sparkContext.broadcast((data, usable, summaries or {}))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        data, jobs, summaries = shipped.value
        for frame in frames:
            for k in frame["id"].tolist():
                job = jobs[k]
                own = data[job.data].upto(job.cap)
                began = time.perf_counter()
                model = summaries[job.data] if job.kind == "wgram" else fitted(own, job.kind, job.cap, **dict(job.sizes))
                seconds = time.perf_counter() - began
                done = getattr(model, "fitted", None)
                valid = 0.0 if job.kind == "wgram" else float(errors(model, own.base["valid"]).mean())
                yield pd.DataFrame({"id": [k], "seconds": [getattr(model, "seconds", 0.0) or seconds], "epochs": [done.epochs if done else 0], "steps": [done.steps if done else 0], "bytes": [bytes_of(model)], "valid": [valid], "test": [errors(model, own.base["test"]).tolist()]})

    if not usable:
        return []
    # long jobs first, one a task
    made = spark.range(len(usable)).repartitionByRange(len(usable), "id").mapInPandas(run, "id long, seconds double, epochs long, steps long, bytes long, valid double, test array<double>")
    return [Done(usable[r["id"]], r["seconds"], r["epochs"], r["steps"], r["bytes"], r["valid"], np.array(r["test"])) for r in made.collect()]


KINDS = ("slots_base", "rnn_base", "perthr", "slots_prefix", "rnn_packed")


@query("wk_accuracy")
def wk_accuracy(spark, d):
    """q-error of every estimator on base and prefix data, for each role: the learning rate by validation error, then three
    seeds on the test part. Average (mean over the seeds, with their spread) and percentiles of all seeds' errors."""
    data = {r: instances(spark, d, r) for r in corpus.ROLES}
    tried = trials(spark, data, [Job((r, k, rate), r, k, sizes=(("rate", rate), ("seed", 0))) for k in KINDS for r in corpus.ROLES for rate in LEARNING_RATES])
    best: dict[tuple, Done] = {}
    for t in tried:
        key = t.job.name[:2]
        if key not in best or t.valid < best[key].valid:
            best[key] = t
    jobs = [Job((r, k, seed), r, k, sizes=(("rate", best[r, k].job.name[2]), ("seed", seed))) for r, k in sorted(best) for seed in SEEDS]
    jobs += [Job((r, k, 0), r, k) for k in ("wgram", "constant") for r in corpus.ROLES]
    done = trials(spark, data, jobs, {r: summary_model(spark, d, r) for r in corpus.ROLES})
    rows = []
    for r, k in sorted({t.job.name[:2] for t in done}):
        own = sorted((t for t in done if t.job.name[:2] == (r, k)), key=lambda t: t.job.name)
        each, every = [float(t.test.mean()) for t in own], np.concatenate([t.test for t in own])
        rate = best[r, k].job.name[2] if (r, k) in best else None
        rows.append((r, k, rate, len(own), len(own[0].test), float(np.mean(each)), float(np.std(each)), *(float(np.percentile(every, p)) for p in (50, 90, 99, 100))))
    return _frame(spark, rows, "role string, estimator string, rate double, runs int, n int, avg double, spread double, p50 double, p90 double, p99 double, max double")


def _estimate(kind: str, name: str = "biblio"):
    def run(spark, d):
        data = instances(spark, d, name)
        model = summary_model(spark, d, name) if kind == "wgram" else fitted(data, kind)
        test = data.base["test"]
        est = model.estimate([r[0] for r in test], [r[1] for r in test])
        return _frame(spark, [(q, int(k), int(c), float(e)) for (q, k, c), e in zip(test, est)], "q string, delta int, act long, est double")

    return run


for _key, _kind in (("e_wgram", "wgram"), ("e_slots_base", "slots_base"), ("e_slots_prefix", "slots_prefix"), ("e_perthr", "perthr"), ("e_rnn_base", "rnn_base"), ("e_rnn_prefix_conventional", "rnn_conventional"), ("e_rnn_prefix_packed", "rnn_packed")):
    query(_key)(_estimate(_kind))


@query("wk_tradeoff")
def wk_tradeoff(spark, d):
    """Model generation time (labelling and training) against average q-error, by share of the queries, for each role."""
    data, jobs = {}, []
    for r in corpus.ROLES:
        strings, test = corpus.strings(spark, d, r), None
        # all queries by bit planes come first, as their test part serves every share
        for rate in (100, 70, 40, 10):
            cells = counting.closed_forms(strings, learning_queries(spark, d, r, rate)).first()
            for method in ("bits", "trie", "piece"):
                if not affordable(strings, None, method, "prefix", cells=cells):
                    continue
                one = instances(spark, d, r, percent=rate, method=method)
                test = test or one.base["test"]
                key = f"{r} {rate} {method}"
                data[key] = Data({**one.base, "test": test}, one.prefix, one.label_s)
                jobs += [Job((r, rate, method, k), key, k) for k in (("rnn_base", "rnn_packed") if method == "bits" else ("rnn_packed",))]
    rows = [(*t.job.name, data[t.job.data].label_s + t.seconds, float(t.test.mean())) for t in trials(spark, data, jobs)]
    return _frame(spark, rows, "role string, rate int, counter string, estimator string, seconds double, avg_qerr double")


@query("wk_packed")
def wk_packed(spark, d):
    """Packed against conventional learning at equal epochs, for each role and three seeds: mean, spread and speed-up."""
    data = {r: instances(spark, d, r) for r in corpus.ROLES}
    kinds = ("rnn_conventional", "rnn_packed")
    done = trials(spark, data, [Job((r, k, s), r, k, sizes=(("epochs", 8), ("patience", 8), ("seed", s))) for k in kinds for r in corpus.ROLES for s in SEEDS])
    rows = []
    for r in corpus.ROLES:
        took = {k: [t for t in done if t.job.name[:2] == (r, k)] for k in kinds}
        if all(took.values()):
            base = np.mean([t.seconds for t in took["rnn_conventional"]])
            for k in kinds:
                each = [float(t.test.mean()) for t in took[k]]
                seconds = float(np.mean([t.seconds for t in took[k]]))
                rows.append((r, k, seconds, float(base / seconds), took[k][0].steps, float(np.mean(each)), float(np.std(each))))
    return _frame(spark, rows, "role string, learning string, seconds double, speed_up double, cell_steps long, avg_qerr double, spread double")


@query("wk_delta")
def wk_delta(spark, d):
    """q-error by the largest threshold, 1 to 5. The gram estimator stops where its forms exceed their limit."""
    data = {"ency": instances(spark, d, "ency", cap=5)}
    jobs = [Job((cap, k), "ency", k, cap) for cap in (5, 4, 3, 2, 1) for k in ("perthr", "slots_prefix", "rnn_packed")]
    done = trials(spark, data, jobs)
    for cap in (1, 2, 3):
        done += trials(spark, data, [Job((cap, "wgram"), "ency", "wgram", cap)], {"ency": summary_model(spark, d, "ency", cap)})
    return _frame(spark, [(*t.job.name, float(t.test.mean())) for t in done], "cap int, estimator string, avg_qerr double")


@query("wk_trainsize")
def wk_trainsize(spark, d):
    """Seconds and q-error by the share of the training queries."""
    whole = {r: instances(spark, d, r) for r in ("ency", "biblio")}
    data = {f"{r} {p}": whole[r].share(p) for r in whole for p in (20, 40, 60, 80, 100)}
    jobs = [Job((r, p, k), f"{r} {p}", k) for p in (100, 80, 60, 40, 20) for r in whole for k in ("slots_prefix", "perthr", "rnn_packed")]
    return _frame(spark, [(*t.job.name, t.seconds, float(t.test.mean())) for t in trials(spark, data, jobs)], "role string, percent int, estimator string, seconds double, avg_qerr double")


@query("wk_sizes")
def wk_sizes(spark, d):
    """Bytes of each estimator, parameters as 32-bit floats."""
    data = {r: instances(spark, d, r) for r in corpus.ROLES}
    jobs = [Job((r, k), r, k, sizes=(("epochs", 1),)) for r in corpus.ROLES for k in ("perthr", "slots_prefix", "rnn_packed")]
    rows = [(*t.job.name, t.bytes) for t in trials(spark, data, jobs)]
    rows += [(r, "wgram", summary(FULL_CAP).fitted_bytes(corpus.strings(spark, d, r))) for r in corpus.ROLES]
    return _frame(spark, rows, "role string, estimator string, bytes long")


query("a_sizes")(wk_sizes)


@query("wk_esttime")
def wk_esttime(spark, d):
    """Microseconds an estimate, one by one, by query length; the gram estimator up to distance 1."""
    data = instances(spark, d, "biblio")
    rows = []
    every = data.base["valid"] + data.base["test"]
    for kind in ("wgram", "perthr", "slots_prefix", "rnn_packed"):
        model = summary_model(spark, d, "biblio") if kind == "wgram" else fitted(data, kind, epochs=1)
        for low in range(3, 20, 4):
            own = [r for r in every if low <= len(r[0]) < low + 4 and (kind != "wgram" or r[1] <= 1)]
            if own:
                began = time.perf_counter()
                for q, delta, _ in own:
                    model.estimate([q], [delta])
                rows.append((kind, low, len(own), 1e6 * (time.perf_counter() - began) / len(own)))
    return _frame(spark, rows, "estimator string, length_from int, n int, micros double")


@query("wk_ext_percentiles")
def wk_ext_percentiles(spark, d):
    """More percentiles, for every cap and role and the three learnt estimators."""
    data = {r: instances(spark, d, r, cap=5) for r in corpus.ROLES}
    jobs = [Job((r, cap, k), r, k, cap) for cap in (5, 4, 3, 2, 1) for r in corpus.ROLES for k in ("perthr", "slots_prefix", "rnn_packed")]
    found = [(*t.job.name, float(e)) for t in trials(spark, data, jobs) for e in t.test]
    rows = _frame(spark, found, "role string, cap int, estimator string, qerr double")
    p = F.percentile("qerr", F.array(*map(F.lit, (0.25, 0.5, 0.75, 0.9, 0.95, 0.99, 1.0))))
    made = rows.groupBy("role", "cap", "estimator").agg(p.alias("p"))
    return made.select("role", "cap", "estimator", *(F.element_at("p", k + 1).alias(n) for k, n in enumerate(("p25", "p50", "p75", "p90", "p95", "p99", "max"))))
