"""Cardinality estimators: recurrent over prefixes, fixed-slot, one model a threshold, and plain baselines.

``fit`` takes instances as (query, delta, count) or, for prefix data, (query, delta, counts of all prefixes). Counts are
learnt as ``log(max(c, 1))``; estimates are never below 0 in that scale.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

import numpy as np

from .nn import Fitted, Params, dense, dense_back, dense_init, lstm, lstm_back, lstm_init, train

Base = tuple[str, int, int]
Prefix = tuple[str, int, list[int]]


def alphabet_of(queries: Iterable[str]) -> dict[str, int]:
    """Numbers from 1; 0 stands for characters not seen in training."""
    return {c: k for k, c in enumerate(sorted({c for q in queries for c in q}), 1)}


def log_count(c) -> np.ndarray:
    return np.log(np.maximum(np.asarray(c, float), 1))


def q_error(est: np.ndarray, act: np.ndarray) -> np.ndarray:
    e, a = np.maximum(est, 1), np.maximum(act, 1)
    return np.maximum(e / a, a / e)


def size_bytes(params: Params) -> int:
    """As 32-bit floats."""
    return 4 * sum(v.size for v in params.values())


@dataclass
class Recurrent:
    """Character and threshold embeddings, an LSTM, and a decoder applied to the state after each character: the output
    after t characters is the estimate of the prefix of length t. Queries may have any length."""

    cap: int
    units: int = 64
    char_dim: int = 95
    dist_dim: int = 5
    dec_layers: int = 3
    rate: float = 0.01
    batch: int = 32
    epochs: int = 100
    patience: int = 5
    normalise: str = "sum"
    seed: int = 42
    letters: dict[str, int] = field(default_factory=dict)
    params: Params = field(default_factory=dict)
    fitted: Fitted | None = None

    def _start(self, queries: Iterable[str]) -> None:
        rng = np.random.default_rng(self.seed)
        self.letters = alphabet_of(queries)
        self.params = {"char": rng.normal(0, 0.1, (len(self.letters) + 1, self.char_dim)), "dist": rng.normal(0, 0.1, (self.cap + 1, self.dist_dim))}
        self.params |= lstm_init(rng, self.char_dim + self.dist_dim, self.units)
        self.params |= dense_init(rng, [self.units] * self.dec_layers + [1], "dec")

    def _encode(self, queries: list[str], deltas: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        n = np.array([len(q) for q in queries])
        codes = np.zeros((int(n.max()), len(queries)), np.int64)
        for k, q in enumerate(queries):
            codes[: len(q), k] = [self.letters.get(c, 0) for c in q]
        return codes, np.array(deltas), n

    def _forward(self, codes: np.ndarray, deltas: np.ndarray):
        steps, rows = codes.shape
        x = np.concatenate([self.params["char"][codes], np.broadcast_to(self.params["dist"][deltas], (steps, rows, self.dist_dim))], 2)
        h, kept = lstm(self.params, x)
        z, inputs = dense(self.params, "dec", self.dec_layers, h.reshape(-1, self.units))
        return x, kept, inputs, z.reshape(steps, rows)

    def loss(self, queries: list[str], deltas: list[int], targets: np.ndarray, weight: np.ndarray) -> tuple[float, Params, int]:
        """Weighted squared error of logarithms over all (step, row) outputs; ``targets`` and ``weight``: (steps, rows).
        Outputs under 0 are read as 0 but still pull, so they can't die."""
        codes, d, n = self._encode(queries, deltas)
        x, kept, inputs, z = self._forward(codes, d)
        gap = np.where((z < 0) & (targets <= 0), 0, z - targets)
        value = float((weight * gap**2).sum())
        grads: Params = {}
        dh = dense_back(self.params, "dec", self.dec_layers, inputs, (2 * weight * gap).reshape(-1, 1), grads)
        dx = lstm_back(self.params, x, kept, dh.reshape(*codes.shape, self.units), grads)
        char, dist = np.zeros_like(self.params["char"]), np.zeros_like(self.params["dist"])
        np.add.at(char, codes, dx[:, :, : self.char_dim])
        np.add.at(dist, d, dx[:, :, self.char_dim :].sum(0))
        grads |= {"char": char, "dist": dist}
        return value, grads, int(n.sum())

    def _fit(self, rows: list[tuple], make, valid: list[Base]) -> Recurrent:
        lengths = np.array([len(r[0]) for r in rows])

        def batches(rng):
            order = np.lexsort((rng.random(len(rows)), lengths))
            parts = [order[k : k + self.batch] for k in range(0, len(order), self.batch)]
            rng.shuffle(parts)
            yield from parts

        def gradient(part):
            own = [rows[k] for k in part]
            targets, weight = make(own)
            return self.loss([r[0] for r in own], [r[1] for r in own], targets, weight)

        def validate():
            est = self.estimate([r[0] for r in valid], [r[1] for r in valid])
            return float(q_error(est, np.array([r[2] for r in valid], float)).mean())

        self.fitted = train(self.params, batches, gradient, validate if valid else lambda: 0.0, rate=self.rate, epochs=self.epochs, patience=self.patience if valid else self.epochs, seed=self.seed)
        return self

    def fit_conventional(self, rows: list[Base], valid: list[Base]) -> Recurrent:
        """Learns from the last state of each instance; prefix data come unrolled, a pass for each prefix."""
        self._start(r[0] for r in rows)

        def make(own):
            steps = max(len(r[0]) for r in own)
            targets, weight = np.zeros((steps, len(own))), np.zeros((steps, len(own)))
            for k, (q, _, c) in enumerate(own):
                targets[len(q) - 1, k] = log_count(c)
                weight[len(q) - 1, k] = 1 / len(own)
            return targets, weight

        return self._fit(rows, make, valid)

    def packed_targets(self, own: list[Prefix]) -> tuple[np.ndarray, np.ndarray]:
        steps = max(len(r[0]) for r in own)
        targets, weight = np.zeros((steps, len(own))), np.zeros((steps, len(own)))
        for k, (q, _, cards) in enumerate(own):
            targets[: len(q), k] = log_count(cards)
            weight[: len(q), k] = 1 / len(own) / (len(q) if self.normalise == "mean" else 1)
        return targets, weight

    def fit_packed(self, rows: list[Prefix], valid: list[Base]) -> Recurrent:
        """One pass an instance learns all its prefixes."""
        self._start(r[0] for r in rows)
        return self._fit(rows, self.packed_targets, valid)

    def estimate_prefixes(self, queries: list[str], deltas: list[int]) -> list[np.ndarray]:
        out: list[np.ndarray] = [np.empty(0)] * len(queries)
        order = sorted(range(len(queries)), key=lambda k: len(queries[k]))
        for lo in range(0, len(order), 512):
            part = order[lo : lo + 512]
            codes, d, n = self._encode([queries[k] for k in part], [deltas[k] for k in part])
            z = np.exp(np.clip(self._forward(codes, d)[3], 0, 60))
            for j, k in enumerate(part):
                out[k] = z[: n[j], j]
        return out

    def estimate(self, queries: list[str], deltas: list[int]) -> np.ndarray:
        return np.array([e[-1] for e in self.estimate_prefixes(queries, deltas)])


@dataclass
class Slots:
    """A feed-forward model over one-hot characters in a fixed number of places. Its outputs are non-negative increments
    summed over thresholds, so estimates rise with the threshold. Longer queries are refused."""

    cap: int
    longest: int = 20
    units: int = 64
    rate: float = 0.01
    batch: int = 32
    epochs: int = 100
    patience: int = 5
    seed: int = 42
    letters: dict[str, int] = field(default_factory=dict)
    params: Params = field(default_factory=dict)
    fitted: Fitted | None = None

    def _codes(self, queries: list[str]) -> np.ndarray:
        """Rows of the first weight matrix that a query's places pick; the last letter number is padding."""
        width = len(self.letters) + 2
        out = np.empty((len(queries), self.longest), np.int64)
        for k, q in enumerate(queries):
            if len(q) > self.longest:
                raise ValueError(f"a query of {len(q)} characters; this estimator takes {self.longest}")
            own = [self.letters.get(c, 0) for c in q] + [width - 1] * (self.longest - len(q))
            out[k] = np.arange(self.longest) * width + own
        return out

    def _forward(self, codes: np.ndarray):
        first = self.params["in.w"][codes].sum(1) + self.params["in.b"]
        h = np.where(first > 0, first, 0.01 * first)
        z, kept = dense(self.params, "out", 2, h)
        inc = np.logaddexp(0, z)
        return first, kept, z, np.cumsum(inc, 1)

    def _gradient(self, codes: np.ndarray, deltas: np.ndarray, targets: np.ndarray):
        first, kept, z, total = self._forward(codes)
        gap = total[np.arange(len(codes)), deltas] - targets
        grad = 2 * gap[:, None] / len(codes) * (np.arange(self.cap + 1) <= deltas[:, None]) / (1 + np.exp(-z))
        grads: Params = {}
        dh = dense_back(self.params, "out", 2, kept, grad, grads)
        dh = np.where(first > 0, dh, 0.01 * dh)
        w = np.zeros_like(self.params["in.w"])
        np.add.at(w, codes, dh[:, None, :])
        grads |= {"in.w": w, "in.b": dh.sum(0)}
        return float((gap**2).mean()), grads, len(codes)

    def fit(self, rows: list[Base], valid: list[Base]) -> Slots:
        rng = np.random.default_rng(self.seed)
        self.letters = alphabet_of(r[0] for r in rows)
        width = self.longest * (len(self.letters) + 2)
        self.params = {"in.w": rng.normal(0, np.sqrt(1 / self.longest), (width, self.units)), "in.b": np.zeros(self.units)}
        self.params |= dense_init(rng, [self.units, self.units, self.cap + 1], "out")
        codes, deltas = self._codes([r[0] for r in rows]), np.array([r[1] for r in rows])
        targets = log_count([r[2] for r in rows])

        def batches(rng):
            order = rng.permutation(len(rows))
            for k in range(0, len(rows), self.batch):
                yield order[k : k + self.batch]

        def validate():
            est = self.estimate([r[0] for r in valid], [r[1] for r in valid])
            return float(q_error(est, np.array([r[2] for r in valid], float)).mean())

        self.fitted = train(self.params, batches, lambda part: self._gradient(codes[part], deltas[part], targets[part]), validate if valid else lambda: 0.0, rate=self.rate, epochs=self.epochs, patience=self.patience if valid else self.epochs, seed=self.seed)
        return self

    def estimate(self, queries: list[str], deltas: list[int]) -> np.ndarray:
        total = self._forward(self._codes(queries))[3]
        return np.exp(np.clip(total[np.arange(len(queries)), np.array(deltas)], 0, 60))


@dataclass
class PerThreshold:
    """A model for each threshold: hashed character grams are embedded so that, of a query and two of its prefixes, the
    one of the closer count is the nearer (a triplet margin); a regressor reads the frozen embedding. Prefix data only."""

    cap: int
    buckets: int = 512
    units: int = 64
    margin: float = 0.2
    rate: float = 0.01
    batch: int = 32
    epochs: int = 60
    patience: int = 5
    seed: int = 42
    models: list[Params] = field(default_factory=list)
    seconds: float = 0.0

    def _grams(self, q: str) -> np.ndarray:
        out = np.zeros(self.buckets)
        marked = f"^{q}"
        for n in (1, 2, 3):
            for k in range(len(marked) - n + 1):
                code = 0
                for c in marked[k : k + n]:
                    code = (code * 1_000_003 + ord(c) + 7) % 2_147_483_647
                out[(code + n) % self.buckets] += 1
        return out / 4

    def _embed(self, p: Params, x: np.ndarray):
        return dense(p, "emb", 2, x)

    def fit(self, rows: list[Prefix], valid: list[Base]) -> PerThreshold:
        for delta in range(self.cap + 1):
            own = [r for r in rows if r[1] == delta]
            held = [r for r in valid if r[1] == delta]
            self.models.append(self._fit_one(own, held, self.seed + delta))
        return self

    def _fit_one(self, rows: list[Prefix], valid: list[Base], seed: int) -> Params:
        rng = np.random.default_rng(seed)
        p = dense_init(rng, [self.buckets, self.units, self.units], "emb")
        triples = []
        for q, _, cards in rows:
            if len(q) < 3:
                continue
            a, b = sorted(rng.choice(len(q) - 1, 2, replace=False))
            log = log_count([cards[-1], cards[a], cards[b]])
            near, far = (a, b) if abs(log[0] - log[1]) <= abs(log[0] - log[2]) else (b, a)
            triples.append((q, q[: near + 1], q[: far + 1]))
        cache: dict[str, np.ndarray] = {}

        def grams(texts):
            return np.stack([cache.setdefault(t, self._grams(t)) if t not in cache else cache[t] for t in texts])

        def pull(part):
            own = [triples[k] for k in part]
            x = grams([t for col in zip(*own) for t in col])
            e, kept = self._embed(p, x)
            a, n, f = np.split(e, 3)
            on = ((a - n) ** 2).sum(1) - ((a - f) ** 2).sum(1) + self.margin > 0
            g = np.concatenate([2 * (f - n), 2 * (n - a), 2 * (a - f)]) * np.tile(on, 3)[:, None] / len(own)
            grads: Params = {}
            dense_back(p, "emb", 2, kept, g, grads)
            return float(on.mean()), grads, len(own)

        def shuffled(size):
            def batches(rng):
                order = rng.permutation(size)
                for k in range(0, size, self.batch):
                    yield order[k : k + self.batch]

            return batches

        first = train(p, shuffled(len(triples)), pull, lambda: 0.0, rate=self.rate, epochs=max(2, self.epochs // 6), patience=self.epochs, seed=seed)
        flat = [(q[: t + 1], c) for q, _, cards in rows for t, c in enumerate(cards)]
        flat = sorted(set(flat))
        emb = self._embed(p, grams([q for q, _ in flat]))[0] if flat else np.zeros((0, self.units))
        target = log_count([c for _, c in flat])
        head = dense_init(rng, [self.units, self.units, 1], "head")

        def regress(part):
            z, kept = dense(head, "head", 2, emb[part])
            gap = z[:, 0] - target[part]
            grads: Params = {}
            dense_back(head, "head", 2, kept, (2 * gap / len(part))[:, None], grads)
            return float((gap**2).mean()), grads, len(part)

        def validate():
            est = self._estimate_one(p | head, [r[0] for r in valid])
            return float(q_error(est, np.array([r[2] for r in valid], float)).mean())

        second = train(head, shuffled(len(flat)), regress, validate if valid else lambda: 0.0, rate=self.rate, epochs=self.epochs, patience=self.patience if valid else self.epochs, seed=seed)
        self.seconds += first.seconds + second.seconds
        return p | head

    def _estimate_one(self, p: Params, queries: list[str]) -> np.ndarray:
        e = self._embed(p, np.stack([self._grams(q) for q in queries]))[0]
        return np.exp(np.clip(dense(p, "head", 2, e)[0][:, 0], 0, 60))

    def estimate(self, queries: list[str], deltas: list[int]) -> np.ndarray:
        out = np.empty(len(queries))
        d = np.array(deltas)
        for delta in np.unique(d):
            own = np.flatnonzero(d == delta)
            out[own] = self._estimate_one(self.models[delta], [queries[k] for k in own])
        return out

    @property
    def params(self) -> Params:
        return {f"{d}.{k}": v for d, m in enumerate(self.models) for k, v in m.items()}


@dataclass
class Constant:
    """The mean in log space for each threshold."""

    cap: int
    params: Params = field(default_factory=dict)

    def fit(self, rows: list[Base], valid: list[Base] | None = None) -> Constant:
        self.params = {"mean": np.array([np.mean([log_count(c) for _, d, c in rows if d == k] or [0.0]) for k in range(self.cap + 1)])}
        return self

    def estimate(self, queries: list[str], deltas: list[int]) -> np.ndarray:
        return np.exp(self.params["mean"][np.array(deltas)])
