"""Autoencoders and sparsely gated mixtures of them, in numpy, trained end to end.

Inputs are one scalar a column in [0, 1]. The decoder ends in a head shaped by the column types: one
node for a number or a binary column, one for each value of a category, either each with its own
weights or through a shared layer that an auxiliary layer and a signal node feed.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class NetSpec:
    """``cards``: number of values of each column, 0 for a number, 2 for a binary column."""

    cards: tuple[int, ...]
    code_width: int
    n_experts: int = 1
    hidden: tuple[int, ...] = ()
    shared: str = ""  # '', or the signal of the shared head: 'scalar', 'masked', 'onehot'

    @staticmethod
    def default(cards, code_width: int, n_experts: int = 1, shared: str = "") -> NetSpec:
        n = 2 * len(cards)
        return NetSpec(tuple(cards), code_width, n_experts, (n, n), shared)

    @staticmethod
    def linear(cards, code_width: int) -> NetSpec:
        return NetSpec(tuple(cards), code_width, 1, (), "")

    @property
    def categories(self) -> list[int]:
        return [j for j, d in enumerate(self.cards) if d > 2]

    @property
    def singles(self) -> list[int]:
        return [j for j, d in enumerate(self.cards) if d <= 2]


def output_nodes(cards) -> int:
    """Output nodes of the plain head: one for a number or a binary column, one for each value of a category."""
    return sum(d if d > 2 else 1 for d in cards)


def head_weights(cards, width: int, shared: bool) -> int:
    """Connections of the categorical head behind a layer of ``width`` nodes (no biases)."""
    cats = [d for d in cards if d > 2]
    if not cats:
        return 0
    return width * len(cats) + (len(cats) + 1) * max(cats) if shared else width * sum(cats)


def _dense(rng, n_in: int, n_out: int) -> list[np.ndarray]:
    return [rng.normal(0, (2 / max(n_in, 1)) ** 0.5, (n_in, n_out)), np.zeros(n_out)]


class Expert:
    """One autoencoder. Parameters are a flat list; ``decoder`` of them make the decoder."""

    def __init__(self, spec: NetSpec, seed: int):
        rng = np.random.default_rng(seed)
        self.spec = spec
        dims = [len(spec.cards), *spec.hidden, spec.code_width]
        self.enc = [_dense(rng, a, b) for a, b in zip(dims, dims[1:])]
        self.enc[-1][1] += 0.5
        dims = [spec.code_width, *reversed(spec.hidden)]
        self.dec = [_dense(rng, a, b) for a, b in zip(dims, dims[1:])]
        last = dims[-1]
        self.single = _dense(rng, last, len(spec.singles))
        cats = [spec.cards[j] for j in spec.categories]
        if not spec.shared:
            self.cat = [_dense(rng, last, d) for d in cats]
        else:
            aux = _dense(rng, last, len(cats))
            extra = {"scalar": 1, "masked": 1, "onehot": len(cats)}[spec.shared]
            self.cat = [aux, _dense(rng, len(cats) + extra, max(cats, default=1))] if cats else []

    def params(self) -> list[np.ndarray]:
        return [x for pair in [*self.enc, *self.dec, self.single, *self.cat] for x in pair]

    def weights(self) -> int:
        """Weights of the decoder, biases included."""
        return sum(x.size for pair in [*self.dec, self.single, *self.cat] for x in pair)

    def encode(self, x: np.ndarray, tape: list | None = None) -> np.ndarray:
        h = x
        for i, (w, b) in enumerate(self.enc):
            a = h @ w + b
            if tape is not None:
                tape.append((h, a))
            h = np.clip(a, 0, 1) if i == len(self.enc) - 1 else np.maximum(a, 0)
        return h

    def _signal(self, act: np.ndarray, j: int, n: int) -> np.ndarray:
        kind = self.spec.shared
        if kind == "scalar":
            return np.concatenate((act, np.full((len(act), 1), (j + 1) / n)), 1)
        if kind == "masked":
            only = np.zeros_like(act)
            only[:, j] = act[:, j]
            return np.concatenate((only, np.full((len(act), 1), (j + 1) / n)), 1)
        return np.concatenate((act, np.tile(np.eye(n)[j], (len(act), 1))), 1)

    def decode(self, z: np.ndarray, tape: dict | None = None) -> tuple[np.ndarray, list[np.ndarray]]:
        """(outputs of numbers and binary logits, logits of each category)."""
        h, hs = z, [z]
        pre = []
        for w, b in self.dec:
            a = h @ w + b
            pre.append(a)
            h = np.maximum(a, 0)
            hs.append(h)
        one = h @ self.single[0] + self.single[1]
        spec, cats = self.spec, self.spec.categories
        if not spec.shared:
            logits = [h @ w + b for w, b in self.cat]
            inner = None
        elif cats:
            aux = h @ self.cat[0][0] + self.cat[0][1]
            act = np.maximum(aux, 0)
            feeds = [self._signal(act, j, len(cats)) for j in range(len(cats))]
            logits = [(f @ self.cat[1][0] + self.cat[1][1])[:, : spec.cards[c]] for f, c in zip(feeds, cats)]
            inner = (aux, act, feeds)
        else:
            logits, inner = [], None
        if tape is not None:
            tape.update(hs=hs, pre=pre, inner=inner)
        return one, logits

    def loss_rows(self, x: np.ndarray, codes: np.ndarray, want_grad: bool = False, weight: np.ndarray | None = None, tolerance: np.ndarray | None = None):
        """Loss of each row; with ``want_grad`` also the gradients of its ``weight``-ed sum.

        Squared error for numbers (beyond ``tolerance``, if given), cross-entropy for binary columns and categories.
        """
        spec, et, dt = self.spec, [], {}
        z = self.encode(x, et)
        one, logits = self.decode(z, dt)
        singles = spec.singles
        number = np.array([spec.cards[j] == 0 for j in singles], bool)
        t = x[:, singles] if len(singles) else np.zeros((len(x), 0))
        p = 1 / (1 + np.exp(-np.clip(one, -40, 40)))
        gap = one - t
        if tolerance is not None:
            gap = np.sign(gap) * np.maximum(np.abs(gap) - tolerance[singles], 0)
        loss = np.where(number, 4 * gap * gap, -(t * np.log(p + 1e-12) + (1 - t) * np.log(1 - p + 1e-12))).sum(1)
        soft = []
        at = np.arange(len(x))
        for q, c in zip(logits, spec.categories):
            e = np.exp(q - q.max(1, keepdims=True))
            e /= e.sum(1, keepdims=True)
            loss = loss - np.log(e[at, codes[:, c]] + 1e-12)
            soft.append(e)
        if not want_grad:
            return loss
        w = weight[:, None]
        d_one = np.where(number, 8 * gap, p - t) * w
        d_cat = []
        for e, c in zip(soft, spec.categories):
            d = e.copy()
            d[at, codes[:, c]] -= 1
            d_cat.append(d * w)
        h = dt["hs"][-1]
        g_single = [h.T @ d_one, d_one.sum(0)]
        dh = d_one @ self.single[0].T
        if not spec.shared:
            g_cat = [[h.T @ d, d.sum(0)] for d in d_cat]
            for d, (cw, _) in zip(d_cat, self.cat):
                dh = dh + d @ cw.T
        elif d_cat:
            aux, act, feeds = dt["inner"]
            gw, gb = np.zeros_like(self.cat[1][0]), np.zeros_like(self.cat[1][1])
            d_act = np.zeros_like(act)
            n = len(d_cat)
            for j, (d, f) in enumerate(zip(d_cat, feeds)):
                k = d.shape[1]
                gw[:, :k] += f.T @ d
                gb[:k] += d.sum(0)
                df = d @ self.cat[1][0][:, :k].T
                if spec.shared == "masked":
                    d_act[:, j] += df[:, j]
                else:
                    d_act += df[:, :n]
            d_aux = d_act * (aux > 0)
            g_cat = [[h.T @ d_aux, d_aux.sum(0)], [gw, gb]]
            dh = dh + d_aux @ self.cat[0][0].T
        else:
            g_cat = []
        g_dec = []
        for (cw, _), a, below in zip(reversed(self.dec), reversed(dt["pre"]), reversed(dt["hs"][:-1])):
            da = dh * (a > 0)
            g_dec.append([below.T @ da, da.sum(0)])
            dh = da @ cw.T
        g_enc = []
        for i in range(len(self.enc) - 1, -1, -1):
            below, a = et[i]
            # a clipped code still learns to come back into its range
            live = ((a > 0) | (dh < 0)) & ((a < 1) | (dh > 0)) if i == len(self.enc) - 1 else a > 0
            da = dh * live
            g_enc.append([below.T @ da, da.sum(0)])
            dh = da @ self.enc[i][0].T
        grads = [x for pair in [*reversed(g_enc), *reversed(g_dec), g_single, *g_cat] for x in pair]
        return loss, grads


class Mixture:
    """Experts behind a gate. The gate is a model of its own with one output for each expert."""

    def __init__(self, spec: NetSpec, seed: int = 42):
        self.spec = spec
        self.experts = [Expert(spec, seed + 101 * e) for e in range(spec.n_experts)]
        rng = np.random.default_rng(seed + 7)
        n = len(spec.cards)
        self.gate = [*_dense(rng, n, 2 * n), *_dense(rng, 2 * n, spec.n_experts)] if spec.n_experts > 1 else []

    def gate_logits(self, x: np.ndarray, tape: list | None = None) -> np.ndarray:
        w1, b1, w2, b2 = self.gate
        a = x @ w1 + b1
        h = np.maximum(a, 0)
        if tape is not None:
            tape += [a, h]
        return h @ w2 + b2

    def route(self, x: np.ndarray) -> np.ndarray:
        """The gate's expert of each row; ties go to the lower number."""
        return self.gate_logits(x).argmax(1) if self.gate else np.zeros(len(x), np.int64)

    def predict(self, x: np.ndarray, mode: str = "dispatch") -> tuple[np.ndarray, list[np.ndarray]]:
        """Outputs of each row's expert: all experts see all rows and are masked ('masked'), or each sees its own ('dispatch')."""
        who = self.route(x)
        if mode == "masked":
            every = [e.decode(e.encode(x)) for e in self.experts]
            at = np.arange(len(x))
            return np.stack([o for o, _ in every])[who, at], [np.stack(q)[who, at] for q in zip(*(c for _, c in every))]
        one = np.zeros((len(x), len(self.spec.singles)))
        cats = [np.zeros((len(x), self.spec.cards[j])) for j in self.spec.categories]
        for k, e in enumerate(self.experts):
            rows = np.flatnonzero(who == k)
            o, c = e.decode(e.encode(x[rows]))
            one[rows] = o
            for out, q in zip(cats, c):
                out[rows] = q
        return one, cats

    def cheapest(self, x: np.ndarray, codes: np.ndarray) -> np.ndarray:
        """The expert of least loss for each row: allowed, as the mapping is stored."""
        return np.argmin([e.loss_rows(x, codes) for e in self.experts], axis=0)

    def params(self) -> list[np.ndarray]:
        return [p for e in self.experts for p in e.params()] + self.gate

    def loss_and_grads(self, x: np.ndarray, codes: np.ndarray, tolerance: np.ndarray | None = None, sharpness: float = 4.0):
        """Mean loss under the gate's mix, and gradients: the expert that does best on a row learns from it, and the gate learns to pick it.

        ``sharpness``: how strongly losses, against their batch mean, move a row to its best expert.
        """
        n = len(x)
        if not self.gate:
            loss, grads = self.experts[0].loss_rows(x, codes, True, np.full(len(x), 1 / n), tolerance)
            return loss.sum() / n, grads
        tape: list = []
        g = self.gate_logits(x, tape)
        g = np.exp(g - g.max(1, keepdims=True))
        g /= g.sum(1, keepdims=True)
        losses = np.stack([e.loss_rows(x, codes, tolerance=tolerance) for e in self.experts], 1)
        # the posterior of each expert given how well it does: the responsible one gets the row
        post = np.log(g + 1e-12) - sharpness * losses / (losses.min(1).mean() + 1e-9)
        post = np.exp(post - post.max(1, keepdims=True))
        post /= post.sum(1, keepdims=True)
        grads = []
        for k, e in enumerate(self.experts):
            grads += e.loss_rows(x, codes, True, post[:, k] / n, tolerance)[1]
        d = (g - post) / n
        a, h = tape
        da = (d @ self.gate[2].T) * (a > 0)
        grads += [x.T @ da, da.sum(0), h.T @ d, d.sum(0)]
        return float((post * losses).sum() / n), grads


@dataclass
class Stop:
    """Training ends when the loss has not fallen by ``tol`` (relative) for ``patience`` epochs, or after ``epochs``."""

    tol: float = 2e-3
    patience: int = 4
    epochs: int = 40


class _Run:
    """Adam on one mixture, epoch by epoch."""

    def __init__(self, x, codes, spec, seed, batch, rate, tolerance, epochs):
        self.x, self.codes, self.tolerance, self.rate, self.epochs = x, codes, tolerance, rate, epochs
        self.net = Mixture(spec, seed)
        self.params = self.net.params()
        self.m, self.v = [np.zeros_like(p) for p in self.params], [np.zeros_like(p) for p in self.params]
        self.rng, self.t, self.epoch, self.loss = np.random.default_rng(seed), 0, 0, np.inf
        self.batch = int(min(batch, max(32, len(x) // 40)))

    def advance(self) -> float:
        n, total = len(self.x), 0.0
        order = self.rng.permutation(n)
        lr = self.rate * 0.5 * (1 + np.cos(np.pi * self.epoch / self.epochs))
        for i in range(0, n, self.batch):
            rows = order[i : i + self.batch]
            loss, grads = self.net.loss_and_grads(self.x[rows], self.codes[rows], self.tolerance, min(4.0, 0.5 + self.epoch / 4))
            total += loss * len(rows)
            self.t += 1
            a = lr * (1 - 0.99**self.t) ** 0.5 / (1 - 0.9**self.t)
            for p, g, m, v in zip(self.params, grads, self.m, self.v):
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                p -= a * m / (np.sqrt(v) + 1e-8)
        self.epoch += 1
        self.loss = total / n
        return self.loss


def fit_local(x: np.ndarray, codes: np.ndarray, spec: NetSpec, seed: int = 42, stop: Stop | None = None, batch: int = 256, rate: float = 0.02, tolerance: np.ndarray | None = None, starts: int = 3) -> Mixture:
    """End-to-end training on the rows at hand by Adam on mini-batches until convergence.

    Small layers can start out dead: of ``starts`` seeds the one that leads after a few epochs goes on.
    """
    stop = stop or Stop()
    if not len(x) or spec.code_width == 0:
        return fit_constant(Mixture(spec, seed), x, codes)
    runs = [_Run(x, codes, spec, seed + 1000 * k, batch, rate, tolerance, stop.epochs) for k in range(starts)]
    for _ in range(min(4, max(1, stop.epochs // 8))):
        for r in runs:
            r.advance()
    run = min(runs, key=lambda r: r.loss)
    best, bad = run.loss, 0
    while run.epoch < stop.epochs and bad < stop.patience:
        loss = run.advance()
        bad = bad + 1 if loss > best * (1 - stop.tol) else 0
        best = min(best, loss)
    return run.net


def fit_constant(net: Mixture, x: np.ndarray, codes: np.ndarray) -> Mixture:
    """No code at all: the head's biases predict each column's middle or most frequent values."""
    spec = net.spec
    for e in net.experts:
        for p in e.params():
            p[...] = 0
        if len(x):
            one = x[:, spec.singles]
            number = np.array([spec.cards[j] == 0 for j in spec.singles], bool)
            e.single[1][...] = np.where(number, np.median(one, axis=0), one.mean(0) - 0.5) if one.shape[1] else 0
            if not spec.shared:
                for (_, b), c in zip(e.cat, spec.categories):
                    b[...] = np.log(np.bincount(codes[:, c], minlength=spec.cards[c])[: spec.cards[c]] + 0.5)
    return net
