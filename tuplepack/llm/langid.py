"""Language identification by a bidirectional gated recurrent network over bytes.

The network is trained in numpy by backpropagation through time on a bounded, stratified sample of
labelled documents. It labels every byte position; a document's probabilities are the mean over its
positions. Texts are read whole, in windows of WINDOW bytes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

WINDOW = 128
HIDDEN = 8
#: Bound of the sample: labelled texts of each language, texts of all languages, and windows of each text.
DOCS_PER_LANG = 500
SAMPLE_DOCS = 100_000
WINDOWS_PER_DOC = 6
_LETTER = regex.compile(r"\p{L}")


def _sigmoid(x):
    return 1 / (1 + np.exp(-x))


class BiGRU:
    """Byte network: per direction an input table (256 x 3H, biases included) and a recurrent matrix (H x 3H)."""

    def __init__(self, langs: list[str], hidden: int = HIDDEN, seed: int = 1):
        rng = np.random.default_rng(seed)
        self.langs, self.hidden = langs, hidden
        self.p = {}
        for d in "fb":
            self.p["e" + d] = rng.normal(0, 0.5, (256, 3 * hidden))
            self.p["u" + d] = rng.normal(0, hidden**-0.5, (hidden, 3 * hidden))
            self.p["w" + d] = rng.normal(0, hidden**-0.5, (hidden, max(1, len(langs))))
        self.p["c"] = np.zeros(max(1, len(langs)))
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    def _forward(self, x: np.ndarray, d: str):
        """States and gates of one direction; x: T x B bytes in the order they are read."""
        e, u, n = self.p["e" + d], self.p["u" + d], self.hidden
        h = np.zeros((x.shape[1], n), np.float32)
        states, gates = [], []
        for row in x:
            a, g = e[row], h @ u
            zr = _sigmoid(a[:, : 2 * n] + g[:, : 2 * n])
            m = np.tanh(a[:, 2 * n :] + zr[:, n:] * g[:, 2 * n :])
            gates.append((h, zr, m, g[:, 2 * n :]))
            h = m + zr[:, :n] * (h - m)
            states.append(h)
        return states, gates

    def _backward(self, x, gates, dh_out, d, grad):
        e, u, n = self.p["e" + d], self.p["u" + d], self.hidden
        ge, gu = np.zeros_like(e), np.zeros_like(u)
        dh = np.zeros_like(dh_out[0])
        for t in range(len(x) - 1, -1, -1):
            h, zr, m, gm = gates[t]
            z, r = zr[:, :n], zr[:, n:]
            dh = dh + dh_out[t]
            da_m = dh * (1 - z) * (1 - m * m)
            da_z = dh * (h - m) * z * (1 - z)
            da_r = da_m * gm * r * (1 - r)
            da = np.concatenate((da_z, da_r, da_m), 1)
            dg = np.concatenate((da_z, da_r, da_m * r), 1)
            np.add.at(ge, x[t], da)
            gu += h.T @ dg
            dh = dh * z + dg @ u.T
        grad["e" + d], grad["u" + d] = ge, gu

    def loss_and_grad(self, x: np.ndarray, mask: np.ndarray, y: np.ndarray):
        """Mean cross-entropy over real positions (x: T x B bytes, mask: T x B, y: B) and its gradient."""
        t, b = x.shape
        sf, gf = self._forward(x, "f")
        sb, gb = self._forward(x[::-1], "b")
        sb = sb[::-1]
        grad = {}
        total = mask.sum()
        logits = np.stack([sf[i] @ self.p["wf"] + sb[i] @ self.p["wb"] for i in range(t)]) + self.p["c"]
        logits -= logits.max(-1, keepdims=True)
        p = np.exp(logits)
        p /= p.sum(-1, keepdims=True)
        at = np.arange(b)
        loss = -(np.log(np.maximum(p[:, at, y], 1e-12)) * mask).sum() / total
        p[:, at, y] -= 1
        p *= (mask / total)[:, :, None]
        grad["c"] = p.sum((0, 1))
        grad["wf"] = sum(sf[i].T @ p[i] for i in range(t))
        grad["wb"] = sum(sb[i].T @ p[i] for i in range(t))
        self._backward(x, gf, [q @ self.p["wf"].T for q in p], "f", grad)
        self._backward(x[::-1], gb, [q @ self.p["wb"].T for q in p[::-1]], "b", grad)
        return loss, grad

    def fit(self, windows: np.ndarray, lengths: np.ndarray, y: np.ndarray, steps: int = 260, batch: int = 256, rate: float = 0.02, seed: int = 2) -> list[float]:
        """Adam on random batches of windows (W x T bytes)."""
        rng = np.random.default_rng(seed)
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v2 = {k: np.zeros_like(v) for k, v in self.p.items()}
        losses = []
        for s in range(1, steps + 1) if len(windows) else ():
            i = rng.integers(0, len(windows), batch)
            x = np.ascontiguousarray(windows[i].T)
            mask = (np.arange(x.shape[0])[:, None] < lengths[i][None, :]).astype(np.float32)
            loss, grad = self.loss_and_grad(x, mask, y[i])
            norm = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
            lr = rate * min(1.0, 2 * (1 - s / (steps + 1))) * min(1.0, 1.0 / max(norm, 1e-9))
            for k, g in grad.items():
                m[k] += 0.1 * (g - m[k])
                v2[k] += 0.01 * (g * g - v2[k])
                self.p[k] -= (lr * (m[k] / (1 - 0.9**s)) / (np.sqrt(v2[k] / (1 - 0.99**s)) + 1e-8)).astype(np.float32)
            losses.append(float(loss))
        return losses

    def _states(self, x: np.ndarray, d: str):
        """The states of one direction, step by step, without what training needs."""
        e, u, n = self.p["e" + d], self.p["u" + d], self.hidden
        h = np.zeros((x.shape[1], n), np.float32)
        u_zr, u_m = np.ascontiguousarray(-u[:, : 2 * n]), np.ascontiguousarray(u[:, 2 * n :])
        e_zr, e_m = np.ascontiguousarray(-e[:, : 2 * n]), np.ascontiguousarray(e[:, 2 * n :])
        for row in x:
            zr = h @ u_zr
            zr += e_zr.take(row, axis=0)
            np.minimum(zr, 60, out=zr)
            np.exp(zr, out=zr)
            zr += 1
            np.reciprocal(zr, out=zr)
            m = h @ u_m
            m *= zr[:, n:]
            m += e_m.take(row, axis=0)
            np.tanh(m, out=m)
            h = h - m
            h *= zr[:, :n]
            h += m
            yield h

    def positions(self, x: np.ndarray):
        """Probabilities (B x L) at each position of T x B bytes, from the last to the first: (t, p)."""
        front = [h @ self.p["wf"] + self.p["c"] for h in self._states(x, "f")]
        for t, h in zip(range(len(x) - 1, -1, -1), self._states(x[::-1], "b")):
            q = front[t]
            q += h @ self.p["wb"]
            q -= q.max(1, keepdims=True)
            np.exp(q, out=q)
            q /= q.sum(1, keepdims=True)
            yield t, q

    def documents(self, texts: list, block: int = 2048) -> np.ndarray:
        """Mean position probabilities of each text (texts without bytes: zeros)."""
        windows, lengths, owner = cut_windows(texts)
        sums = np.zeros((len(windows), len(self.langs)), np.float64)
        for i in range(0, len(windows), block):
            x = np.ascontiguousarray(windows[i : i + block].T)
            n = lengths[i : i + block]
            full = int(n.min()) if len(n) else 0
            part = np.zeros((x.shape[1], len(self.langs)), np.float32)
            for t, p in self.positions(x):
                part += p if t < full else p * (t < n)[:, None]
            sums[i : i + block] = part
        out = np.zeros((len(texts), len(self.langs)))
        np.add.at(out, owner, sums)
        total = np.bincount(owner, lengths, minlength=len(texts))
        return out / np.maximum(total, 1)[:, None]


def cut_windows(texts: list, most: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(W x WINDOW bytes, zero-padded; real lengths; text numbers) of whole texts, or of ``most`` spread windows."""
    parts, lengths, owner = [], [], []
    for k, t in enumerate(texts):
        raw = t.encode("utf-8", "surrogatepass") if t else b""
        n = -(-len(raw) // WINDOW)
        if not n:
            continue
        block = np.frombuffer(raw + b"\0" * (n * WINDOW - len(raw)), np.uint8).reshape(n, WINDOW)
        size = np.full(n, WINDOW)
        size[-1] = len(raw) - (n - 1) * WINDOW
        if most and n > most:
            pick = np.linspace(0, n - 1, most).astype(int)
            block, size, n = block[pick], size[pick], most
        parts.append(block)
        lengths.append(size)
        owner.append(np.full(n, k))
    if not parts:
        return np.zeros((0, WINDOW), np.uint8), np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(parts), np.concatenate(lengths), np.concatenate(owner)


def held_out(id_col: str = "doc_id") -> F.Column:
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def training_rows(docs: DataFrame, per_lang: int = DOCS_PER_LANG, id_col: str = "doc_id", text: str = "text", lang: str = "lang") -> list:
    """(lang, window, bytes of it) of about ``per_lang`` different texts of each language outside the held-out fold, chosen by text hash.

    Texts count once however often they occur, and a language has one text at least. With so many languages
    that the texts would exceed SAMPLE_DOCS, each has fewer.
    """
    h = F.xxhash64(F.col(f"`{text}`"))
    some = docs.where(~held_out(f"`{id_col}`") & F.col(f"`{lang}`").isNotNull() & (F.length(f"`{text}`") > 0)).select(F.col(f"`{lang}`").alias("lang"), F.col(f"`{text}`").alias("text"), h.alias("h"))
    counts = C.settle(some.groupBy("lang").agg(F.approx_count_distinct("h", 0.02).alias("n"), F.min("h").alias("least")))
    langs = counts.count()
    if not langs:
        return []
    steps = 1 << 20
    per_lang = max(1, min(per_lang, SAMPLE_DOCS // langs))
    # a row a language: the table is as small as the network's last layer
    limits = counts.select("lang", "least", F.least(F.lit(steps), (F.lit(steps) * per_lang / F.col("n")).cast("long") + 1).alias("limit"))
    picked = some.join(F.broadcast(limits), "lang").where((F.pmod(F.xxhash64("h"), F.lit(steps)) < F.col("limit")) | (F.col("h") == F.col("least"))).select("lang", "h", "text")

    def trim(it):  # only the windows that training uses travel
        for b in C.batches(it):
            langs, hs, seen, rows = b.column(0).to_pylist(), b.column(1).to_pylist(), set(), []
            for i, k in enumerate(zip(langs, hs)):
                if k not in seen:
                    seen.add(k)
                    rows.append(i)
            x, n, owner = cut_windows(b.column(2).take(pa.array(rows, pa.int64())).to_pylist(), WINDOWS_PER_DOC)
            cut = np.searchsorted(owner, np.arange(len(rows) + 1))
            wins = [[{"win": x[j].tobytes(), "n": int(n[j])} for j in range(a, z)] for a, z in zip(cut, cut[1:])]
            yield pa.RecordBatch.from_arrays([pa.array([langs[i] for i in rows], pa.string()), pa.array([hs[i] for i in rows], pa.int64()), pa.array(wins, pa.list_(pa.struct([("win", pa.binary()), ("n", pa.int64())])))], names=["lang", "h", "wins"])

    once = picked.mapInArrow(trim, "lang string, h long, wins array<struct<win: binary, n: long>>").groupBy("lang", "h").agg(F.first("wins").alias("wins"))
    return once.select("lang", F.inline("wins")).collect()


def train(docs: DataFrame, **kw) -> BiGRU:
    """A network for the languages of the learning fold; rows are put in a fixed order first, so reruns agree."""
    rows = sorted(training_rows(docs, **kw))
    langs = sorted({r[0] for r in rows})
    net = BiGRU(langs)
    if len(langs) > 1:
        y = np.array([langs.index(r[0]) for r in rows])
        x = np.frombuffer(b"".join(bytes(r[1]) for r in rows), np.uint8).reshape(-1, WINDOW)
        n = np.array([r[2] for r in rows])
        per = np.bincount(y, minlength=len(langs))  # each language weighs alike
        rng = np.random.default_rng(5)
        take = np.concatenate([rng.choice(np.flatnonzero(y == k), per.max()) for k in range(len(langs))])
        net.fit(x[take], n[take], y[take])
    return net


def identify(docs: DataFrame, net: BiGRU, keep: list, text: str = "text") -> DataFrame:
    """``keep`` columns (names or expressions) with lang_pred and score of every whole text.

    Null texts and texts without a letter are ``und`` with score 0, and so is everything if no
    language could be learned; repeated rows are treated alike; an empty table gives no rows.
    """
    sent = docs.sparkSession.sparkContext.broadcast(net)
    src = docs.select(*keep, F.col(text).alias("__text"))
    schema = T.StructType([*src.schema.fields[:-1], T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def run(it):
        model = sent.value
        for b in C.batches(it):
            texts = b.column(b.num_columns - 1).to_pylist()
            some = [i for i, t in enumerate(texts) if t and model.langs and _LETTER.search(t)]
            p = model.documents([texts[i] for i in some])
            pred, score = ["und"] * len(texts), np.zeros(len(texts))
            for i, q in zip(some, p):
                k = int(np.argmax(q))
                pred[i], score[i] = model.langs[k], min(1.0, float(q[k]))
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(pred, pa.string()), pa.array(score)], names=schema.names)

    return src.mapInArrow(run, schema)


def label_spans(text: str, net: BiGRU) -> list[tuple[int, int, str]]:
    """Byte spans [start, end) of equal position labels over a whole text."""
    x, n, _ = cut_windows([text])
    if not len(x):
        return []
    best = np.zeros(x.shape, np.int64)
    for t, p in net.positions(np.ascontiguousarray(x.T)):
        best[:, t] = p.argmax(1)
    flat = best.ravel()[: int(n.sum())]
    cut = np.concatenate(([0], np.flatnonzero(np.diff(flat)) + 1, [len(flat)]))
    return [(int(a), int(z), net.langs[flat[a]]) for a, z in zip(cut, cut[1:])]


def op8_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.read_table(spark, sf_dir, "documents")
    return identify(docs, train(docs), ["doc_id", held_out().alias("held_out")])
