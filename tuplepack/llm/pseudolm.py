"""Document scores by masked pseudo-likelihood of a bidirectional window network.

Every token is predicted from the tokens before and after it; a document's score is the sum of those
conditional log-probabilities. Tokens are lower-cased words. The OWN most frequent words have an id of
their own and stand in classes; all others are one more class. The network's two-level softmax (class,
then word in class) gives P(word | both sides); a word of the last class gets P(class | both sides)
times its share of that class's occurrences in the whole corpus. So every word has a probability of
its own, and the probabilities of all words add up to one. On the input side the others share buckets.

The network is trained in numpy by backpropagation, with every token of every document as a target
once in each epoch. Documents are dealt to slices and shards by a hash of their id and text and are
walked in the order of that hash, so the weights don't depend on how the table is partitioned. A slice
is one job: each of its shards starts from the current weights, and the weights, weighed by tokens in
fixed point, are averaged by an aggregation. The number of slices grows with the root of the corpus.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

SIDE = 2  # tokens seen on either side
OWN = 3072  # words with an id of their own
VOCAB = 4096  # with the input buckets of the others
WIDE = 64  # words in a class
CLASSES = OWN // WIDE + 1  # the last one: all other words
EMBED = 12
HIDDEN = 32
EPOCHS = 1
#: Words whose counts are broadcast (16 bytes each); the counts of rarer words reach their documents by a join.
LISTED = 1 << 19
#: Tokens behind each training task.
SHARD_TOKENS = 2_000_000
#: Slices of an epoch, at most: each costs an aggregation of the weights.
MOST_SLICES = 16
#: Batch sizes of the first slice: BATCH_STEPS steps of the first size, then as many twice as large, and so on; the last size later on.
FIRST_BATCH, LAST_BATCH, BATCH_STEPS = 256, 4096, 256
#: Tokens that are shuffled with each other before they are cut into batches.
BLOCK_TOKENS = 1 << 16
#: Tokens that are scored at once.
SCORED_ROWS = 8_192
RATE = 0.008
#: Fixed point of the averaged weights.
UNIT = 1 << 20


class Vocabulary:
    """Word hashes by rank in an open-addressed table."""

    def __init__(self, hashes: np.ndarray):
        h = hashes.astype(np.uint64)
        self.bits = max(4, int(len(h)).bit_length() + 2)
        self.keys = np.zeros(1 << self.bits, np.uint64)
        self.rank = np.full(1 << self.bits, -1, np.int32)
        at = self._slot(h)
        todo = np.arange(len(h))
        while len(todo):  # each round settles the first word that wants a free slot
            want = at[todo]
            free = self.rank[want] < 0
            _, first = np.unique(want, return_index=True)
            wins = np.zeros(len(todo), bool)
            wins[first] = True
            wins &= free
            self.keys[want[wins]], self.rank[want[wins]] = h[todo[wins]], todo[wins]
            todo = todo[~wins]
            at[todo] = (at[todo] + 1) & ((1 << self.bits) - 1)

    def _slot(self, h: np.ndarray) -> np.ndarray:
        return (h >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Rank of each word, -1 for those not listed."""
        out = np.full(len(h), -1, np.int32)
        at, todo = self._slot(h), np.arange(len(h))
        while len(todo):
            rank = self.rank[at]
            hit = (self.keys[at] == h[todo]) & (rank >= 0)
            out[todo[hit]] = rank[hit]
            on = ~hit & (rank >= 0)
            todo, at = todo[on], (at[on] + 1) & ((1 << self.bits) - 1)
        return out

    def ids(self, h: np.ndarray, rank: np.ndarray | None = None) -> np.ndarray:
        rank = self.find(h) if rank is None else rank
        return np.where((rank >= 0) & (rank < OWN), rank, bucket_of(h)).astype(np.int64)


def bucket_of(h: np.ndarray) -> np.ndarray:
    return OWN + (h & np.uint64(VOCAB - OWN - 1)).astype(np.int64)


def class_of(ids: np.ndarray) -> np.ndarray:
    return np.minimum(ids // WIDE, CLASSES - 1).astype(np.uint8)


def word_hashes(texts: list) -> tuple[np.ndarray, np.ndarray]:
    data, starts, ends, counts = C.byte_spans([t.lower().encode("utf-8", "surrogatepass") if t else b"" for t in texts])
    return C.xxh64_spans(data, starts, ends - starts, 0), counts


def word_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """(h, n): how often each word hash occurs in all documents."""

    def run(it):
        for b in C.batches(it, 4_000_000):
            h, n = np.unique(word_hashes(b.column(0).to_pylist())[0], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n)], names=["h", "n"])

    return docs.select(F.col(text)).mapInArrow(run, "h long, n long").groupBy("h").agg(F.sum("n").alias("n"))


class WindowNet:
    """Window network; ``p`` holds its weights, ``PAD`` stands outside a document."""

    PAD = VOCAB

    def __init__(self, unigram: np.ndarray, seed: int = 3):
        rng = np.random.default_rng(seed)
        own, others = unigram[:OWN] + 0.5, unigram[OWN:].sum() + 0.5
        grid = own.reshape(-1, WIDE)
        mass = np.append(grid.sum(1), others)
        self.p = {
            "emb": rng.normal(0, 0.3, (VOCAB + 1, EMBED)),
            "w1": rng.normal(0, (2 * SIDE * EMBED) ** -0.5, (2 * SIDE * EMBED, HIDDEN)),
            "b1": np.zeros(HIDDEN),
            "wc": rng.normal(0, 0.05, (HIDDEN, CLASSES)),
            "bc": np.log(mass / mass.sum()),
            "ww": rng.normal(0, 0.05, (CLASSES - 1, HIDDEN, WIDE)),
            "bw": np.log(grid / grid.sum(1, keepdims=True)),
        }
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    def flat(self) -> np.ndarray:
        return np.concatenate([v.ravel() for v in self.p.values()])

    def load(self, flat: np.ndarray) -> WindowNet:
        at = 0
        for k, v in self.p.items():
            self.p[k] = flat[at : at + v.size].reshape(v.shape).astype(np.float32)
            at += v.size
        return self

    def _outputs(self) -> tuple[np.ndarray, np.ndarray]:
        """Both output layers, transposed, with their biases in a last column: they meet a last input of 1."""
        p = self.p
        return np.vstack((p["wc"], p["bc"])).T, np.concatenate((p["ww"], p["bw"][:, None]), 1).transpose(0, 2, 1)

    def _tame(self) -> bool:
        """Whether no logit can leave the range in which float32 exponentials add up: inputs are within -1 and 1."""
        p = self.p
        return max((np.abs(p["wc"]).sum(0) + np.abs(p["bc"])).max(), (np.abs(p["ww"]).sum(1) + np.abs(p["bw"])).max()) < 60

    def log_probs(self, ctx: np.ndarray, target: np.ndarray) -> np.ndarray:
        """log P(target | context) by row, of words beyond OWN that of their class; ctx: N x 2*SIDE ids.

        The hidden layer's products are taken once for each id and side and added up row by row; those of the
        output layers are taken in double and rounded, so that a row's result doesn't depend on its company.
        """
        net, room = WindowNet.__new__(WindowNet), Room()
        net.p = {k: v.astype(np.float64) for k, v in self.p.items()}
        wc, ww = net._outputs()
        tame = self._tame()
        sides = [(net.p["emb"] @ w).astype(np.float32) for w in net.p["w1"].reshape(2 * SIDE, EMBED, HIDDEN)]
        b1 = self.p["b1"].astype(np.float32)
        out = np.zeros(len(ctx), np.float32)
        for i in range(0, len(ctx), SCORED_ROWS):
            t = target[i : i + SCORED_ROWS]
            n, cls = len(t), class_of(t)
            order = np.argsort(cls, kind="stable")
            t, cls, near = t[order], cls[order], ctx[i : i + SCORED_ROWS].T.take(order, axis=1)
            a, part = room("a", (n, HIDDEN)), room("part", (n, HIDDEN))
            np.add(sides[0].take(near[0], axis=0, out=a, mode="clip"), b1, out=a)
            for j in range(1, 2 * SIDE):
                a += sides[j].take(near[j], axis=0, out=part, mode="clip")
            h = room("h", (n, HIDDEN + 1), np.float64)
            h[:, :HIDDEN], h[:, HIDDEN] = np.tanh(a, out=a), 1
            wide, narrow = room("wide", (WIDE, n), np.float64), room("narrow", (WIDE, n))
            np.copyto(narrow[:CLASSES], np.matmul(wc, h.T, out=wide[:CLASSES]), casting="same_kind")
            got = _log_pick(narrow[:CLASSES], cls, tame)
            cut = np.searchsorted(cls, np.arange(CLASSES)).tolist()
            m = cut[-1]
            for c in range(CLASSES - 1):
                lo, hi = cut[c], cut[c + 1]
                if hi > lo:
                    np.matmul(ww[c], h[lo:hi].T, out=wide[:, lo:hi])
            np.copyto(narrow[:, :m], wide[:, :m], casting="same_kind")
            got[:m] += _log_pick(narrow[:, :m], t[:m] & (WIDE - 1), tame)
            out[i + order] = got
        return out

    def step(self, ctx: np.ndarray, target: np.ndarray, room: Room | None = None):
        """Mean loss of a batch and the gradient of every weight, which ``room`` holds until the next step."""
        p, room, n, cls = self.p, room or Room(), len(ctx), class_of(target)
        kind = p["emb"].dtype
        order = np.argsort(cls, kind="stable")
        ctx, cls, word = ctx.take(order, axis=0), cls[order], target[order] & (WIDE - 1)
        cut = np.searchsorted(cls, np.arange(CLASSES)).tolist()
        m = cut[-1]
        x = p["emb"].take(ctx, axis=0, out=room("x", (n, 2 * SIDE, EMBED), kind), mode="clip").reshape(n, -1)
        a = np.matmul(x, p["w1"], out=room("a", (n, HIDDEN), kind))
        a += p["b1"]
        h = room("h", (n, HIDDEN + 1), kind)
        h[:, :HIDDEN], h[:, HIDDEN] = np.tanh(a, out=a), 1
        wc, ww = self._outputs()
        tame = self._tame()
        d = np.matmul(wc, h.T, out=room("classes", (CLASSES, n), kind))
        loss = -_softmax_grad(d, cls, n, tame).sum()
        gc = d @ h
        dh = np.matmul(d.T, wc, out=room("dh", (n, HIDDEN + 1), kind))
        d = room("words", (WIDE, m), kind)
        groups = [(c, cut[c], cut[c + 1]) for c in range(CLASSES - 1) if cut[c + 1] > cut[c]]
        for c, lo, hi in groups:
            np.matmul(ww[c], h[lo:hi].T, out=d[:, lo:hi])
        loss -= _softmax_grad(d, word[:m], n, tame).sum()
        gw, more = room("gw", (CLASSES - 1, HIDDEN + 1, WIDE), kind), room("more", (m, HIDDEN + 1), kind)
        gw.fill(0)
        for c, lo, hi in groups:
            np.matmul(h[lo:hi].T, d[:, lo:hi].T, out=gw[c])
            np.matmul(d[:, lo:hi].T, ww[c], out=more[lo:hi])
        dh[:m] += more
        g = {"wc": gc[:, :HIDDEN].T, "bc": gc[:, HIDDEN], "ww": gw[:, :HIDDEN], "bw": gw[:, HIDDEN]}
        da = np.multiply(a, a, out=room("da", (n, HIDDEN), kind))
        np.subtract(1, da, out=da)
        da *= dh[:, :HIDDEN]
        g["w1"], g["b1"] = x.T @ da, da.sum(0)
        dx = np.matmul(p["w1"], da.T, out=room("dx", (2 * SIDE * EMBED, n), kind)).reshape(2 * SIDE, EMBED, n)
        flat = ctx.T.astype(np.intp).ravel()
        g["emb"] = room("emb", p["emb"].shape, kind)
        for j in range(EMBED):
            g["emb"][:, j] = np.bincount(flat, dx[:, j].ravel(), minlength=VOCAB + 1)
        return loss / n, g


class Room:
    """Arrays by name that are used again: ``room(name, shape)`` is the same memory as long as it suffices."""

    def __init__(self):
        self.held: dict[tuple, np.ndarray] = {}

    def __call__(self, name: str, shape: tuple, kind=np.float32) -> np.ndarray:
        size, key = math.prod(shape), (name, np.dtype(kind))
        if key not in self.held or len(self.held[key]) < size:
            self.held[key] = np.empty(size, kind)
        return self.held[key][:size].reshape(shape)


def _log_pick(logits: np.ndarray, k: np.ndarray, tame: bool) -> np.ndarray:
    """Of each column the log-probability of row ``k``; ``logits`` is overwritten."""
    if not tame:
        logits -= logits.max(0)
    picked = logits[k, np.arange(len(k))]
    np.exp(logits, out=logits)
    # a column alone is added up in the order of columns in company
    return picked - np.log(logits.sum(0) if len(k) != 1 else np.add.accumulate(logits)[-1])


def _softmax_grad(logits: np.ndarray, k: np.ndarray, n: int, tame: bool) -> np.ndarray:
    """``_log_pick``; ``logits`` becomes the gradient of the mean loss of ``n`` rows."""
    if not tame:
        logits -= logits.max(0)
    at = np.arange(len(k))
    picked = logits[k, at]
    total = np.exp(logits, out=logits).sum(0)
    logits *= 1 / (total * n)
    logits[k, at] -= 1 / n
    return picked - np.log(total)


class Adam:
    def __init__(self, net: WindowNet, rate: float):
        self.net, self.rate, self.t = net, rate, 0
        self.m = {k: np.zeros_like(v) for k, v in net.p.items()}
        self.v = {k: np.zeros_like(v) for k, v in net.p.items()}

    def apply(self, grad: dict) -> None:
        self.t += 1
        a = self.rate * (1 - 0.99**self.t) ** 0.5 / (1 - 0.9**self.t)
        for k, g in grad.items():
            m, v = self.m[k], self.v[k]
            m *= 0.9
            m += np.multiply(g, 0.1, dtype=m.dtype)
            np.multiply(g, g, out=g)
            g *= 0.01
            v *= 0.99
            v += g
            np.sqrt(v, out=g)
            g += 1e-6
            np.divide(m, g, out=g)
            g *= a
            self.net.p[k] -= g


def contexts(ids: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """N x 2*SIDE neighbour ids of every token, PAD outside its document."""
    starts = np.cumsum(counts) - counts
    at = np.arange(len(ids)) - np.repeat(starts, counts)
    left = np.repeat(counts, counts) - 1 - at
    out = np.full((len(ids), 2 * SIDE), WindowNet.PAD, np.int32)
    for j in range(1, SIDE + 1):
        out[j:, SIDE - j] = np.where(at[j:] >= j, ids[:-j], WindowNet.PAD)
        out[:-j, SIDE + j - 1] = np.where(left[:-j] >= j, ids[j:], WindowNet.PAD)
    return out


class Trainer:
    """Walks the documents of one shard of slice number ``k``, in the order they come."""

    def __init__(self, net: WindowNet, rate: float, k: int):
        self.net, self.adam, self.k, self.room = net, Adam(net, rate), k, Room()
        self.docs: list[np.ndarray] = []
        self.held = self.seen = 0

    def add(self, ids: np.ndarray) -> None:
        self.docs.append(ids)
        self.held += len(ids)
        if self.held >= BLOCK_TOKENS:
            self.flush()

    def flush(self) -> None:
        if not self.held:
            return
        n = np.array([len(d) for d in self.docs])
        ids = np.concatenate(self.docs).astype(np.int64)
        ctx = contexts(ids, n)
        order = np.random.default_rng([self.k, self.seen]).permutation(len(ids))
        at = 0
        while at < len(ids):
            size = LAST_BATCH if self.k else min(LAST_BATCH, FIRST_BATCH << self.adam.t // BATCH_STEPS)
            k = order[at : at + size]
            self.adam.apply(self.net.step(ctx[k], ids[k], self.room)[1])
            at += size
        self.seen += len(ids)
        self.docs, self.held = [], 0


class Model:
    """What scoring needs: the listed words, their log-shares of the last class, its size, the network."""

    def __init__(self, vocab: Vocabulary, counts: np.ndarray, unigram: np.ndarray):
        self.vocab, self.unigram, self.others = vocab, unigram, max(1.0, unigram[OWN:].sum())
        self.log_share = np.zeros(len(counts) + 1)  # one more for the words that are not listed
        self.log_share[OWN:-1] = np.log(counts[OWN:] / self.others)
        self.net = WindowNet(unigram)


def count_words(docs: DataFrame, text: str = "text") -> tuple[DataFrame, Model]:
    """The settled counts of all words, and a model whose network knows nothing but the ids' frequencies.

    The driver gathers the LISTED most frequent words and one total for each bucket.
    """
    counts = C.settle(word_counts(docs, text))
    top = counts.orderBy(F.desc("n"), "h").limit(LISTED).toArrow()
    h, n = top.column("h").to_numpy().view(np.uint64), top.column("n").to_numpy()
    unigram = np.zeros(VOCAB)
    unigram[: min(OWN, len(n))] = n[:OWN]
    for r in counts.groupBy(F.col("h").bitwiseAND(F.lit(VOCAB - OWN - 1)).alias("slot")).agg(F.sum("n").alias("n")).collect():
        unigram[OWN + r.slot] = r.n
    np.subtract.at(unigram, bucket_of(h[:OWN]), n[:OWN])
    return counts, Model(Vocabulary(h), n, unigram)


def coded(docs: DataFrame, model: Model, keep: list[str], slices: int, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents as ids, settled and sorted by slice in each file: ``keep`` columns, ``uid``, ``slice``, ``ord``,
    ``n_tokens``, ``ids`` (16 bits each), ``known`` (the sum of the listed words' log-shares), ``rest`` (hash and
    number of the words that are not listed)."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    place = F.xxhash64(F.col(f"`{id_col}`").cast("string"), F.col(f"`{text}`"))
    src = docs.select(*[F.col(f"`{c}`").alias(f"k{i}") for i, c in enumerate(keep)], F.monotonically_increasing_id().alias("uid"), place.alias("ord"), F.col(f"`{text}`").alias("text"))
    m = len(keep)
    rest_type = T.ArrayType(T.StructType([T.StructField("h", T.LongType()), T.StructField("times", T.IntegerType())]))
    schema = T.StructType([*src.schema.fields[: m + 2], T.StructField("slice", T.IntegerType()), T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.BinaryType()), T.StructField("known", T.DoubleType()), T.StructField("rest", rest_type)])

    def run(it):
        model = sent.value
        for b in C.batches(it):
            h, n = word_hashes(b.column(m + 2).to_pylist())
            rank = model.vocab.find(h)
            ids = model.vocab.ids(h, rank).astype(np.uint16)
            cut = np.concatenate(([0], np.cumsum(n)))
            doc = np.repeat(np.arange(len(n)), n)
            known = np.bincount(doc, model.log_share[rank], minlength=len(n)).astype(float)
            lost = np.flatnonzero(rank < 0)
            order = lost[np.lexsort((h[lost], doc[lost]))]
            edge = np.ones(len(order), bool)
            edge[1:] = (h[order][1:] != h[order][:-1]) | (doc[order][1:] != doc[order][:-1])
            first = np.flatnonzero(edge)
            times = np.diff(np.concatenate((first, [len(order)]))).astype(np.int32)
            items = pa.StructArray.from_arrays([pa.array(h[order][first].view(np.int64)), pa.array(times)], names=["h", "times"])
            offsets = np.searchsorted(doc[order][first], np.arange(len(n) + 1)).astype(np.int32)
            ord_ = b.column(m + 1).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays(
                [*b.columns[: m + 2], pa.array((ord_ >> 40) % slices, pa.int32()), pa.array(n, pa.int64()), pa.array([ids[a:z].tobytes() for a, z in zip(cut, cut[1:])], pa.binary()), pa.array(known), pa.ListArray.from_arrays(pa.array(offsets), items)],
                names=schema.names,
            )

    return C.settle(src.mapInArrow(run, schema).sortWithinPartitions("slice"))


def plan_slices(tokens: int) -> tuple[int, int]:
    """(slices, shards in each): shards of about SHARD_TOKENS, as many slices as the root of their number."""
    shards = max(1, -(-tokens // SHARD_TOKENS))
    slices = min(MOST_SLICES, math.isqrt(shards - 1) + 1)
    return slices, -(-shards // slices)


def fit(table: DataFrame, model: Model, slices: int, shards: int, epochs: int = EPOCHS, rate: float = RATE) -> Model:
    """Train the model's network on all documents of a ``coded`` table."""
    for k in range(epochs * slices):
        sent = table.sparkSession.sparkContext.broadcast(model.net)

        def run(it, k=k, sent=sent):
            at, work = None, None

            def done():
                work.flush()
                flat = np.round(work.net.flat().astype(np.float64) * UNIT).astype(np.int64)
                weight = max(1, work.seen // 1024)
                return pa.RecordBatch.from_arrays([pa.array(np.arange(-1, len(flat), dtype=np.int32)), pa.array(np.concatenate(([1], flat)) * weight)], names=["i", "v"])

            for b in C.batches(it):
                for shard, ids in zip(b.column(0).to_pylist(), b.column(1)):
                    if shard != at:
                        if work and work.held + work.seen:
                            yield done()
                        at, work = shard, Trainer(WindowNet(np.zeros(VOCAB)).load(sent.value.flat()), rate, k)
                    work.add(np.frombuffer(ids.as_buffer(), np.uint16))
            if work and work.held + work.seen:
                yield done()

        part = table.where((F.col("slice") == k % slices) & (F.col("n_tokens") > 0))
        dealt = part.select(F.pmod(F.col("ord"), F.lit(shards)).cast("int").alias("shard"), "ids", "ord").repartitionByRange(shards, "shard").sortWithinPartitions("shard", "ord")
        sums = dealt.select("shard", "ids").mapInArrow(run, "i int, v long").groupBy("i").agg(F.sum("v").alias("v")).toArrow().sort_by("i")
        if sums.num_rows:
            v = sums.column("v").to_numpy().astype(np.float64)
            model.net.load(v[1:] / v[0] / UNIT)
    return model


def score_coded(table: DataFrame, counts: DataFrame, model: Model, names: list[str]) -> DataFrame:
    """``names`` columns with n_tokens, log_likelihood and mean_log_likelihood of a ``coded`` table."""
    sent = table.sparkSession.sparkContext.broadcast(model.net)
    m = len(names)
    src = table.select(*[f"k{i}" for i in range(m)], "uid", "n_tokens", "known", (F.size("rest") > 0).alias("more"), "ids")
    schema = T.StructType([*src.schema.fields[: m + 2], T.StructField("ll", T.DoubleType()), T.StructField("more", T.BooleanType())])

    def run(it):
        net = sent.value
        for b in C.batches(it):
            n = b.column(m + 1).to_numpy(zero_copy_only=False)
            ids = np.frombuffer(b"".join(b.column(m + 4).to_pylist()), np.uint16).astype(np.int64)
            lp = net.log_probs(contexts(ids, n), ids)
            total = np.bincount(np.repeat(np.arange(len(n)), n), lp, minlength=len(n)).astype(float)
            yield pa.RecordBatch.from_arrays([*b.columns[: m + 2], pa.array(total + b.column(m + 2).to_numpy(zero_copy_only=False)), b.column(m + 3)], names=schema.names)

    scored = C.settle(src.mapInArrow(run, schema))
    # words that occur once need no join: they are the ones it doesn't find
    rare = table.select("uid", F.explode("rest").alias("r")).select("uid", "r.h", "r.times")
    share = F.coalesce("n", F.lit(1)) / F.lit(float(model.others))
    extra = rare.join(counts.where("n > 1"), "h", "left").groupBy("uid").agg(F.sum(F.col("times") * F.log(share)).alias("extra"))
    joined = scored.where("more").join(extra, "uid", "left").withColumn("ll", F.col("ll") + F.coalesce("extra", F.lit(0.0))).select(scored.columns)
    ll = F.round("ll", 4)
    out = joined.unionByName(scored.where("not more"))
    return out.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(names)], "n_tokens", ll.alias("log_likelihood"), F.when(F.col("n_tokens") > 0, ll / F.col("n_tokens")).alias("mean_log_likelihood"))


def train(docs: DataFrame, epochs: int = EPOCHS, rate: float = RATE, id_col: str = "doc_id", text: str = "text") -> tuple[DataFrame, Model]:
    """(settled word counts, trained model) of all documents; the weights are the same for any partitioning."""
    counts, model = count_words(docs, text)
    slices, shards = plan_slices(int(model.unigram.sum()))
    if epochs:
        table = coded(docs, model, [], slices, id_col, text)
        fit(table, model, slices, shards, epochs, rate)
        C.drop_settled(table)
    return counts, model


def score(docs: DataFrame, counts: DataFrame, model: Model, keep: list[str], id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """``keep`` columns with n_tokens, log_likelihood (summed, whole text) and mean_log_likelihood.

    Null and empty texts have no tokens: sum 0, mean null. Words that the corpus of the model lacks count
    as occurring once. Repeated rows score alike, to four decimals; an empty table gives no rows.
    """
    return score_coded(coded(docs, model, keep, 1, id_col, text), counts, model, keep)


def train_and_score(docs: DataFrame, keep: list[str], id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """``score`` of the documents that the model is trained on; their ids are made once."""
    counts, model = count_words(docs, text)
    slices, shards = plan_slices(int(model.unigram.sum()))
    table = coded(docs, model, keep, slices, id_col, text)
    return score_coded(table, counts, fit(table, model, slices, shards), keep)


def op5_pseudolm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return train_and_score(C.read_table(spark, sf_dir, "documents"), ["doc_id"])
