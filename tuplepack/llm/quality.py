"""Quality classifier: ordinal cumulative-link regression on graded ratings.

A document's words, their stems and a few shape markers are hashed into buckets. One shared weight
per bucket gives a score; ordered thresholds turn it into P(grade > g) =
logistic(score - threshold_g), from which come the expected grade and the tail probability used to
select. Grades: 0 toxic, 1 of low quality, 2 good.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

BUCKETS = 1 << 20
#: Bound of the labelled rows that the model is fitted on.
SAMPLE_ROWS = 12_000
#: Buckets kept by the screening of the fit.
KEPT_BUCKETS = 600
KEEP_TAIL = 0.4
#: Stems of so many bytes are features beside the whole words.
PREFIX_BYTES = (5, 7)
#: Repeats of a feature in one text count up to this.
MOST = 3

_APART = bytes(b if chr(b).isalnum() or b >= 128 else 32 for b in range(256))
_UPPER = bytes(range(65, 91))
_LETTERS = _UPPER + bytes(range(97, 123))
_MARKS = (b"%", b"!!", b"**", b"$", b"##", b"&", b" | ", b"??", b"...", b"--", b"==", b"http", b"@", b"<", b"{")


def _markers(raw: bytes, words: int, repeats: int) -> list[bytes]:
    """Shape markers of a text in cumulative steps: symbol runs, repeated words and capitals, per word or letter."""
    out = []
    shares = [(m, raw.count(m) / max(words, 1)) for m in _MARKS if m in raw]
    shares.append((b"repeats", repeats / max(words, 1)))
    letters = len(raw) - len(raw.translate(None, _LETTERS))
    shares.append((b"capitals", (len(raw) - len(raw.translate(None, _UPPER))) / max(letters, 1)))
    for name, share in shares:
        out += [b"\0%s%d" % (name, i) for i, least in enumerate((0.02, 0.1, 0.3, 0.6)) if share >= least]
    return out


def features(texts: list, only: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct (text number, bucket) pairs of a batch, with counts up to MOST: words, stems and shape markers.

    Null and empty texts have none. ``only``: buckets to report, as a mask.
    """
    raw = [t.encode("utf-8", "surrogatepass") if t else b"" for t in texts]
    data, starts, ends, counts = C.byte_spans([t.lower().encode("utf-8", "surrogatepass").translate(_APART) if t else b"" for t in texts])
    text_no = np.repeat(np.arange(len(texts)), counts)
    length = ends - starts
    word = C.xxh64_spans(data, starts, length, 7)
    again = np.zeros(len(word), np.int64)
    again[1:] = (word[1:] == word[:-1]) & (text_no[1:] == text_no[:-1])
    repeats = np.bincount(text_no, again, minlength=len(texts)).astype(int)
    keys = []

    def add(who, h):
        bucket = (h >> np.uint64(44)).astype(np.int64)
        if only is not None:
            live = only[bucket]
            who, bucket = who[live], bucket[live]
        keys.append(who << 20 | bucket)

    add(text_no, word)
    for n in PREFIX_BYTES:
        long = length > n
        add(text_no[long], C.xxh64_spans(data, starts[long], np.full(int(long.sum()), n), 100 + n))
    marks = [_markers(r, int(c), int(d)) for r, c, d in zip(raw, counts, repeats)]
    parts = [m for row in marks for m in row]
    n = np.array([len(p) for p in parts], np.int64)
    add(np.repeat(np.arange(len(texts)), [len(row) for row in marks]), C.xxh64_spans(b"".join(parts), np.cumsum(n) - n, n, 7))
    key, times = np.unique(np.concatenate(keys), return_counts=True)
    return key >> 20, key & (BUCKETS - 1), np.minimum(times, MOST)


def grade_of(labels: DataFrame) -> DataFrame:
    """(doc_id, grade) of the labels that have both ratings: 0 toxic, 1 of low quality, 2 good."""
    return labels.where("doc_id is not null and quality is not null and toxic is not null").select(
        "doc_id", F.expr("CASE WHEN toxic = 1 THEN 0 WHEN quality = 0 THEN 1 ELSE 2 END").alias("grade")
    )


def training_sample(docs: DataFrame, graded: DataFrame, rows: int = SAMPLE_ROWS) -> list:
    """(grade, buckets with their counts in the low two bits) of about ``rows`` graded documents, chosen by id hash; the sample is broadcast to the scan."""
    total = graded.count()
    step = 1 << 20
    some = graded.where(F.pmod(F.xxhash64("doc_id"), F.lit(step)) < min(step, int(step * rows / max(total, 1)))) if total > rows else graded
    # a repeated label counts once, and an id has one text: that of the least hash
    joined = docs.select("doc_id", "text", F.xxhash64("text").alias("h")).join(F.broadcast(some.groupBy("doc_id").agg(F.min("grade").alias("grade"))), "doc_id").groupBy("doc_id").agg(F.first("grade").alias("grade"), F.min_by("text", "h").alias("text")).select("grade", "text")

    def run(it):
        for b in C.batches(it):
            who, bucket, times = features(b.column(1).to_pylist())
            bucket = bucket << 2 | times
            cut = np.searchsorted(who, np.arange(b.num_rows + 1))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([bucket[a:z].astype(np.int32) for a, z in zip(cut, cut[1:])], pa.list_(pa.int32()))], names=["grade", "buckets"])

    return joined.mapInArrow(run, "grade int, buckets array<int>").toArrow()


class Ordinal:
    """Cumulative-link model: ``weights`` by bucket (zero for most) and ascending ``thresholds``."""

    def __init__(self, weights: np.ndarray, thresholds: np.ndarray):
        self.weights, self.thresholds = weights, thresholds

    def tails(self, texts: list) -> np.ndarray:
        """P(grade >= 1), P(grade >= 2), ... by text."""
        who, bucket, times = features(texts, self.weights != 0)
        score = np.bincount(who, self.weights[bucket] * times, minlength=len(texts))
        return 1 / (1 + np.exp(-np.clip(score[:, None] - self.thresholds[None, :], -50, 50)))


def fit(grades: np.ndarray, flat: np.ndarray, lens: np.ndarray, kept: int = KEPT_BUCKETS, penalty: float = 3e-4, steps: int = 500) -> Ordinal:
    """Penalised maximum likelihood by accelerated gradient steps on the screened buckets.

    ``flat``: the buckets, with counts, of all rows one after the other; ``lens``: how many each row has.

    Screening keeps the buckets whose share of documents at or above some grade differs most, in standard
    errors, from the overall share.
    """
    n, top = len(grades), int(grades.max(initial=0))
    top = max(top, 1)
    if not n:
        return Ordinal(np.zeros(BUCKETS, np.float32), np.full(top, -50.0))
    times, flat = flat & 3, flat >> 2
    row = np.repeat(np.arange(n), lens)
    count = np.bincount(flat, minlength=BUCKETS)
    z = np.zeros(BUCKETS)
    for g in range(1, top + 1):
        above = (grades >= g).astype(float)
        dev = np.bincount(flat, (above - above.mean())[row], minlength=BUCKETS)
        z = np.maximum(z, np.abs(dev) / ((above.std() + 1e-9) * np.sqrt(count + 3.0)))
    z[count < 5] = 0
    chosen = np.argsort(-z, kind="stable")[:kept]
    chosen = np.sort(chosen[z[chosen] > 4.0])
    at = np.full(BUCKETS, -1)
    at[chosen] = np.arange(len(chosen))
    x = np.zeros((n, len(chosen)), np.float32)
    ok = at[flat] >= 0
    x[row[ok], at[flat[ok]]] = times[ok]
    base = [np.clip((grades >= g).mean(), 1e-3, 1 - 1e-3) for g in range(1, top + 1)]
    theta = np.array([-np.log(p / (1 - p)) for p in base])
    w = np.zeros(len(chosen))
    y = (grades[:, None] >= np.arange(1, top + 1)[None, :]).astype(float)
    vw, vt = np.zeros_like(w), np.zeros_like(theta)
    mw, mt = np.zeros_like(w), np.zeros_like(theta)
    for t in range(1, steps + 1):
        p = 1 / (1 + np.exp(-np.clip((x @ w)[:, None] - theta[None, :], -50, 50)))
        # P(grade = g) = tail_g - tail_{g+1}; gradient of its log with respect to the score and thresholds
        tails = np.concatenate((np.ones((n, 1)), p, np.zeros((n, 1))), 1)
        slope = tails * (1 - tails)
        prob = np.maximum(tails[np.arange(n), grades] - tails[np.arange(n), grades + 1], 1e-12)
        ds = (slope[np.arange(n), grades] - slope[np.arange(n), grades + 1]) / prob
        dt = np.zeros((n, top + 2))
        dt[np.arange(n), grades] -= slope[np.arange(n), grades] / prob
        dt[np.arange(n), grades + 1] += slope[np.arange(n), grades + 1] / prob
        gw, gt = -(x.T @ ds.astype(np.float32)) / n + penalty * w, -dt[:, 1:-1].mean(0)
        mw, mt = 0.9 * mw + 0.1 * gw, 0.9 * mt + 0.1 * gt
        vw, vt = 0.99 * vw + 0.01 * gw**2, 0.99 * vt + 0.01 * gt**2
        rate = 0.1 * min(1.0, 3 * (1 - t / (steps + 1)))
        w = w - rate * (mw / (1 - 0.9**t)) / (np.sqrt(vw / (1 - 0.99**t)) + 1e-8)
        theta = np.maximum.accumulate(theta - rate * (mt / (1 - 0.9**t)) / (np.sqrt(vt / (1 - 0.99**t)) + 1e-8))
        theta = theta + np.arange(top) * 1e-6
    weights = np.zeros(BUCKETS, np.float32)
    weights[chosen] = w
    return Ordinal(weights, theta)


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Ordinal:
    got = training_sample(docs, grade_of(labels), rows).sort_by("grade").combine_chunks()
    if not got.num_rows:
        return fit(np.zeros(0, int), np.zeros(0, np.int64), np.zeros(0, np.int64))
    lists = got.column("buckets").chunk(0)
    return fit(got.column("grade").to_numpy().astype(int), lists.flatten().to_numpy(), np.diff(lists.offsets.to_numpy()))


def score(docs: DataFrame, model: Ordinal, keep: list[str], text: str = "text", only_kept: bool = False, tail: float = KEEP_TAIL) -> DataFrame:
    """``keep`` columns with expected_grade, p_low (P(grade >= 1)), p_good (P(grade >= 2)) and keep = p_good >= ``tail``.

    Whole texts are read. Null and empty texts have no features and get the thresholds' base rates.
    Repeated rows score alike; other columns are untouched, and where one has the name of a new column,
    the new one gets an underscore; an empty table gives no rows. With ``only_kept`` the kept rows come
    back without the new columns.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)
    src = docs.select(*[F.col(f"`{c}`") for c in keep], F.col(text).alias("__text"))
    added = [] if only_kept else [T.StructField(C.fresh(c, keep), T.DoubleType()) for c in ("expected_grade", "p_low", "p_good")] + [T.StructField(C.fresh("keep", keep), T.BooleanType())]
    schema = T.StructType([docs.schema[c] for c in keep] + added)

    def run(it):
        for b in C.batches(it):
            p = sent.value.tails(b.column(len(keep)).to_pylist())
            good = p[:, -1] >= tail
            cols = b.columns[: len(keep)]
            if only_kept:
                yield pa.RecordBatch.from_arrays(cols, names=schema.names).filter(pa.array(good))
            else:
                yield pa.RecordBatch.from_arrays([*cols, pa.array(p.sum(1)), pa.array(p[:, 0]), pa.array(p[:, -1]), pa.array(good)], names=schema.names)

    return src.mapInArrow(run, schema)


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.read_table(spark, sf_dir, "documents")
    return score(docs, train(docs, C.read_table(spark, sf_dir, "labels")), ["doc_id"])
