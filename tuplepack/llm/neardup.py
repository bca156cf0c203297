"""One document of each near-duplicate group stays: SimHash anchors and min-hash bands, then exact similarity.

Texts with equal word sequences form a class beforehand, so copies never meet each other. Classes meet
in buckets: those whose word-set SimHash lies within THRESHOLD bits of each other (found at the anchors
of the covering code), and those whose five-word shingle sets agree in all the minima of a band. Words,
not shingles, feed the fingerprint, each once: an edited word changes five of the shingles but one of
the words. A difference in one piece (a paragraph added, a tail cut off) brings many new words at once,
beyond what anchors cover; the bands see the shingle sets alone, so it doesn't matter where texts differ.

In a bucket, pairs that agree in too few of MINIMA min-hash bytes are left out (a pair of similarity
0.8 is one time in ten million); all others count as links if the Jaccard similarity of their shingle
sets, taken exactly, reaches SIMILARITY. A pair that is connected by links already needs no test: in
buckets of more than BLOCK members all are tested against one of them first, then what is still apart.
Where the pairs of a bucket outnumber its members they never become rows: their members form clusters,
whose shingle sets travel once a block and are compared within a task. Rows of a bucket or cluster
travel in blocks, so no task holds a whole one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C
from tuplepack.llm import simhash as S
from tuplepack.llm.graph import components

SHINGLE = 5
SIMILARITY = 0.8
THRESHOLD = 2
#: Each band is BAND_ROWS of MINIMA min-hashes: a pair of similarity 0.8 shares no band once in some ten thousand.
MINIMA = 192
BANDS = 56
BAND_ROWS = 8
#: Agreeing min-hash bytes below which a pair isn't tested.
LEAST_AGREE = int(0.65 * MINIMA)
#: Members of a bucket or cluster that are compared in one piece.
BLOCK = 512
#: Shingles of a cluster that are compared in one piece.
BLOCK_GRAMS = 1 << 20
#: Copies of a set that is wanted by many pairs.
SALTS = 16


def _digests(texts: list) -> tuple[pa.Array, pa.Array]:
    """128 bits of the word sequence of each text, as two columns."""
    raw = b"".join(xxhash.xxh3_128_digest(b" ".join((t or "").encode("utf-8", "surrogatepass").lower().split())) for t in texts)
    both = np.frombuffer(raw, "<i8").reshape(-1, 2)
    return pa.array(np.ascontiguousarray(both[:, 0])), pa.array(np.ascontiguousarray(both[:, 1]))


def word_set_fingerprints(texts: list) -> np.ndarray:
    """64-bit SimHash of the set of words of each text; no words: zero."""
    data, starts, ends, counts = C.word_spans(texts)
    h = C.xxh64_spans(data, starts, ends - starts)
    text = np.repeat(np.arange(len(texts)), counts)
    order = np.lexsort((h, text))
    h, text = h[order], text[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (text[1:] != text[:-1])
    h, size = h[new], np.bincount(text[new], minlength=len(texts))
    out = np.zeros(len(texts), np.uint64)
    full = np.flatnonzero(size)
    if len(full):
        first = (np.cumsum(size) - size)[full]
        lanes = np.ascontiguousarray(h.view(np.uint8).reshape(-1, 8).T)
        for byte in range(8):
            for bit in range(8):
                ones = np.add.reduceat(lanes[byte] >> bit & 1, first, dtype=np.int32)
                out[full] |= (ones * 2 > size[full]).astype(np.uint64) << np.uint64(8 * byte + bit)
    return out


def minima(texts: list, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(texts x MINIMA least values of the shingles' hashes, whether a text has any)."""
    h, counts = C.shingle_hashes(texts, k)
    full = np.flatnonzero(counts)
    out = np.zeros((len(texts), MINIMA), np.uint64)
    if len(full):
        first = (np.cumsum(counts) - counts)[full]
        odd = np.random.default_rng(MINIMA).integers(1 << 62, 1 << 63, MINIMA).astype(np.uint64) << np.uint64(1) | np.uint64(1)
        with np.errstate(over="ignore"):
            for j, a in enumerate(odd):
                out[full, j] = np.minimum.reduceat(h * a, first)
    return out, counts > 0


def band_keys(least: np.ndarray) -> np.ndarray:
    """Keys (texts x BANDS); the bands take their minima by turns, in an order shuffled each time through."""
    rng = np.random.default_rng(BANDS)
    turns = np.concatenate([rng.permutation(MINIMA) for _ in range(-(-BANDS * BAND_ROWS // MINIMA))])
    out = np.zeros((len(least), BANDS), np.uint64)
    with np.errstate(over="ignore"):
        for band in range(BANDS):
            key = np.full(len(least), band + 1, np.uint64)
            for j in turns[band * BAND_ROWS : (band + 1) * BAND_ROWS]:
                key = (key ^ least[:, j]) * C.P1
                key ^= key >> np.uint64(29)
            out[:, band] = key
    return out.view(np.int64)


def classes(docs: DataFrame, id_col: str, text: str, k: int = SHINGLE) -> DataFrame:
    """Settled (lo, hi, id, n, fp, sig, bands, num) of each class of equal word sequences: its digest, lowest id
    (a struct, nulls last), rows, fingerprint, a byte of each minimum, band keys (none without words) and a number."""
    src = docs.select(_rank(id_col), F.col(f"`{text}`").alias("text"))
    schema = T.StructType([T.StructField(c, T.LongType()) for c in ("lo", "hi")] + [src.schema["id"], T.StructField("fp", T.LongType()), T.StructField("sig", T.BinaryType()), T.StructField("bands", T.ArrayType(T.LongType()))])

    def run(it):
        for b in C.batches(it):
            texts = b.column(1).to_pylist()
            least, some = minima(texts, k)
            sig = least >> np.uint64(56)
            keys = [x if s else x[:0] for x, s in zip(band_keys(least), some)]
            yield pa.RecordBatch.from_arrays(
                [*_digests(texts), b.column(0), pa.array(word_set_fingerprints(texts).view(np.int64)), pa.array([x.tobytes() for x in sig.astype(np.uint8)], pa.binary()), pa.array(keys, pa.list_(pa.int64()))], names=schema.names
            )

    one = src.mapInArrow(run, schema).groupBy("lo", "hi").agg(F.min("id").alias("id"), F.count("*").alias("n"), *[F.first(c).alias(c) for c in ("fp", "sig", "bands")])
    return C.settle(one.withColumn("num", F.monotonically_increasing_id()))


def _rank(id_col: str):
    return F.struct(F.col(f"`{id_col}`").isNull().alias("last"), F.col(f"`{id_col}`").alias("id")).alias("id")


def forest(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Numbers of the pairs (a, b) of a spanning forest: what they connect is what all connect."""
    parent: dict[int, int] = {}

    def top(x):
        while (up := parent.setdefault(x, x)) != x:
            parent[x] = x = parent[up]
        return x

    keep = []
    for i, (x, y) in enumerate(zip(a.tolist(), b.tolist())):
        x, y = top(x), top(y)
        if x != y:
            parent[y] = x
            keep.append(i)
    return np.array(keep, np.int64)


def buckets(reps: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Settled pairs (a, b) from buckets of two, and settled (key, num, cnt) from larger ones; of buckets with the same members one stays."""
    linked = components(S.link_fingerprints(reps.select("fp"), THRESHOLD))
    word = reps.select("num", "fp").join(linked.withColumnRenamed("node", "fp"), "fp", "left").select(F.xxhash64(F.lit(0), F.coalesce("root", "fp")).alias("key"), "num")
    every = reps.select(F.explode("bands").alias("key"), "num").unionByName(word)
    who = F.xxhash64("num")
    # wrapping sums of two hashes stand for the members
    many = every.groupBy("key").agg(F.count("*").alias("cnt"), F.min("num").alias("a"), F.max("num").alias("b"), F.bit_xor(who).alias("x"), F.bit_xor(F.xxhash64(who, "num")).alias("y")).where("cnt > 1")
    many = C.settle(many.groupBy("cnt", "a", "b", "x", "y").agg(F.min("key").alias("key")))
    pairs = C.settle(many.where("cnt = 2").select("a", "b").distinct())
    larger = many.where("cnt > 2").select("key", "cnt")
    may, _ = C.route(every, C.sieve(larger, "key"), "key")
    members = C.settle(may.join(larger, "key"))
    C.drop_settled(many)
    return pairs, members


def star_pairs(members: DataFrame) -> DataFrame:
    """(a, b): in each bucket of more than BLOCK members all of them with the one that meets most others."""
    big = members.where(F.col("cnt") > BLOCK)
    degree = C.settle(big.groupBy("num").agg(F.sum("cnt").alias("deg")))
    pivot = C.settle(big.join(degree, "num").groupBy("key").agg(F.max(F.struct("deg", "num")).alias("p")).select("key", F.col("p.num").alias("a")))
    return big.join(pivot, "key").where("num <> a").select(F.least("a", "num").alias("a"), F.greatest("a", "num").alias("b")).distinct()


def _placed(rows: DataFrame, blocks) -> DataFrame:
    """``rows`` (key, num, label, ...) with their block, once for each block (bi, bj) of pairs that they take part in.

    The members of a key's commonest label meet the others only; keys of one label go. ``blocks`` makes a
    number of blocks of a set of rows, by an aggregation of the rows of a label.
    """
    count = rows.groupBy("key", "label").agg(F.count("*").alias("n"), blocks.alias("w"))
    top = F.max(F.struct("n", "label", "w"))
    parts = count.groupBy("key").agg(top.alias("top"), F.sum("w").alias("all"), F.count("*").alias("labels")).where("labels > 1")
    whole = lambda w: F.ceil(F.greatest(w, F.lit(1.0))).cast("int")
    parts = C.settle(parts.select("key", F.col("top.label").alias("main"), whole(F.col("top.w")).alias("bm"), whole(F.col("all") - F.col("top.w")).alias("bo")))
    h = F.xxhash64("num", "label")
    small = (F.col("bm") == 1) & (F.col("bo") == 1)
    placed = rows.join(parts, "key").withColumn("in_main", F.col("label") == F.col("main"))
    block = F.when(small, F.lit(0)).when(F.col("in_main"), F.pmod(h, F.col("bm"))).otherwise(F.col("bm") + F.pmod(h, F.col("bo"))).cast("int")
    meets = F.when(small, F.array(F.lit(0))).otherwise(F.sequence(F.when(F.col("in_main"), F.col("bm")).otherwise(F.lit(0)), F.col("bm") + F.col("bo") - 1))
    placed = placed.withColumn("block", block).withColumn("other", F.explode(meets))
    return placed.withColumn("bi", F.least("block", "other")).withColumn("bj", F.greatest("block", "other"))


def bucket_pairs(members: DataFrame, labelled: DataFrame) -> DataFrame:
    """(a, b, dense), a < b: pairs of one bucket and different labels that agree in enough minima.

    ``labelled`` has num, sig and label. Where such pairs outnumber the members that were compared, they
    are ``dense`` and stand for all pairs that they connect: a spanning forest of them.
    """
    rows = C.settle(members.join(labelled, "num").select("key", "num", "label", "sig"))
    paired = _placed(rows, F.count("*") / F.lit(float(BLOCK))).select("key", "bi", "bj", "block", "num", "label", "sig")

    def compare(it):
        for t in _groups(it, 3):
            num, label, block = (t.column(c).to_numpy() for c in ("num", "label", "block"))
            sig = np.frombuffer(b"".join(t.column("sig").to_pylist()), np.uint8).reshape(len(num), -1)
            left, right = np.flatnonzero(block == block.min()), np.flatnonzero(block == block.max())
            found = []
            for i in range(0, len(left), 32):
                row = left[i : i + 32]
                near = (sig[row][:, None] == sig[right][None]).sum(2) >= LEAST_AGREE
                x, y = np.nonzero(near & (label[row][:, None] != label[right][None]))
                found.append((num[row[x]], num[right[y]]))
            a, b = (np.concatenate(z) for z in zip(*found))
            a, b = np.minimum(a, b), np.maximum(a, b)
            if len(left) and block.min() == block.max():  # both orders were found
                a, b = np.unique(np.stack((a, b)), axis=1) if len(a) else (a, b)
            dense = len(a) > len(num)
            if dense:
                keep = forest(a, b)
                a, b = a[keep], b[keep]
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(np.full(len(a), dense))], names=["a", "b", "dense"])

    dealt = paired.repartition(C.task_count(members), "key", "bi", "bj").sortWithinPartitions("key", "bi", "bj")
    return dealt.mapInArrow(compare, "a long, b long, dense boolean").distinct()


def linking(grams: list[np.ndarray], label: np.ndarray, left: np.ndarray, right: np.ndarray, similarity: float) -> tuple[np.ndarray, np.ndarray]:
    """Rows (x, y) of links between left and right rows that connect all labels which their links connect.

    Left and right are the same rows or have none in common; each row's sets are counted against all others at once.
    """
    same = len(left) == len(right) and bool((left == right).all())
    if len(left) > len(right):
        left, right = right, left
    size = np.array([len(g) for g in grams])
    at = np.unique(np.concatenate(grams), return_inverse=True)[1].astype(np.int32)
    ends = np.cumsum(size)
    left, right = left[size[left] > 0], right[size[right] > 0]
    if not len(left) or not len(right):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    flat = np.concatenate([at[ends[j] - size[j] : ends[j]] for j in right])
    first = np.cumsum(size[right]) - size[right]
    mark = np.zeros(int(at.max()) + 1, np.uint8)
    part = np.unique(label, return_inverse=True)[1]
    xs, ys = [], []
    for n, i in enumerate(left):
        after = n + 1 if same else 0
        if after == len(right) or (part[right[after:]] == part[i]).all():
            continue
        mine = at[ends[i] - size[i] : ends[i]]
        mark[mine] = 1
        shared = np.add.reduceat(mark[flat[first[after] :]], first[after:] - first[after], dtype=np.int32)
        mark[mine] = 0
        others = right[after:]
        hit = others[(shared >= (similarity - 1e-9) * (size[i] + size[others] - shared)) & (part[others] != part[i])]
        if len(hit):
            new, one = np.unique(part[hit], return_index=True)
            xs.append(np.full(len(one), i))
            ys.append(hit[one])
            part[np.isin(part, new)] = part[i]
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *xs]), np.concatenate([none, *ys])


def cluster_links(clusters: DataFrame, labelled: DataFrame, sets: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """(a, b): links that connect what all links between members of one cluster (node, root) connect."""
    sized = sets.select("num", F.size("grams").alias("m"))
    rows = clusters.select(F.col("root").alias("key"), F.col("node").alias("num")).join(labelled.select("num", "label"), "num").join(sized, "num")
    blocks = F.greatest(F.count("*") / F.lit(float(BLOCK)), F.sum("m") / F.lit(float(BLOCK_GRAMS)))
    paired = _placed(C.settle(rows.select("key", "num", "label", "m")), blocks).select("key", "bi", "bj", "block", "num", "label").join(sets, "num")

    def compare(it):
        for t in _groups(it, 3):
            num, label, block = (t.column(c).to_numpy() for c in ("num", "label", "block"))
            grams = [np.asarray(g.values.to_numpy()) for g in t.column("grams").combine_chunks()]
            x, y = linking(grams, label, np.flatnonzero(block == block.min()), np.flatnonzero(block == block.max()), similarity)
            a, b = num[x], num[y]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b), pa.int64()), pa.array(np.maximum(a, b), pa.int64())], names=["a", "b"])

    wanted = paired.select("key", "bi", "bj", "block", "num", "label", "grams")
    dealt = wanted.repartition(C.task_count(sets), "key", "bi", "bj").sortWithinPartitions("key", "bi", "bj")
    return dealt.mapInArrow(compare, "a long, b long").distinct()


def _groups(it, keys: int):
    """Consecutive groups of sorted Arrow batches: each a table of one key."""
    rest = None
    for b in it:
        t = pa.Table.from_batches([b])
        t = pa.concat_tables([rest, t]).combine_chunks() if rest is not None else t
        ks = [t.column(i).to_numpy() for i in range(keys)]
        cut = np.flatnonzero(np.any([k[1:] != k[:-1] for k in ks], axis=0)) + 1
        for lo, hi in zip(np.concatenate(([0], cut[:-1])) if len(cut) else [], cut):
            yield t.slice(lo, hi - lo)
        rest = t.slice(cut[-1] if len(cut) else 0)
    if rest is not None and rest.num_rows:
        yield rest
    C.give_back()


def agreeing(pairs: DataFrame, reps: DataFrame) -> DataFrame:
    """The pairs that agree in enough minima."""
    sig = reps.select("num", "sig")
    both = _with_both(pairs, sig, "sig")

    def run(it):
        for b in C.batches(it, 8_000_000):
            x, y = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.uint8).reshape(b.num_rows, -1) for i in (2, 3))
            yield b.select([0, 1]).filter(pa.array((x == y).sum(1) >= LEAST_AGREE))

    return both.mapInArrow(run, "a long, b long")


def _with_both(pairs: DataFrame, table: DataFrame, column: str) -> DataFrame:
    """(a, b, ca, cb): the pairs with ``column`` of both; SALTS copies serve a member of many pairs."""
    salt = F.pmod(F.xxhash64("b"), F.lit(SALTS)).cast("int")
    wanted = table.join(pairs.select(F.col("a").alias("num")).distinct(), "num", "left_semi")
    copies = wanted.select(F.col("num").alias("a"), F.col(column).alias("ca"), F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    one = pairs.withColumn("salt", salt).join(copies, ["a", "salt"]).drop("salt")
    return one.join(table.select(F.col("num").alias("b"), F.col(column).alias("cb")), "b").select("a", "b", "ca", "cb")


def verified(pairs: DataFrame, sets: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The pairs whose shingle sets are ``similarity`` alike or more; ``sets`` has num and grams."""
    shared = F.size(F.array_intersect("ca", "cb"))
    total = F.size("ca") + F.size("cb")
    return _with_both(pairs, sets, "grams").where(shared >= F.lit(similarity - 1e-9) * (total - shared)).select("a", "b")


def shingle_sets(docs: DataFrame, wanted: DataFrame, text: str, k: int) -> DataFrame:
    """(num, grams): the distinct shingle hashes of each class in ``wanted`` (lo, hi, num)."""
    sieve = docs.sparkSession.sparkContext.broadcast(C.sieve(wanted, "lo", "hi"))

    def digest(it):
        for b in C.batches(it):
            lo, hi = _digests(b.column(0).to_pylist())
            yield pa.RecordBatch.from_arrays([lo, hi, b.column(0)], names=["lo", "hi", "text"])

    hashed = docs.select(F.col(f"`{text}`").alias("text")).mapInArrow(digest, "lo long, hi long, text string").withColumn("h", C.sieve_hash("lo", "hi"))

    def grams(it):
        for b in C.batches(it):
            b = b.filter(pa.array(C.sieved(sieve.value, b.column(3).to_numpy())))
            hashes, n = C.shingle_hashes(b.column(2).to_pylist(), k)
            ends = np.cumsum(n)
            seen, rows, sets = set(), [], []
            for i, (lo, hi, e, m) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), ends, n)):
                if (lo, hi) not in seen:
                    seen.add((lo, hi))
                    rows.append(i)
                    sets.append(np.unique(hashes[e - m : e]).view(np.int64))
            at = pa.array(rows, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), pa.array(sets, pa.list_(pa.int64()))], names=["lo", "hi", "grams"])

    return hashed.mapInArrow(grams, "lo long, hi long, grams array<long>").groupBy("lo", "hi").agg(F.first("grams").alias("grams")).join(wanted, ["lo", "hi"]).select("num", "grams")


def near_roots(docs: DataFrame, reps: DataFrame, text: str = "text", k: int = SHINGLE, similarity: float = SIMILARITY) -> DataFrame:
    """Settled (node, root) over ``num``: the components that all links between classes make."""
    pairs, members = buckets(reps)
    alike = C.settle(agreeing(pairs.union(star_pairs(members)).distinct(), reps))
    meeting = alike.select(F.explode(F.array("a", "b")).alias("num")).union(members.select("num")).distinct()
    sets = C.settle(shingle_sets(docs, reps.select("lo", "hi", "num").join(meeting, "num", "left_semi"), text, k))
    links = C.settle(verified(alike, sets, similarity))
    root = C.settle(components(links))
    labelled = reps.select("num", "sig").join(root, F.col("num") == F.col("node"), "left").select("num", "sig", F.coalesce("root", "num").alias("label"))
    more = C.settle(bucket_pairs(members, labelled))
    found = verified(C.settle(more.where("not dense").select("a", "b").join(alike, ["a", "b"], "left_anti")), sets, similarity)
    clusters = C.settle(components(more.where("dense").select("a", "b")))
    found = C.settle(found.union(cluster_links(clusters, labelled, sets, similarity)))
    if found.isEmpty():  # the components stay as they are
        return root
    return C.settle(components(links.union(found)))


def near_groups(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(lo, hi, id, n, num, group, leads): every class of equal texts with the number of its group, and whether it leads it.

    Of a group the class with the lowest id leads (ids are structs, nulls last); a class of its own leads itself.
    """
    reps = classes(docs, id_col, text)
    root = near_roots(docs, reps, text)
    linked = C.settle(reps.select("lo", "hi", "id", "n", "num").join(root, F.col("num") == F.col("node"), "left").select("lo", "hi", "id", "n", "num", F.coalesce("root", "num").alias("group")))
    lead = C.settle(linked.groupBy("group").agg(F.min(F.struct("id", "num")).alias("lead")).select(F.col("lead.num").alias("num"), F.lit(True).alias("leads")))
    return linked.join(lead, "num", "left").withColumn("leads", F.coalesce("leads", F.lit(False)))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with one document of each near-duplicate group: the one of the lowest id (nulls last).

    Empty and null texts are copies of each other; repeated rows count as copies and one stays; ids may
    have any type that can be ordered; columns of any name pass through; an empty table stays empty.
    """
    groups = C.settle(near_groups(docs, id_col, text))
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    src = docs.select(_rank(id_col), row)
    at = docs.columns.index(text)
    out_type = T.StructType([T.StructField(c, T.LongType()) for c in ("lo", "hi")] + src.schema.fields)

    def digest(it):
        for b in C.batches(it):
            yield pa.RecordBatch.from_arrays([*_digests(b.column(1).field(at).to_pylist()), *b.columns], names=["lo", "hi", "id", "row"])

    # a class of one row that leads its own group keeps it; all other rows are settled by a join
    may, rest = C.route(src.mapInArrow(digest, out_type), C.sieve(groups.where("not leads or n > 1"), "lo", "hi"), "lo", "hi")
    key = F.coalesce(F.col("id.id").cast("string"), F.lit("")).alias("key")
    leads = groups.where("leads").select("lo", "hi", F.col("id.last").alias("last"), key)
    kept = may.select("lo", "hi", F.col("id.last").alias("last"), key, "row").join(leads, ["lo", "hi", "last", "key"], "left_semi").dropDuplicates(["lo", "hi"])
    return rest.select("row").unionByName(kept.select("row")).select("row.*")
