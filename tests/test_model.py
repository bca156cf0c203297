"""Networks, gradients, the integer decoder, failures, codecs and the search."""

import numpy as np
import pytest

from tuplepack.model import fixedpoint, net, search
from tuplepack.model.net import Mixture, NetSpec, Stop, fit_local
from tuplepack.operators import columnar, failures
from tuplepack.plans.archive import Options, encode_batch, decode_batch, packed_size
from tuplepack.plans.plan import ColumnPlan, TablePlan


def test_output_nodes_and_shared_head():
    assert net.output_nodes((4, 0, 0, 0)) == 7
    spec = NetSpec.default((3, 4, 5), 2, shared="scalar")
    e = Mixture(spec).experts[0]
    assert e.cat[0][0].shape[1] == 3 and e.cat[1][0].shape == (3 + 1, 5)
    assert net.head_weights((3, 4, 5), 6, True) == 6 * 3 + 4 * 5
    assert spec.hidden == (6, 6)


@pytest.mark.parametrize("shared", ["", "scalar", "masked", "onehot"])
@pytest.mark.parametrize("experts", [1, 2])
def test_gradients(shared, experts):
    rng = np.random.default_rng(0)
    spec = NetSpec.default((0, 2, 4, 3), 2, experts, shared)
    m = Mixture(spec, 3)
    codes = np.stack([rng.integers(0, 9, 12), rng.integers(0, 2, 12), rng.integers(0, 4, 12), rng.integers(0, 3, 12)], 1)
    x = codes / np.array([8, 1, 3, 2])
    # the gate's targets are constants of a step, so single experts are tested by their own loss
    e = m.experts[0]
    w = rng.random(12)
    e.enc[-1][1][:] = 0.5  # codes inside their range
    for pair in e.enc[-1:]:
        pair[0] *= 0.05
    _, grads = e.loss_rows(x, codes, True, w)
    for p, g in zip(e.params(), grads):
        i = np.unravel_index(np.abs(g).argmax(), g.shape)
        old, eps = p[i], 1e-6
        p[i] = old + eps
        a = (e.loss_rows(x, codes) * w).sum()
        p[i] = old - eps
        b = (e.loss_rows(x, codes) * w).sum()
        p[i] = old
        assert g[i] == pytest.approx((a - b) / 2 / eps, rel=2e-3, abs=1e-6)


def _plan():
    return TablePlan([ColumnPlan("n", "number", "bigint", hi=50), ColumnPlan("b", "binary", "string", values=["x", "y"]), ColumnPlan("c", "category", "string", values=list("pqrst"))])


def _rows(n=300, seed=0):
    rng = np.random.default_rng(seed)
    c = rng.integers(0, 5, n)
    return [np.clip(c * 10 + rng.integers(0, 3, n), 0, 50), (c > 2).astype(np.int64), c]


@pytest.mark.parametrize("opt", [Options(), Options(categories="sentinel"), Options(assign="gate")])
@pytest.mark.parametrize("experts", [1, 3])
@pytest.mark.parametrize("trained", [False, True])
def test_integer_round_trip(opt, experts, trained):
    plan, x = _plan(), _rows()
    x[0][0], x[1][1], x[2][2] = -1, -1, -1  # unknown values
    spec = NetSpec.default((0, 2, 5), 1, experts)
    s, codes = np.stack(x, 1).clip(0) / np.array([50, 1, 4]), np.stack(x, 1).clip(0)
    m = fit_local(s, codes, spec, stop=Stop(epochs=3)) if trained else Mixture(spec)
    model = fixedpoint.freeze(m, 4)
    expert, stored, wrong = encode_batch(x, plan, model, opt)
    again = fixedpoint.FixedModel.from_bytes(model.to_bytes())
    assert again.to_bytes() == model.to_bytes()
    for part in (slice(0, 7), slice(7, None)):  # batches don't matter
        back = decode_batch(expert[part], stored[part], {j: w[part] for j, w in enumerate(wrong)}, plan, again, opt)
        for j in range(3):
            assert (back[j] == x[j][part]).all()
    assert (decode_batch(expert, stored, {2: wrong[2]}, plan, again, opt)[2] == x[2]).all()


def test_training_pays_off():
    plan, x = _plan(), _rows(2000)
    stop = Stop(epochs=25)
    none = search.objective(x, plan, 0, 1, stop=stop)[0]
    some = search.objective(x, plan, 1, 1, stop=stop)[0]
    assert some.parts["failures"] < none.parts["failures"]


def test_rank_example():
    p = np.array([[0.15, 0.50, 0.05, 0.30]])
    ranks = [int(failures.cat_rank(p, np.array([v]))[0]) for v in range(4)]
    assert ranks == [2, 0, 3, 1]
    assert [int(failures.cat_unrank(p, np.array([r]))[0]) for r in range(4)] == [1, 3, 0, 2]
    assert failures.cat_sentinel(p, np.array([1]))[0] == failures.SENTINEL and failures.cat_sentinel(p, np.array([3]))[0] == 3


def test_xor_and_constant_difference():
    bits = np.array([0, 1] * 4)
    pred = np.where(np.arange(8) < 5, bits, 1 - bits)
    assert failures.bin_xor(pred, bits).tolist() == [0, 0, 0, 0, 0, 1, 1, 1]
    v = np.arange(20)
    assert set(failures.num_diff(v - 2, v).tolist()) == {2}
    assert failures.num_diff(np.array([5, 5]), np.array([7, 9]), 2).tolist() == [0, 4]


def test_huffman_is_optimal_and_inverts():
    rng = np.random.default_rng(0)
    v = rng.geometric(0.5, 2000) - 1
    counts = dict(zip(*(a.tolist() for a in np.unique(v, return_counts=True))))
    lengths = columnar.huffman_lengths(counts)
    assert sum(2.0**-n for n in lengths.values()) == 1
    p = np.array(list(counts.values())) / len(v)
    mean = sum(counts[k] * lengths[k] for k in counts) / len(v)
    entropy = -(p * np.log2(p)).sum()
    assert entropy <= mean < entropy + 1
    assert (columnar.huffman_unpack(columnar.huffman_pack(v, lengths), len(v), lengths) == v).all()


def test_bitmap_inverts():
    rng = np.random.default_rng(1)
    for bits in (np.zeros(5, int), np.ones(300, int), rng.integers(0, 2, 100), np.zeros(0, int)):
        assert (columnar.bitmap_unpack(columnar.bitmap_pack(bits)) == bits).all()


def _stub(sizes):
    def run(combos):
        return [(search.Trial(w, e, sizes[w, e], 1, 0.0), None) for w, e in combos]

    return run


def test_bayesian_search_finds_the_least_with_fewer_trials():
    widths, experts = [0, 1, 2, 4, 8], [1, 2, 4, 9]
    sizes = {(w, e): 1000 + 40 * (w - 4) ** 2 + 30 * (e - 2) ** 2 for w in widths for e in experts}
    best = min(v for (w, e), v in sizes.items() if w or e == 1)
    history = search.bayes_minimize(_stub(sizes), widths, experts, budget=12)
    assert len(history) == 12 and min(t.bytes for t, _ in history) == best
    assert min(t.bytes for t, _ in search.grid_minimize(_stub(sizes), widths, experts)) == best


def test_gap_example_and_empty_samples():
    assert search.generalization_gap(100, 104, 10_000) == pytest.approx(0.0004)
    with pytest.raises(ValueError):
        search.search_model(None, _plan(), [])


def test_experts_beat_one_model_on_two_lines():
    rng = np.random.default_rng(3)
    a = rng.integers(0, 1000, 3000)
    x = [a, np.where(rng.random(3000) < 0.5, a, 999 - a)]
    plan = TablePlan([ColumnPlan("a", "number", "bigint", hi=999), ColumnPlan("b", "number", "bigint", hi=999)])
    stop = Stop(epochs=40, patience=8)
    one = search.objective(x, plan, 1, 1, stop=stop)[0]
    two = search.objective(x, plan, 1, 2, stop=stop)[0]
    assert two.bytes < one.bytes


def test_parts_add_up():
    plan, x = _plan(), _rows()
    model = fixedpoint.freeze(Mixture(NetSpec.default((0, 2, 5), 1, 2)), 2)
    parts = packed_size(*encode_batch(x, plan, model, Options()), model)
    assert set(parts) == {"decoder", "codes", "failures", "mapping"} and all(v > 0 for v in parts.values())


def test_masked_and_dispatched_experts_agree():
    rng = np.random.default_rng(5)
    m = Mixture(NetSpec.default((0, 2, 4), 1, 3))
    x = rng.random((40, 3))
    a, b = m.predict(x, "masked"), m.predict(x, "dispatch")
    assert np.allclose(a[0], b[0]) and all(np.allclose(p, q) for p, q in zip(a[1], b[1]))
    assert len(set(m.route(x).tolist())) <= 3


def test_large_samples_are_trained_in_the_cluster(spark, sf, monkeypatch):
    from tuplepack import metrics, queries_archive, workloads
    from tuplepack.operators.profile import plan_columns
    from tuplepack.plans import archive

    monkeypatch.setattr(search, "GATHER_ROWS", 50)
    monkeypatch.setattr(search, "SPREAD_STEPS", 6)
    df = workloads.text_statistics(spark, sf).drop("doc_id")
    plan = plan_columns(df, 0.05)
    found = search.search_model(df, plan, [100, 10_000], [0, 1], [1], stop_tol=0.0, budget=2)
    assert found.full and len(found.trials) == 2 and found.model.spec.code_width in (0, 1)
    path = queries_archive.scratch(spark)
    archive.compress(df, path, plan, found.model)
    assert archive.decompress(spark, path).count() == df.count()
    assert metrics.size_breakdown(spark, path)["total"] > 0
