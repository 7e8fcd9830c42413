import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from featlab.plans import cost, matopt, scheduler
from featlab.plans.blocks import BlockStats, overlap_components
from featlab.plans.cache import ModelCache, scenarios


def stats(n=109_000, d=160, f=200, r=1, k=1.006, D=161):
    return BlockStats(n, D, n, d, f, r, k, 1.0)


@pytest.mark.parametrize("n,d,eps,share", [(109_000, 161, 0.01, 29.5), (191_000, 481, 0.1, 0.504), (515_000, 91, 0.1, 0.035), (74_000_000, 16, 0.001, 0.43), (2_000_000, 10, 0.001, 10.0)])
def test_coreset_shares(n, d, eps, share):
    assert cost.coreset_rows(d, eps) / n == pytest.approx(share, rel=0.02)


def test_coreset_rejected_when_no_smaller_than_the_data():
    assert not cost.feasible("coreset", stats(), 0.01) and cost.feasible("coreset", stats(), 0.1)
    with pytest.raises(ValueError):
        cost.coreset_rows(10, 0)


def test_naive_only_on_request():
    s = stats(n=10**7, d=5, f=1, k=1.0, D=6)
    assert cost.choose(s, 0.5) != "naive"
    assert cost.choose(s, 0.5, allow_naive=True, disabled=frozenset(cost.CHOOSABLE)) == "naive"


def published(name, f=None):
    from featlab.plans.workloads import PUBLISHED

    n, d = PUBLISHED[name]
    size = {"fund": 12.5, "house": 5.0}.get(name, d - 1)
    return BlockStats(n, d, n, size, f or {"fund": 2517, "house": 968}.get(name, min(d, 200)), 1, d / size, 1.0)


def test_choices_at_the_published_sizes():
    """Sampling before QR for the two tall sets, QR for the others, at the usual tolerance; crossovers differ by data set."""
    got = {name: [cost.choose(published(name), e) for e in (0.001, 0.01, 0.1, 0.5)] for name in ("kdd", "census", "music", "fund", "house")}
    assert got["census"] == got["kdd"] == ["qr", "qr", "qr", "coreset_qr"]
    assert got["fund"] == got["house"] == ["qr", "coreset_qr", "coreset_qr", "coreset_qr"]
    assert got["music"][1] == "qr" and got["music"][3] == "coreset_qr"


def test_relations_between_strategies():
    ratio = lambda a, b, s, **o: cost.price(a, s, **o) / cost.price(b, s, **o)
    census = published("census")
    assert 1.2 < ratio("qr", "coreset_qr", census, eps=0.5) < 1.6  # loose tolerance
    assert ratio("coreset", "qr", census, eps=0.1) > 1.2 and ratio("lazy_per_task", "qr", census) > 1.2
    assert 1.2 < ratio("qr", "coreset_qr", stats(d=9, f=10, k=10 / 9, D=161), eps=0.1) < 2.0  # few features
    apart = BlockStats(109_000, 161, 109_000, 16, 10, 1, 10.0, 1.0)
    assert ratio("coreset_qr", "lazy_per_task", apart, eps=0.5) > 10  # no overlap
    assert ratio("lazy_per_task", "coreset_qr", stats(d=100, f=6, k=1.01), eps=0.5) > 2.5  # much overlap
    assert ratio("coreset_qr", "lazy_per_task", stats(d=100, f=20, k=1.01), eps=0.5, threads=20) > 1.5  # threads for all
    assert ratio("lazy_per_task", "coreset_qr", stats(d=100, f=22, k=1.01), eps=0.5) > 9  # one thread
    one = stats(d=100, f=1, k=1.0)
    assert ratio("qr", "lazy_per_task", one) > 2 and ratio("lazy_per_task", "qr", one, executions=10) > 3  # iterations


def test_every_strategy_is_chosen_somewhere():
    assert cost.choose(stats(d=20, f=1, k=1.0)) == "lazy_per_task"
    assert cost.choose(stats(d=20, f=4, k=4.0, D=4000), layout="row") == "eager"
    assert cost.choose(stats(d=100, f=100, k=1.01)) == "qr"
    assert cost.choose(stats(n=10**7, d=20, f=40, k=1.0), 0.1) == "coreset_qr"
    # A sample that is not factored pays where factoring is not on offer: few tasks would go to the rows themselves.
    assert cost.choose(stats(n=10**7, d=20, f=40, k=1.0), 0.1, disabled=frozenset(["coreset_qr"])) == "coreset"
    with pytest.raises(ValueError):
        cost.choose(stats(), disabled=frozenset(cost.CHOOSABLE))


def test_calibrated_coefficients_are_seconds(spark):
    c = cost.calibrate(spark, 20_000, 16)
    assert c.slow >= 1 and 0 < c.flop < 1e-4 and c.job > 0
    assert cost.choose(stats(d=100, f=100, k=1.01), c=c) in cost.CHOOSABLE
    assert cost.state_bytes(6e11, 200) > 9e14


def test_tree_meets_many_partials(spark):
    from featlab.functions import kernels as K

    n, fan, sizes = 10_000, 8, []

    def add(ms):
        sizes.append(len(ms))
        return sum(ms[1:], ms[0].copy())

    rows = spark.range(n).selectExpr("cast(id % 2 as int) as key", "cast(id as int) as part", "1 as n_rows", "unhex('000000000000F03F') as data")
    got = K.meet_in_tree(rows, add, n, fan)
    assert {k: v.tolist() for k, v in got.items()} == {0: [[5000.0]], 1: [[5000.0]]} and max(sizes) <= 2 * fan


def chain(seed):
    rng = np.random.default_rng(seed)
    order = rng.permutation(10).tolist()
    cuts = sorted(rng.choice(np.arange(1, 10), 5, replace=False).tolist(), reverse=True)
    return [frozenset(order[:c]) for c in cuts], rng.integers(1, 9, 5).tolist(), frozenset(range(10)), matopt.LinearIO(1.0, float(rng.uniform(0.2, 4)))


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 100_000))
def test_chain_is_optimal(seed):
    sets, reps, full, io = chain(seed)
    assert matopt.solve_chain(sets, reps, full, io).total == pytest.approx(matopt.solve_brute(sets, reps, full, io).total)


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 100_000))
def test_lattice_is_optimal(seed):
    rng = np.random.default_rng(seed)
    levels = [[frozenset(range(8)) - {0}, frozenset(range(8)) - {1}], [frozenset({2, 3, 4, 5}), frozenset({3, 4, 5, 6})], [frozenset({3, 4}), frozenset({4, 5})]]
    reps = [rng.integers(1, 9, 2).tolist() for _ in levels]
    io = matopt.LinearIO(1.0, float(rng.uniform(0.2, 4)))
    flat = [s for level in levels for s in level]
    got = matopt.solve_lattice(levels, reps, frozenset(range(8)), io)
    assert got.total == pytest.approx(matopt.solve_brute(flat, [r for row in reps for r in row], frozenset(range(8)), io).total)
    assert matopt.plan_cost(got.chosen, flat, [r for row in reps for r in row], frozenset(range(8)), io) <= got.total + 1e-9


def test_lattice_refuses_nested_levels():
    with pytest.raises(ValueError):
        matopt.solve_lattice([[frozenset({1, 2}), frozenset({1})]], [[1, 1]], frozenset({1, 2, 3}))


def test_cover_gadget_stores_a_smallest_cover():
    family = [frozenset(c) for c in ((0, 1, 2), (2, 3, 4), (4, 5, 0), (1, 3, 5))]
    sets, reps, full, io = matopt.from_set_cover(frozenset(range(6)), family)
    best = matopt.solve_brute(sets, reps, full, io)
    stored = [c for c in best.chosen if c < len(family)]
    assert io.beta > 0 and all(c < len(family) for c in best.chosen)
    assert frozenset().union(*[family[c] for c in stored]) == full and len(stored) == matopt.smallest_cover(full, tuple(family))


def test_schedule():
    graph = {"a": set(), "b": {"a"}, "c": set(), "d": {"b", "c"}}
    waves = scheduler.greedy_batches(graph)
    assert waves == [["a", "c"], ["b"], ["d"]]
    reads = {n: frozenset("x") for n in graph}
    assert scheduler.brute(graph, reads, {"x": 1.0})[0] <= scheduler.total_cost(waves, reads, {"x": 1.0})
    with pytest.raises(ValueError):
        scheduler.greedy_batches({"a": {"b"}, "b": {"a"}})
    assert scheduler.run(graph, {n: (lambda done, n=n: n + str(len(done))) for n in graph})["d"] == "d3"


def test_overlap_and_cache():
    assert [len(c) for c in overlap_components([{"a", "b"}, {"b", "c"}, {"d"}])] == [3, 1]
    cache = ModelCache(2)
    cache.put("x", ("a",), [1.0])
    cache.put("y", ("a", "b"), [1.0, 2.0])
    cache.get("x")
    cache.put("z", ("b",), [3.0])
    assert list(cache.models) == ["x", "z"] and cache.models["z"].on(("a", "b")).tolist() == [0.0, 3.0]
    s = scenarios(("a", "b", "c"), ("a", "b", "c", "d", "e"))
    assert s["none"] == () and s["all"] == ("a", "b", "c", "d", "e") and len(s["plus_one"]) == 4 and len(s["minus_one"]) == 2
    assert ModelCache(0).pick("lowest_loss", ("a",)).shape == (1,)
