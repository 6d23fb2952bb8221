import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from graphfold.functions import bounds
from graphfold.functions.codes import Code, all_cores, compare, distinct_core, is_min, min_code, parse, relabelled
from graphfold.plans.engine import MineConfig, threshold
from tests.brute import smallest_code

E = 2  # label 1, doubled


def test_worked_codes():
    assert min_code((1, 1, 2), ((0, 1, E), (1, 2, E), (2, 0, E))).text == "0-1:1.2.1 1-2:1.2.2 2-0:2.2.1"
    assert min_code((2, 1, 2), ((0, 1, E), (1, 2, E))).text == "0-1:1.2.2 0-2:1.2.2"
    assert min_code((1, 2, 1), ((0, 1, E), (1, 2, E))).text == "0-1:1.2.2 1-2:2.2.1"


@st.composite
def graphs(draw):
    n = draw(st.integers(2, 5))
    labels = tuple(draw(st.lists(st.integers(1, 3), min_size=n, max_size=n)))
    edges = {frozenset((draw(st.integers(0, v - 1)), v)): draw(st.sampled_from([2, 4])) for v in range(1, n)}
    for _ in range(draw(st.integers(0, 2))):
        a, b = draw(st.integers(0, n - 1)), draw(st.integers(0, n - 1))
        if a != b:
            edges.setdefault(frozenset((a, b)), 2)
    return labels, tuple((*sorted(e), x) for e, x in edges.items())


@settings(max_examples=60, deadline=None)
@given(graphs(), st.randoms())
def test_code_is_canonical(g, rnd):
    labels, edges = g
    code = min_code(labels, edges)
    order = list(range(len(labels)))
    rnd.shuffle(order)
    moved = tuple(labels[order.index(k)] for k in range(len(labels)))
    assert min_code(moved, tuple((order[a], order[b], x) for a, b, x in edges)) == code
    assert is_min(code) and parse(code.text) == code
    assert code.text == smallest_code(dict(enumerate(labels)), list(edges))
    # every prefix of a minimal code is minimal
    assert all(is_min(Code(code.edges[:k])) for k in range(1, code.size))


def test_directed_codes_differ():
    out = min_code((1, 1, 2), ((0, 2, E), (1, 2, E)), True)
    back = min_code((1, 1, 2), ((2, 0, E), (2, 1, E)), True)
    assert out != back and is_min(out) and is_min(back)
    assert min_code((2, 1, 1), ((1, 0, E), (2, 0, E)), True) == out


def test_order_of_codes():
    a, b = parse("0-1:1.2.1 1-2:1.2.1"), parse("0-1:1.2.1 0-2:1.2.1")
    assert compare(a, b) < 0 and compare(b, a) > 0 and compare(a, a) == 0


def test_cores():
    star = min_code((2, 1, 1, 3), ((0, 1, E), (0, 2, E), (0, 3, E)))
    vs, es = distinct_core(star)
    assert relabelled(star, vs, es).histogram == {1: 1, 2: 1, 3: 1}
    assert {relabelled(star, v, e).text for v, e in all_cores(star)} == {"0-1:1.2.2 1-2:2.2.3"}
    pair = min_code((1, 1), ((0, 1, E),))
    assert distinct_core(pair)[1] == ()


def test_worked_bounds():
    assert bounds.support_drop_bound(4, 1, 0.5) == pytest.approx(0.3125)
    assert bounds.miss_bound(5, 3, 0.8) == pytest.approx(0.05792)
    assert bounds.rounds_needed(0.05, 0.05792) == 2
    keep = bounds.keep_probability
    assert keep({1: 2, 2: 1}, {1: 8, 2: 8}) == 0.875
    assert keep({1: 3}, {1: 8}) == 0.65625
    assert keep({1: 3}, {1: 2}) == 0 and keep({1: 2}, {1: 10}) == pytest.approx(0.9)
    assert [t for _, _, t in bounds.schedule(0.4, 400, 0.05, 0.8, [0.28, 0.32, 0.34])] == [1, 4, 45]


def test_bounds_edges():
    assert bounds.rounds_needed(0.05, 0) == 1
    with pytest.raises(ValueError):
        bounds.rounds_needed(0.05, 1.0)
    assert bounds.binom_cdf(-1, 5, 0.5) == 0 and bounds.binom_cdf(5, 5, 0.5) == 1
    assert bounds.overall_miss(0.5, 3) == 0.125


@settings(max_examples=80, deadline=None)
@given(st.integers(1, 60), st.floats(0.05, 0.95), st.data())
def test_cdf(n, q, data):
    k = data.draw(st.integers(0, n))
    want = sum(math.comb(n, t) * q**t * (1 - q) ** (n - t) for t in range(k + 1))
    assert bounds.binom_cdf(k, n, q) == pytest.approx(want, abs=1e-9)
    # falls as the number of trials or the chance of each grows
    assert bounds.binom_cdf(k, n + 1, q) <= bounds.binom_cdf(k, n, q) + 1e-12
    assert bounds.poisson_binomial_cdf(k, [q] * n) == pytest.approx(want, abs=1e-9)


def test_config_rules():
    assert threshold(150, 0.55) == 83 and threshold(150, 0.45) == 68 and threshold(150, 7) == 7
    for bad in ({"alpha": 0.5}, {"alpha": 8.0, "keep": 3}, {}, {"alpha": 8.0, "strategy": "x"}, {"alpha": 8.0, "round_mode": "x"}):
        with pytest.raises(ValueError):
            MineConfig(min_sup=0.5, **bad)


def test_the_native_tail_holds_for_any_number_of_graphs(spark):
    """Against the sum in logarithms, also where (1 - q)^n is no double."""
    from pyspark.sql import functions as F

    cases = [(k, n, q) for n in (1, 2, 7, 30, 150, 470, 1500, 100_000) for q in (0.001, 0.2, 0.5, 0.8, 0.999) for k in {-1, 0, 1, n // 3, n // 2, int(n * q), int(n * q + 2 * (n * q * (1 - q)) ** 0.5), n - 1, n}]
    got = spark.createDataFrame(cases, "k long, n long, q double").withColumn("p", bounds.cdf_column(F.col("k"), F.col("n"), F.col("q"))).collect()
    assert len(got) == len(cases)
    for r in got:
        assert abs(r["p"] - bounds.binom_cdf(r["k"], r["n"], r["q"])) < 1e-9, r
    assert next(r["p"] for r in got if (r["k"], r["n"], r["q"]) == (750, 1500, 0.5)) > 0.5
