import math

import pytest

from summable.functions import bounds as B


def test_published_group_numbers():
    assert B.groups_from_gap(140_275, 1 / 3, "floor") == 93_516
    assert B.groups_from_total(3.673e7, 5e5, 1 / 3, 0.5, 9) == 221
    assert B.groups_from_total(2e7, 4e5, 1 / 3.75, 0.5, 5, "floor") == 53
    assert B.groups_from_total(3600, 10, 1 / 3, 0.5, 9) == 1080


def test_published_counters_and_bytes():
    assert B.counters_mean(0.5, 0.05) == 160
    assert B.counters_mean(0.5, 0.02) == 400
    assert B.counters_median_total(0.5, 0.02) == 501
    rows, width = B.counters_median(0.5, 0.02)
    assert rows * width >= 501
    assert B.naive_bytes(10**6) == 20_000_000
    assert B.counters_shipped(10**6, 0.01, 0.5, 0.05) * 8 == pytest.approx(768_000)
    assert B.counters_shipped(1, 1, 0.5, 0.05) == pytest.approx(960)
    assert B.counters_shipped(1, 1, 0.5, 0.05, "median") == pytest.approx(192 * math.log(20) / 0.25)


def test_published_probabilities():
    assert B.collision_gap(0.1) == pytest.approx(0.0016, abs=5e-5)
    assert B.collision_gap(0.05) < 1e-11
    assert B.collision_gap(1 / 3) == pytest.approx(0.56, abs=0.005)
    assert B.collision_total(0.1, 0.5, 2) == pytest.approx(0.0016, abs=5e-5)
    assert B.collision_total(1 / 3, 0.5, 9) == pytest.approx(0.0197, abs=5e-5)
    assert B.collision_total(1 / 3.75, 0.5, 5) == pytest.approx(0.0225, abs=5e-4)
    assert B.max_eps(1 / 3) == pytest.approx(0.8)
    assert B.max_eps(1 / 2) == pytest.approx(0.6)
    assert B.max_eps(0.7) == pytest.approx(0.342, abs=1e-3)
    assert B.candidates_expected(1 / 3) == pytest.approx(1.5)


def binomial_tail(n, p, k):
    return sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(math.ceil(k - 1e-12), n + 1))


@pytest.mark.parametrize("n,g,limit", [(30, 10, 9), (120, 60, 12), (10, 4, 10), (50, 5, 25)])
def test_chernoff_bounds_the_exact_tail(n, g, limit):
    assert B.chernoff_min(n, 1 / g, limit) >= binomial_tail(n, 1 / g, limit) - 1e-12
    beta = limit * g / n
    assert B.chernoff(beta, 1 / g, n) >= B.chernoff_min(n, 1 / g, limit) - 1e-12


@pytest.mark.parametrize("lam,eps,beta", [(0.1, 0.5, 2), (1 / 3, 0.5, 9), (0.25, 0.4, 3)])
def test_tight_bound_is_never_worse(lam, eps, beta):
    total, bound = 1e6, 1e3
    g = B.groups_from_total(total, bound, lam, eps, beta)
    assert B.collision_total_tight(total, bound, lam, eps, g) <= B.collision_total(lam, eps, beta) + 1e-12


def test_edges_of_bounds():
    assert B.chernoff_min(10, 0.1, 11) == 0
    assert B.chernoff_min(10, 0.5, 4) == 1
    assert B.groups_from_gap(1, 0.001) == 1
    assert B.miss_bound(0.02) == 0.02 and B.false_alarm_bound(0.9, 0.5) == 1
    assert B.cost_for_eps(0.25) == 4 * B.cost_for_eps(0.5)
    assert B.higher_moment_cost(1e6, 4) > B.higher_moment_cost(1e6, 3) > 1
    assert B.lower_bound_bits(1000, 0.1) < 1000


def test_parameters_meet_their_target():
    p = B.plan_parameters(3.673e7, 1 / 3, 1.5e6, 0.02)
    assert p["collision"] <= 0.02 and p["groups"] <= 230


def test_two_ones_against_a_two():
    # larger in the convex order, not in the ordinary one
    def law(counts, p):
        out = {}
        for mask in range(4):
            on = [mask >> i & 1 for i in range(2)]
            f2 = sum(c for c, o in zip(counts, on) if o) ** 2
            out[f2] = out.get(f2, 0) + math.prod(p if o else 1 - p for o in on)
        return out

    spread, single = law((1, 1), 0.3), law((0, 2), 0.3)
    assert sum(w for v, w in single.items() if v >= 1) < sum(w for v, w in spread.items() if v >= 1)


def test_worst_vector_majorises(spark):
    worst = B.worst_vector(spark, 1000, 100, 50)
    assert [r["c"] for r in worst.orderBy("key").limit(11).collect()] == [100] * 10 + [0]
    other = spark.createDataFrame([(20,)] * 50, "c long")
    assert B.majorised_by(other, worst.select("c")).first()["majorised"]
    assert not B.majorised_by(worst.select("c"), other).first()["majorised"]
    short = spark.createDataFrame([(20,)] * 49, "c long")
    assert not B.majorised_by(short, worst.select("c")).first()["majorised"]
    theta = 1e-5
    assert B.log_mgf(other, 10, theta).first()["log_mgf"] <= B.log_mgf(worst, 10, theta).first()["log_mgf"]
    with pytest.raises(ValueError):
        B.worst_vector(spark, 1000, 1, 5)


def test_measured_histogram_tightens_the_bound():
    lam, eps, beta, bound = 1 / 3, 0.5, 9, 100
    total = 40_000
    g = B.groups_from_total(total, bound, lam, eps, beta)
    level = (1 - eps) / (1 + eps) * (bound / lam) ** 2
    assert B.chernoff_empirical([(10, total // 10)], g, level) <= B.collision_total(lam, eps, beta)
