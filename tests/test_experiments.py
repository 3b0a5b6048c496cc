"""The reported behaviour on the token workload, with draws that are fixed by their seed."""

import pytest

from summable.plans import experiments as X
from summable.sources import updates as U

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def totals(spark):
    from summable.sources.storage import materialise

    return materialise(X.keyed_totals(U.tokens(spark, SF), "md5"), "totals")


def by(df, key):
    return {r[key]: r for r in df.collect()}


def test_no_misses_and_fewer_false_alarms_with_more_groups(totals):
    r = by(X.run("groups", totals, 20), "g")
    assert all(x["missed"] == 0 for x in r.values())
    assert r[10]["false_alarm_rate"] >= r[60]["false_alarm_rate"] >= r[360]["false_alarm_rate"]
    assert r[60]["false_alarm_rate"] < 0.01 and r[20]["false_alarm_rate"] < 0.06


def test_sized_groups_have_no_errors(totals):
    r = X.run("base", totals, 20).first()
    assert r["g"] == 360 and r["missed"] == 0 and r["false_alarm_rate"] < 0.001
    m = X.run("misjudged", totals, 20).first()
    assert m["g"] < 100 and m["missed"] == 0 and m["false_alarm_rate"] < 0.01


def test_misses_fall_with_counters_and_false_alarms_do_not(totals):
    r = by(X.run("counters", totals, 40), "z")
    assert r[10]["missed"] == r[20]["missed"] == 0
    assert r[1]["missed"] + r[2]["missed"] >= r[5]["missed"]
    alarms = [r[z]["false_alarm_rate"] for z in (3, 5, 10, 20)]
    assert max(alarms) - min(alarms) < 0.02


def test_a_light_element_raises_alarms_up_to_a_plateau(totals):
    r = by(X.run("light", totals, 20), "label")
    low, high = r[0.2]["false_alarm_rate"], r[0.9]["false_alarm_rate"]
    assert low < 0.005 and r[0.5]["false_alarm_rate"] < low + 0.002  # elements in the gap stay and alarm at times
    assert high == pytest.approx(low + 0.01, abs=0.004) and r[0.95]["false_alarm_rate"] == pytest.approx(high, abs=0.004)


def test_size_errors_fall_with_size(totals):
    r = by(X.run("sizes", totals, 20), "label")
    assert r[1.0]["simple"] < 0.06 and r[5.0]["simple"] < r[1.0]["simple"]
    assert all(abs(x["simple"] - x["debiased"]) < 0.02 for x in r.values())


def test_wide_gaps_and_narrow_ones(totals):
    r = by(X.run("gap", totals, 20), "label")
    assert all(r[x]["missed"] == 0 for x in (0.1, 0.3, 0.5, 0.7))
    assert r[0.3]["false_alarms"] == 0 and r[0.7]["false_alarm_rate"] < 0.03 <= r[0.9]["false_alarm_rate"] + 0.02


def test_fifty_counters_suffice(totals):
    r = {x["z"]: x["within"] for x in X.tuning(totals, (5, 50), 40).collect()}
    assert r[50] >= 0.95 > r[5]
