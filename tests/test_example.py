"""The running example: values recomputed from its table, and the sets that every engine finds in it."""

from __future__ import annotations

import pytest

from interplay.operators import baselines, info, lattice, pairs, search, significance
from interplay.plans import fixtures as X


@pytest.fixture(scope="module")
def ds(spark):
    return X.example(spark)


def c_of(ds, *sets):
    got = info.multi_information(ds, info.sets_frame(ds, [[m - 1 for m in s] for s in sets])).collect()
    by = {tuple(m + 1 for m in r["members"]): r["c"] for r in got}
    return [round(by[tuple(sorted(s))], 4) for s in sets]


def test_multi_information(ds):
    assert c_of(ds, (1, 2, 3), (1, 2), (1, 3), (2, 3)) == [0.7239, 0.0049, 0.1936, 0.0759]
    assert c_of(ds, (1, 2, 3, 6), (7, 8, 9, 10), (7, 8, 9)) == [1.0073, 1.1577, 0.1577]


def test_relative_reduction(ds):
    got = {tuple(r["x"]): r["reduction"] for r in info.relative_reduction(ds, [2], [[0], [1], [0, 1]]).collect()}
    assert [round(got[k], 4) for k in ((0,), (1,), (0, 1))] == [0.2197, 0.0862, 0.8159]


def test_conflicts(ds):
    got = {(r["i"] + 1, r["j"] + 1): round(r["mi"], 3) for r in pairs.conflict_edges(pairs.pair_stats(ds), 0.25).collect()}
    assert got == {(3, 4): 0.325, (3, 5): 0.616, (5, 10): 0.311, (5, 11): 0.311, (6, 10): 0.296, (10, 11): 0.278}
    lists = {r["feature"] + 1: [x + 1 for x in r["conflicts"]] for r in pairs.conflict_lists(pairs.pair_stats(ds), 0.25).collect()}
    assert lists[10] == [5, 6, 11] and lists[3] == [4, 5]


def test_hamming_extremes(ds):
    ham = {(r["i"] + 1, r["j"] + 1): r["ham"] for r in pairs.pair_stats(ds).collect()}
    assert ham[3, 5] == 1 and ham[3, 4] == 17 and ham[4, 5] == ham[6, 10] == ham[10, 11] == 16


EXPECTED = {0.8: {(7, 8, 9, 10)}, 0.7: {(7, 8, 9, 10), (1, 2, 3)}, 0.6: {(7, 8, 9, 10), (1, 2, 3), (3, 5), (1, 2, 4, 11), (6, 7, 8, 9)}}


def found(sets):
    return {tuple(m + 1 for m in r["members"]) for r in sets.collect()}


@pytest.mark.parametrize("beta", [0.8, 0.6])
def test_engines(ds, beta):
    assert found(search.mine_exhaustive(ds, 0.25, beta, 4)) == EXPECTED[beta]
    assert found(search.mine_cube(ds, 0.25, beta, 4)) == EXPECTED[beta]
    assert found(search.mine_levelwise(ds, 0.25, beta, 4).sets) == EXPECTED[beta]


@pytest.mark.parametrize("order", ["suffix_first", "lexicographic"])
@pytest.mark.parametrize("bounds", [(), ("pair",), ("add", "replace"), ("pair", "add", "replace")])
@pytest.mark.parametrize("conflict", [True, False])
def test_depth_first_toggles(ds, order, bounds, conflict):
    for form in ("paper", "tight"):
        assert found(search.mine_depth_first(ds, 0.25, 0.7, 5, bounds, conflict, order, form).sets) == EXPECTED[0.7]


def test_levelwise_bounds_and_layouts(ds):
    for bounds, form, layout in (((), "tight", "packed"), (("pair", "add", "replace"), "paper", "sliced"), (("add", "replace"), "tight", "packed")):
        m = search.mine_levelwise(ds, 0.25, 0.7, 5, bounds, form, layout)
        assert found(m.sets) == EXPECTED[0.7]
    weak = {r["level"]: r["n"] for r in m.profile.where("rule = 'weak'").collect()}
    assert weak[2] == 49 and m.truncated is False


def test_classes_per_size(ds):
    c = lattice.classify(info.multi_information(ds, info.all_sets(ds, [2, 3, 4, 5])), 0.25, 0.8)
    n = {(r["size"], r["label"]): r["count"] for r in c.groupBy("size", "label").count().collect()}
    assert [n.get((k, "weak"), 0) for k in (2, 3, 4, 5)] == [49, 87, 5, 0]
    assert [n.get((k, "strong"), 0) for k in (2, 3, 4, 5)] == [0, 5, 98, 458]


def test_irreducibility_modes(ds):
    sets = info.all_sets(ds, [2, 3, 4])
    a, b = (lattice.is_irreducible(ds, sets, 0.25, 0.6, m).where("irreducible") for m in ("all", "maximal"))
    assert found(a) == found(b) == EXPECTED[0.6]


def test_entropy_rates_fall(ds):
    assert all(r["falls"] for r in info.entropy_rate_profile(ds, [6, 7, 8, 9, 0]).collect())


def test_mrmr(ds):
    pick = lambda t, k, form: [r["feature"] + 1 for r in baselines.mrmr(ds, t - 1, k, form).orderBy("step").collect()]
    assert pick(3, 2, "difference") == [5, 4] and pick(10, 3, "difference") == [5, 8, 6]
    assert pick(3, 2, "quotient") == [5, 8] and pick(10, 3, "quotient") == [5, 8, 6]


def test_itemset_measures(ds):
    r = baselines.itemset_measures(ds, info.sets_frame(ds, [[6, 7, 8, 9]])).first()
    assert (r["support"], round(r["all_confidence"], 3), round(r["coherence"], 3)) == (2, 0.2, 0.125)


def test_significance(ds):
    sets = info.sets_frame(ds, [[0, 1, 2], [6, 7, 8, 9]])
    kl = {r["mask"]: round(r["kl"], 4) for r in significance.interaction_strength(ds, sets).collect()}
    assert kl == {7: 0.4308, 960: 0.8667}
    raw = {r["mask"]: round(r["kl"], 4) for r in significance.interaction_strength(ds, sets, normalize=False).collect()}
    assert raw == {7: 0.4495, 960: 0.8468}
    p = {r["mask"]: r["p_value"] for r in significance.p_values(ds, sets, 1000, seed=3).collect()}
    assert p[7] < 0.08 and p[960] < 0.02


def test_bootstrap_forms_agree(ds):
    sets = info.sets_frame(ds, [[0, 1, 2]])
    a = significance.bootstrap(ds, sets, 600, 1).selectExpr("avg(kl) m", "stddev(kl) s").first()
    b = significance.bootstrap_rows(ds, sets, 300, 1).selectExpr("avg(kl) m", "stddev(kl) s").first()
    assert abs(a["m"] - b["m"]) < 4 * (a["s"] / 600**0.5 + b["s"] / 300**0.5) + 0.02
