"""Bounds, layouts, null policies, edge cases, planted and embedded truths, metamorphic relations."""

from __future__ import annotations

import numpy as np
import pytest
from conftest import SF
from pyspark.sql import functions as F

from interplay.functions import measures
from interplay.operators import baselines, bounds, classify, counts, info, lattice, pairs, search, tuning
from interplay.operators.layout import bind, inline_codes
from interplay.plans import fixtures as X
from interplay.plans import queries as Q
from interplay.sources import synth, tables
from interplay.sources.encoders import FeatureSpec


def masks(df):
    return {r["mask"] for r in df.collect()}


def test_f_inequalities(spark):
    for n in (2, 7, 40):
        assert measures.f_violations(spark, n).isEmpty()


def test_bounds_hold_and_printed_replacing_does_not(spark):
    ds = synth.marker_chain(spark, 33, 9, 0.15)
    assert Q._violations(ds).where("bad > 0 or cases = 0").isEmpty()
    ex = X.example(spark)
    p = pairs.pair_stats(ex)
    bad = 0
    for k in (2, 3, 4):
        c = info.multi_information(ex, info.all_sets(ex, [k])).select(F.expr(f"slice(members, 1, {k - 1})").alias("prefix"), F.element_at("members", -1).alias("last"), "c")
        both = c.select("prefix", F.col("last").alias("old"), F.col("c").alias("lo"), F.col("c").alias("hi")).join(c.withColumnRenamed("last", "new"), "prefix").where("old <> new")
        out = (F.col("c") < F.col("lb_rep") - 1e-9) | (F.col("c") > F.col("ub_rep") + 1e-9)
        assert bounds.replacing(ex, both, p).where(out).isEmpty()
        bad += bounds.replacing(ex, both, p, as_printed=True).where(out).count()
    assert bad > 0


def test_decisions(spark):
    rows = [(0.9, 1.0, 1), (0.3, 0.9, 2), (0.3, 0.5, 3), (0.0, 0.2, 4), (0.1, 0.5, 5), (0.1, 0.9, 6), (0.2, 0.2, 4)]
    df = spark.createDataFrame(rows, "lb double, ub double, want int").withColumn("got", bounds.decide(F.col("lb"), F.col("ub"), 0.2, 0.8))
    assert df.where("got <> want").isEmpty()


def test_planted_lines(spark):
    ds = X.lines(spark, SF)
    assert masks(search.mine_levelwise(ds, 0.2, 0.8, 5).sets) == set(X.PLANTED)
    c = {r["mask"]: round(r["c"], 4) for r in info.multi_information(ds, info.sets_frame(ds, [Q.P3, Q.P4, Q.P5])).collect()}
    assert c == {1033: 0.8760, 2210: 0.8775, 4932: 0.8788}
    tail = Q.pattern_tail_position(spark, SF).first()
    assert tail["below_all_confidence"] < 60 and tail["below_coherence"] < 80  # of 1,287


def test_targeted_and_regions(spark):
    got = {tuple(r["members"]): round(r["c"], 4) for r in search.mine_targeted(X.classed_lines(spark, SF), 10, 0.2, 0.8, 3).collect()}
    assert got == {(0, 3, 10): 0.8771, (1, 5, 10): 1.0002}
    r = Q.irreducible_cross_regions(spark, SF).collect()
    assert [(x["dim_a"], x["dim_b"], round(x["c"], 4)) for x in r] == [(3, 40, 0.9651)]
    natural = X.regions(spark, SF, natural=True, dims=(1, 2, 3, 33, 34, 40))
    assert search.mine_cross_regions(natural, "A", "B", 6, 0.2, 0.8).isEmpty()


@pytest.mark.parametrize("noise,beta", [(0.02, 0.5), (0.005, 0.8)])
def test_embedded_patterns(spark, noise, beta):
    right = 0
    for seed in range(4):
        ds = synth.embedded_patterns(spark, noise=noise, seed=seed)
        r = baselines.recovery(search.mine_depth_first(ds, 0.2, beta, 5, ("pair",)).sets, synth.embedded_masks()).first()
        right += r["true_pos"] == 3 and r["false_pos"] == 0
    assert right >= 3


def test_xor(spark):
    ds = synth.xor_triple(spark, 4000)
    assert search.mine_levelwise(ds, 0.2, 0.8, 3).sets.first()["mask"] == 7
    assert pairs.strong_pairs(pairs.pair_stats(ds), 0.05).isEmpty()


def test_metamorphic(spark):
    df = tables.table(spark, SF, "lineitem").limit(2000)
    specs = X._specs(X.LINE_BITS[:8] + X.LINE_BITS[10:12])
    base = bind(df, specs)
    want = {tuple(r["members"]): round(r["c"], 9) for r in info.multi_information(base, info.all_sets(base, [2, 3])).collect()}
    flipped = [FeatureSpec(specs[0].name, f"NOT {specs[0].sql}"), *specs[1:]]
    for other in (bind(synth.scale_up(df, 3), specs), bind(df.repartition(7), specs), bind(df, flipped)):
        assert {tuple(r["members"]): round(r["c"], 9) for r in info.multi_information(other, info.all_sets(other, [2, 3])).collect()} == want
    back = bind(df, specs[::-1])
    n = len(specs) - 1
    got = {tuple(sorted(n - m for m in r["members"])): round(r["c"], 9) for r in info.multi_information(back, info.all_sets(back, [3])).collect()}
    assert got == {k: v for k, v in want.items() if len(k) == 3}


def test_layouts_agree(spark):
    ds = X.lines(spark, SF)
    m = np.array([[0, 3, 10], [1, 5, 7], [2, 4, 12]])
    dense = counts.dense_counts(ds, m)
    full = counts.supports(ds, m)
    assert dense[:, 7].tolist() == full.tolist() and dense.sum(1).tolist() == [ds.rows] * 3
    subs = {frozenset(s): None for row in m for k in (1, 2, 3) for s in __import__("itertools").combinations(map(int, row), k)}
    for k in (1, 2, 3):
        part = [sorted(s) for s in subs if len(s) == k]
        for s, n in zip(part, counts.supports(ds, np.array(part)), strict=True):
            subs[frozenset(s)] = int(n)
    assert counts.cells_from_supports(subs, (0, 3, 10), ds.rows) == dense[0].tolist()


def test_more_than_one_word(spark):
    ds = X.small(spark, SF, features=90)
    assert ds.words == 2 and ds.rows == 33
    few = ds.select([0, 1, 2, 70, 71, 89])
    got = {(r["i"], r["j"]): round(r["mi"], 9) for r in pairs.pair_stats(few).collect()}
    at = [0, 1, 2, 70, 71, 89]
    wide = {(r["i"], r["j"]): round(r["mi"], 9) for r in pairs.pair_stats(ds).collect()}
    assert all(wide[at[i], at[j]] == v for (i, j), v in got.items()) and len(wide) == 90 * 89 // 2
    sets = info.sets_frame(ds, [[0, 70, 89], [1, 2, 71]])
    c = {tuple(r["members"]): round(r["c"], 9) for r in info.multi_information(ds, sets, "sliced").collect()}
    d = {tuple(at[m] for m in r["members"]): round(r["c"], 9) for r in info.multi_information(few, info.sets_frame(few, [[0, 3, 5], [1, 2, 4]])).collect()}
    assert c == d
    both = [[0, 70, 89], [1, 2, 71], [5, 6, 7]]
    packed, sliced = ({tuple(r["members"]): round(r["c"], 9) for r in info.multi_information(ds, info.sets_frame(ds, both), kind).collect()} for kind in ("packed", "sliced"))
    assert packed == sliced and len(packed) == 3
    part = search.sample_features(ds, 12, 1)
    assert masks(search.mine_levelwise(part, 0.2, 0.6, 3).sets) == masks(search.mine_exhaustive(part, 0.2, 0.6, 3))


def test_two_regions_of_412_features(spark):
    """Regions of 224 and 188 features and a trait of five levels, with one planted pair."""
    rows = spark.range(400).withColumnRenamed("id", "row")
    bits = [FeatureSpec(f"m{i}", f"(conv(substr(md5(concat(row, ':', {i})), 1, 2), 16, 10) >= 128)", group="A" if i < 224 else "B") for i in range(412)]
    trait = FeatureSpec("trait", f"CASE WHEN row % 25 = 0 THEN 4 ELSE 2 * CAST({bits[7].sql} <> {bits[300].sql} AS INT) + row % 2 END", 5)
    ds = bind(rows, [*bits, trait])
    assert ds.words == 7 and len(ds.features) == 413
    got = search.mine_cross_regions(ds, "A", "B", 412, 0.2, 0.8).collect()
    assert [list(r["members"]) for r in got] == [[7, 300, 412]] and 0.8 < got[0]["c"] < 1.1
    few = ds.select([0, 7, 100, 300, 411, 412])
    low = search.mine_targeted(few, 5, 0.2, 0.8, 3).collect()
    assert [list(r["members"]) for r in low] == [[1, 3, 5]] and abs(low[0]["c"] - got[0]["c"]) < 1e-9


def test_null_policies(spark):
    df = spark.createDataFrame([(1, 1), (0, None), (1, 0), (None, 1)], "a int, b int")
    specs = [FeatureSpec("a", "a = 1"), FeatureSpec("b", "b = 1")]
    with pytest.raises(Exception, match="null"):
        bind(df, specs)
    assert bind(df, specs, "drop_row").rows == 2
    assert {r["code"]: r["w"] for r in bind(df, specs, "false").codes.collect()} == {3: 1, 0: 1, 1: 1, 2: 1}
    own = bind(df, specs, "own_level")
    assert [f.cardinality for f in own.features] == [3, 3] and own.rows == 4
    assert info.multi_information(own, info.all_sets(own, [2])).first()["c"] > 0
    with pytest.raises(ValueError):
        bind(df, specs, "guess")


def test_edge_cases(spark):
    for alpha, beta in ((0.5, 0.5), (0.0, 0.5), (0.8, 0.2)):
        with pytest.raises(ValueError):
            search.mine_levelwise(X.example(spark), alpha, beta, 3)
    parity = inline_codes(spark, [0, 3, 5, 6] * 2, ["a", "b", "c"])
    assert {(r["size"], round(r["c"], 9)) for r in info.multi_information(parity, info.all_sets(parity, [2, 3])).collect()} == {(2, 0.0), (3, 1.0)}
    assert masks(search.mine_levelwise(parity, 0.2, 1.0, 3).sets) == {7}  # a tie at beta
    full = inline_codes(spark, range(8), ["a", "b", "c"])
    assert info.multi_information(full, info.all_sets(full, [2, 3])).agg(F.max("c")).first()[0] == 0
    same = inline_codes(spark, [7, 7, 7], ["a", "b", "c"])
    assert search.mine_levelwise(same, 0.2, 0.8, 3).sets.isEmpty()
    for codes in ([], [5]):
        tiny = inline_codes(spark, codes, ["a", "b", "c"])
        assert search.mine_levelwise(tiny, 0.2, 0.8, 3).sets.isEmpty()
        assert search.mine_depth_first(tiny, 0.2, 0.8, 3).sets.isEmpty()
    twin = inline_codes(spark, [0, 3, 4, 7, 0, 3], ["a", "copy", "b"])
    assert masks(search.mine_levelwise(twin, 0.2, 0.8, 3).sets) == {3}
    comp = inline_codes(spark, [1, 2, 5, 6], ["a", "not_a", "b"])
    assert masks(search.mine_levelwise(comp, 0.2, 0.8, 3, ("pair", "add", "replace")).sets) == {3}
    one = inline_codes(spark, [0, 1], ["a"])
    assert search.mine_levelwise(one, 0.2, 0.8, 3).sets.isEmpty()


def test_tuning(spark):
    ex = X.example(spark)
    c, g = tuning.c_cdf(ex), tuning.gap_cdf(ex)
    at = lambda df, col, q: round(df.where(F.col("cdf") >= q).agg(F.min(col)).first()[0], 4)
    assert (at(c, "c", 0.5), at(c, "c", 0.7)) == (0.2391, 0.3735)
    assert (at(g, "gap", 0.5), at(g, "gap", 0.7)) == (0.0870, 0.1506)
    t = tuning.suggest_thresholds(ex, 0.3).first()
    assert t["valid"] and abs(t["beta"] - t["alpha"] - 0.1506) < 0.002
    some = tuning.sample_sets(ex, 3, 50, 1)
    assert 20 < some.count() <= 50 and some.where("size <> 3 or members[0] >= members[1]").isEmpty()


def test_lattice_moves(spark):
    ex = X.example(spark)
    assert {tuple(r["members"]) for r in lattice.children(ex, [7, 9]).collect()} == {(7, 9, 10)}
    assert {tuple(r["members"]) for r in lattice.siblings(ex, [7, 8]).collect()} == {(7, 9), (7, 10)}
    assert lattice.subtree(ex, [8], 2).count() == 3 and lattice.subtree(ex, [], 1).count() == 11
    assert {r["sub"] for r in lattice.submasks(spark.createDataFrame([(11,)], "mask long")).collect()} == {1, 2, 8, 3, 9, 10}


def test_combined_features_win(spark):
    rows = {r["kind"]: r for r in Q.cart_accuracy(spark, SF).collect()}
    assert rows["combined"]["accuracy"] > 0.95 > rows["members"]["accuracy"]
    assert rows["combined"]["accuracy"] > rows["all"]["accuracy"]
    assert classify.combined_levels(X.classed_lines(spark, SF), [0, 3]).count() == 4


def test_saved_data_sets(spark, tmp_path):
    ex = X.example(spark)
    tables.save_dataset(ex, f"file://{tmp_path}/ds")
    again = tables.load_dataset(spark, f"file://{tmp_path}/ds")
    assert again.features == ex.features and again.codes.exceptAll(ex.codes).isEmpty() and again.rows == 20
    m = search.mine_levelwise(ex, 0.25, 0.7, 4)
    tables.write_result(m.sets, f"file://{tmp_path}/sets")
    tables.write_profile(m.profile, f"file://{tmp_path}/profile")
    assert spark.read.parquet(f"file://{tmp_path}/sets").count() == 2 and spark.read.parquet(f"file://{tmp_path}/profile").count() > 0
