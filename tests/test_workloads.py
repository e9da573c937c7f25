"""What the experiments should show on these tables: which way is smaller, and how measures move."""

import pytest

from packdex.plans.catalog import QUERIES
from packdex.plans.workloads import SIZE_ROWS, WORKLOADS, run_workload, size_table

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def sizes(spark):
    return {w: {r.method: r.asDict() for r in size_table(w, spark, SF).collect()} for w in SIZE_ROWS}


def test_every_workload_names_registered_queries():
    assert sorted(WORKLOADS, key=lambda w: int(w[1:])) == [f"W{k}" for k in range(1, 23)]
    assert all(q in QUERIES for names in WORKLOADS.values() for q in names)


def test_record_level_sizes_fall_from_gamma_to_delta_to_scaled(sizes):
    t = sizes["W3"]
    for coll in ("R-DOC", "R-P40", "R-P88", "R-CONV"):
        assert t["size_gamma"][coll] > t["size_delta"][coll] > t["size_scaled_median"][coll]
    # Figures of an independent run over the same tables, in per cent of the text.
    assert (t["size_fixed_binary"]["R-P88"], t["size_gamma"]["R-P88"], t["size_delta"]["R-P88"], t["size_scaled_median"]["R-P88"]) == pytest.approx((21.15, 21.38, 18.54, 16.22), abs=0.02)
    assert (t["size_fixed_binary"]["R-DOC"], t["size_gamma"]["R-DOC"], t["size_delta"]["R-DOC"], t["size_scaled_median"]["R-DOC"]) == pytest.approx((13.07, 14.89, 13.67, 11.89), abs=0.02)


def test_positions_are_smallest_by_the_local_model(sizes):
    t = sizes["W6"]
    for coll in ("R-DOC", "R-P40", "R-P88", "R-CONV"):
        assert t["size_positions_local"][coll] < t["size_positions_delta"][coll]
    assert (t["size_positions_delta"]["R-DOC"], t["size_positions_global"]["R-DOC"], t["size_positions_local"]["R-DOC"]) == pytest.approx((23.47, 26.53, 17.42), abs=0.02)
    assert sizes["W5"]["size_freq_gamma"]["R-P88"] == pytest.approx(2.0, abs=0.02)


def test_word_level_is_smaller_than_positions_beside_records(spark):
    t = {(r.coll, r.layout): r.pct_x100 / 100 for r in QUERIES["size_layouts"](spark, SF).collect()}
    assert t[("R-DOC", "word_level")] < t[("R-DOC", "position")] and t[("R-P88", "word_level")] < t[("R-P88", "position")]
    assert (t[("R-P88", "position")], t[("R-P88", "word_level")], t[("R-P88", "pair_signature")]) == pytest.approx((44.53, 28.57, 33.09), abs=0.03)


def test_clustered_records_have_the_smallest_entries(spark):
    t = {r.how: r.scaled for r in QUERIES["order_ablation"](spark, SF).collect()}
    assert t["clustered"] < min(t["natural"], t["random"])
    assert t["natural"] == 2_351_869


def test_slices_keep_to_their_model(spark):
    w = run_workload("W10", spark, SF)
    model, kept = w["sig_model"].first(), w["sig_survival"].first()
    assert model.fill_x100 <= 2500 and abs(model.fill_x100 - model.expected_fill_x100) < 150
    assert kept.lost == 0 and (kept.kept - kept.true_matches) * 16 <= 2 * max(1, kept.candidates - kept.true_matches)


def test_batches_save_updates(spark):
    t = [r.updates for r in sorted(QUERIES["batch_update_saving"](spark, SF).filter("coll = 'R-P88'").collect(), key=lambda r: r.batch)]
    assert t == sorted(t, reverse=True) and t[0] > t[-1]


def test_entries_never_have_more_candidates_than_slices(spark):
    rows = QUERIES["sig_dominance"](spark, SF).collect()
    assert rows and all(r.missed == 0 and r.inverted <= r.sliced for r in rows)


def test_ranking_levels_find_the_planted_passages(spark):
    t = {r.level: r for r in QUERIES["rank_quality"](spark, SF).collect()}
    # Each passage's words stand once in its document; counts favour long documents, which division by length undoes.
    assert t["basic"].found == t["basic"].relevant == 26 and t["freq"].found < t["len_words"].found and t["len_words"].found >= 20
