"""Registered queries against their DuckDB SQL on the smallest tables."""

import duckdb
import pytest

from packdex.plans import catalog

SF = "/root/testdata/sf0.001"
NAMES = ("gap_transform", "code_table", "code_golomb", "entry_bitstring", "size_scaled_median", "size_layouts", "invert_freq", "invert_position", "q_and", "q_and_early_stop", "q_and_bitmap", "q_phrase", "q_phrase_word_level", "q_phrase_signature", "q_near_ordered", "rank_len_words", "sig_vs_inverted", "param_drift", "q_and_narrowing", "q_and_cost_stop", "early_stop_accesses", "segment_skip", "q_boolean", "q_expression", "q_not", "q_stem", "q_and_word_level", "q_phrase_suppressed", "q_near", "sig_hybrid_query", "sig_blocked_query", "sig_dominance", "sig_spectrum", "sig_fill_by_length", "pair_true_share", "codec_roundtrip", "payload_bits", "vocab_front_coded", "vocab_budget", "change_equals_rebuild", "compaction", "stream_ingest", "block_pack", "stream_session", "join_asof", "join_range", "win_frames", "agg_cube", "format_roundtrip_csv", "source_index_table", "udtf_decode")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents benchmark conversations pages".split():
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_same_rows(spark, duck, name):
    df = catalog.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(r) for r in df.select(*cols).collect()), key=repr)
    want = duck.execute(f"select {', '.join(cols)} from ({catalog.ORACLES[name]})").fetchall()
    assert got == sorted(want, key=repr)


def test_every_conjunction_agrees(spark):
    rows = [sorted(map(tuple, catalog.QUERIES[q](spark, SF).collect())) for q in ("q_and", "q_and_early_stop", "q_scan_baseline", "sig_word_query")]
    assert rows[0] and all(r == rows[0] for r in rows)


def test_no_true_match_is_lost_to_slices(spark):
    row = catalog.QUERIES["sig_survival"](spark, SF).first()
    assert row.lost == 0 and row.true_matches <= row.kept <= row.candidates
