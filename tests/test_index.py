"""The stored index: payloads, round trips, pruning, searches, updates, blocks and streams."""

import itertools
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from packdex.functions import payloads as P
from packdex.functions.selector import canonical_codes, code_lengths, fit_selector
from packdex.operators import blocks as B
from packdex.operators import entries as E
from packdex.operators import search as S
from packdex.operators.capabilities import able
from packdex.operators.records import tokens
from packdex.plans import catalog, registry
from packdex.plans.query_tree import parse_query
from packdex.sources.index_store import index_of, open_index, write_index
from packdex.sources.live_index import LiveIndex
from packdex.streaming import ingest

SF = "/root/testdata/sf0.001"
EDGE = [(1, ""), (2, "... !"), (3, "one"), (4, "same " * 1000), (5, "Été été ÉTÉ a1 1a 11"), (6, "don't well-known"), (7, None), (8, "one two one two one"), (9, "end"), (10, "two end")]


@pytest.mark.parametrize("code", ["unary", "gamma", "delta", "scaled", "golomb"])
@settings(max_examples=40, deadline=None)
@given(st.data())
def test_payloads_come_back(code, data):
    top = 80 if code == "unary" else 1 << 30
    lists = data.draw(st.lists(st.lists(st.integers(1, top), max_size=30), min_size=1, max_size=8))
    x, sizes = np.array([v for one in lists for v in one], np.int64), [len(one) for one in lists]
    least = max(1, int(x.max()) // 64 if len(x) else 1)
    param = np.array([data.draw(st.integers(least, least * 4)) for _ in lists]) if code in ("scaled", "golomb") else None
    found, nbits = P.pack(x, sizes, code, param)
    assert P.unpack(found, sizes, code, param).tolist() == x.tolist()
    assert [len(p) for p in found] == [(n + 7) // 8 for n in nbits.tolist()]


def test_payload_of_the_worked_list():
    found, nbits = P.pack(np.array([4, 1, 4, 2, 1, 5]), [6], "gamma")
    assert nbits[0] == 5 + 1 + 5 + 3 + 1 + 5 and "".join(format(b, "08b") for b in found[0])[:20] == "00100" + "1" + "00100" + "010" + "1" + "00101"


def test_code_needs():
    assert [s.name for s in P.SPECS.values() if s.one_pass] == ["unary", "gamma", "delta"]
    assert P.SPECS["scaled"].needs_entry_stats and P.SPECS["selector"].needs_collection_stats


@pytest.mark.parametrize("how", [{}, {"code": "gamma", "pos_code": "golomb"}, {"code": "delta", "shift": 3}, {"code": "golomb"}, {"code": "selector", "shift": 62}], ids=str)
def test_index_of_odd_records(spark, tmp_path, how):
    records = spark.createDataFrame(EDGE, "rec bigint, text string")
    x = write_index(records, f"file://{tmp_path}/x", **how)
    want = sorted((r.term, r.rec, r.f, r.positions) for r in tokens(records).groupBy("term", "rec").agg(F.count("*").alias("f"), F.sort_array(F.collect_list("pos")).alias("positions")).collect())
    again = open_index(spark, f"file://{tmp_path}/x")
    assert sorted((r.term, r.rec, r.f, r.positions) for r in again.decoded(again.entries, positions=True).collect()) == want
    assert again.n_records == 10 and again.n_words == sum(f for _, _, f, _ in want) and x.code == again.code
    assert {r.term for r in again.postings_of(spark.createDataFrame([("one",), ("absent",)], "term string")).collect()} == {"one"}


def test_empty_index(spark, tmp_path):
    x = write_index(spark.createDataFrame([], "rec bigint, text string"), f"file://{tmp_path}/x")
    assert x.postings.count() == 0 and S.conjunction(x, spark.createDataFrame([(1, 1, "a")], "qid int, i int, term string"))[0].count() == 0


def test_selector_bits_like_brute_force(spark):
    from packdex.plans.size_queries import gaps_of

    gaps = gaps_of(spark, SF, "R-CONV")
    values = [r.gap for r in gaps.select("gap").collect()]
    counts = {}
    for v in values:
        counts[v.bit_length() - 1] = counts.get(v.bit_length() - 1, 0) + 1
    lengths = code_lengths(counts)
    row = [r for r in catalog.QUERIES["size_selector_huffman"](spark, SF).collect() if r.coll == "R-CONV"][0]
    assert row.nbits == sum(lengths[v.bit_length() - 1] + v.bit_length() - 1 for v in values)
    total, entropy = len(values), -sum(n * np.log2(n / len(values)) for n in counts.values())
    assert entropy <= row.selector_bits < entropy + total
    # No prefix code of the same symbols is shorter: all lengths of up to four symbols are tried.
    small = dict(sorted(counts.items())[:4])
    best = min(sum(n * k for n, k in zip(small.values(), ks)) for ks in itertools.product(range(1, 4), repeat=len(small)) if sum(2.0**-k for k in ks) <= 1)
    assert sum(small[s] * n for s, n in code_lengths(small).items()) == best
    codes = canonical_codes(lengths)
    assert fit_selector(gaps) == codes
    found, nbits = P.pack(np.array(values), [total], "selector", selector=codes)
    assert nbits[0] == row.nbits and P.unpack(found, [total], "selector", selector=codes).tolist() == values


def test_files_and_columns_are_pruned(spark):
    x = index_of(spark, SF, "R-P88")
    term = x.vocab.orderBy(F.col("f_t").desc(), "term").first().term
    words = spark.createDataFrame([(term,)], "term string")
    assert len(x.entries_of(words).inputFiles()) < len(x.entries.inputFiles())
    plan = x.postings_of(words, freq=False)._jdf.queryExecution().executedPlan().toString()
    assert "In(term" in plan or "EqualTo(term" in plan
    read = plan[plan.index("ReadSchema") :]
    assert "p_rec" in read and "p_pos" not in read and "p_freq" not in read


def test_one_pass_and_narrowing_agree_and_stops_are_counted(spark):
    from packdex.plans.search_queries import Index, and_set

    x = Index(spark, SF, shift=6)
    queries = and_set(x)
    answers = [sorted(map(tuple, S.conjunction(x.index, queries, **how)[0].collect())) for how in ({}, {"one_pass": -1}, {"one_pass": -1, "order": "falling"}, {"threshold": 5}, {"cost": True}, {"cost": True, "per_record": 2})]
    assert answers[0] and all(a == answers[0] for a in answers)
    log = {r.qid: r for r in S.conjunction(x.index, queries, threshold=5)[1].collect()}
    assert any(r.stopped for r in log.values()) and all(r.candidates <= 5 for r in log.values() if r.stopped)
    odd = spark.createDataFrame([(1, 1, "absent"), (1, 2, queries.first().term)], "qid int, i int, term string")
    found, log = S.conjunction(x.index, odd, one_pass=-1)
    assert found.count() == 0 and log.count() == 0


def test_trees_like_plain_sets(spark):
    records = [(k, " ".join(random.Random(k).choices(["ab", "abc", "b", "c", "d", "running", "runs"], k=8))) for k in range(1, 60)]
    x = write_index(spark.createDataFrame(records, "rec bigint, text string"), __import__("packdex.sources.storage", fromlist=["x"]).fresh_path(spark, "t"), suppress=1)
    has = lambda w: {k for k, t in records if w in t.split()}
    near = lambda a, b, k: {r for r, t in records if any(abs(i - j) < k and i != j for i, u in enumerate(t.split()) for j, v in enumerate(t.split()) if u == a and v == b)}
    every = {k for k, _ in records}
    cases = {1: ("ab AND b", has("ab") & has("b")), 2: ("ab OR (c AND NOT d)", has("ab") | (has("c") - has("d"))), 3: ("NOT ab", every - has("ab")), 4: ("ab*", has("ab") | has("abc")), 5: ('"b c"', {k for k, t in records if " b c " in f" {t} "}), 6: ("b NEAR/3 d", near("b", "d", 3)), 7: ("absent OR NOT (b c)", every - (has("b") & has("c"))), 8: ("absent", set())}
    got = {}
    for r in S.evaluate(x, {q: parse_query(e) for q, (e, _) in cases.items()}).collect():
        got.setdefault(r.qid, []).append(r.rec)
    for q, (e, want) in cases.items():
        assert sorted(got.get(q, [])) == sorted(want), e
    assert x.suppressed and S.matching_terms(x.vocab, spark.createDataFrame([(1, "stem", "running")], "qid int, kind string, arg string")).count() == 1


def test_blocks_keep_their_bounds():
    rng = random.Random(1)
    for tolerance, last in ((0.0, True), (0.02, True), (0.1, False)):
        store, size = B.BlockStore(512, tolerance, last), {}
        for _ in range(5000):
            term = f"w{int(rng.paretovariate(0.5)) % 400}"
            size[term] = 0 if rng.random() < 0.05 else size.get(term, 0) + rng.randrange(1, 12)
            store.update(term, size[term])
        used = {}
        for term, (block, n) in store.at.items():
            assert n == size[term] + B.DIRECTORY and (block < 0) == (n > 512)
            if block >= 0:
                used[block] = used.get(block, 0) + n
        assert set(store.at) == {t for t, n in size.items() if n}
        assert all(store.free[b] == 512 - n for b, n in used.items()) and min(store.free) >= 0
        listed = {b for _, b in store.listed}
        assert listed == {b for b, f in enumerate(store.free) if f > tolerance * 512 and b != store.last}


def test_blocks_are_well_used(spark):
    rows = [r for r in catalog.QUERIES["block_utilisation"](spark, SF).collect() if r.tolerance == 0.02 and r.buffer_last]
    assert rows and all(r.accesses_milli <= 2000 for r in rows) and max(r.use_x100 for r in rows) >= 8500


def test_capabilities():
    assert "word slices" not in able(ranking=True) and "pair slices" in able(sequence=True) and able(exact=True, sequence=True) == ["entries with positions", "word-level entries"]


def test_live_index_versions(spark, tmp_path):
    live = LiveIndex(spark, f"file://{tmp_path}/live")
    live.apply(spark.createDataFrame([(1, "a b"), (2, "b c")], "rec bigint, text string"), batch_id=0)
    live.apply(spark.createDataFrame([(3, "a b d")], "rec bigint, text string"), spark.createDataFrame([(1,)], "rec bigint"), batch_id=1)
    again = LiveIndex.open(spark, live.path)
    again.apply(spark.createDataFrame([(9, "z")], "rec bigint, text string"), batch_id=1)
    want = [("a", 1, 1), ("b", 2, 2), ("c", 1, 1), ("d", 1, 1)]
    assert sorted(map(tuple, again.vocab().collect())) == want and again.next_rec == 4
    before = sorted(map(tuple, again.postings().collect()))
    with pytest.raises(ValueError):
        again.apply(deleted=spark.createDataFrame([(2,)], "rec bigint"), code="selector")
    again.compact()
    last = LiveIndex.open(spark, live.path)
    assert len(last.parts) == 1 and not last.gone and sorted(map(tuple, last.postings().collect())) == before and sorted(map(tuple, last.vocab().collect())) == want


def test_late_events_are_left_out(spark, tmp_path):
    path = f"{tmp_path}/in"
    for k, stamps in enumerate((["2024-01-01 00:05:00", "2024-01-01 03:00:00"], ["2024-01-01 03:05:00"], ["2024-01-01 00:10:00", "2024-01-01 06:00:00"], ["2024-01-01 09:00:00"])):
        spark.createDataFrame([(s, "x") for s in stamps], "s string, event_type string").select(F.col("s").cast("timestamp").alias("ts"), "event_type").coalesce(1).write.mode("append").parquet(f"{path}/{k}")
    flat = f"{tmp_path}/flat"
    import pathlib
    import shutil
    import time

    pathlib.Path(flat).mkdir()
    schema = spark.read.parquet(f"{path}/0").schema
    for k in range(4):
        for f in pathlib.Path(f"{path}/{k}").glob("*.parquet"):
            shutil.copy(f, f"{flat}/{k}-{f.name}")
        time.sleep(1.1)
    stream = ingest.files_of(spark, flat, schema, 1)
    got = {r.start.strftime("%H"): r.n for r in ingest.collected(ingest.windowed(stream, lambda c: F.window(c, "1 hour")), "late").collect()}
    assert got["00"] == 1 and got["03"] == 2


def test_every_key_is_in_the_registry_once():
    assert len(catalog.QUERIES) >= 180 and set(catalog.ORACLES) <= set(catalog.QUERIES)
    assert sorted(set(catalog.QUERIES) - set(catalog.ORACLES)) == ["block_utilisation", "size_selector_huffman"]
    assert registry.QUERIES is catalog.QUERIES


def test_segments_hold_the_longest_entries(spark):
    df = spark.range(1, 200_001).select(F.lit("hot").alias("term"), F.col("id").alias("rec"), F.lit(1).alias("pos"))
    got = E.encode(E.postings_by_segment(df, shift=14, parts=8), 1 << 14, "delta", "delta", 14)
    assert got.count() == 13 and got.agg(F.max("n_post")).first()[0] == 1 << 14
    assert E.decode(got, shift=14).select("rec").distinct().count() == 200_000


