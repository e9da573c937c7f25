"""Queries drawn from records of fewer distinct words than a query wants, against their DuckDB SQL."""

import duckdb
import pytest

from packdex.operators import search as S
from packdex.plans import catalog
from packdex.plans.query_tree import Near, Not, Pattern, Phrase, Term, parse_query, quoted

CONJUNCTIONS = ("q_and", "q_and_narrowing", "q_and_early_stop", "q_and_cost_stop", "q_and_filtered", "q_and_word_level", "q_and_bitmap", "q_fetch", "q_scan_baseline", "access_counts", "early_stop_accesses")
SLICES = ("sig_word_query", "sig_blocked_query", "sig_hybrid_query", "sig_dominance", "sig_vs_inverted")
TREES = ("q_expression", "q_boolean", "q_not")


@pytest.fixture(scope="module")
def short(spark, tmp_path_factory):
    """All records of so few are drawn: of one to five distinct words each, over and over, some of them operators' names."""
    folder = str(tmp_path_factory.mktemp("short"))
    words = ["same", "other", "OR", "third", "NOT", "AND"]
    rows = [(k, " ".join((words[k % 3 :] + words)[: 1 + k % 5] * 12), "en" if k % 2 else "de", "web") for k in range(15)]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string").coalesce(1).write.parquet(f"{folder}/documents.parquet")
    return folder


@pytest.mark.parametrize("name", CONJUNCTIONS + SLICES + TREES)
def test_same_rows_of_short_queries(spark, short, name):
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{short}/documents.parquet/*.parquet'")
    df = catalog.QUERIES[name](spark, short)
    cols = sorted(df.columns)
    got = sorted((tuple(r) for r in df.select(*cols).collect()), key=repr)
    assert got == sorted(con.execute(f"select {', '.join(cols)} from ({catalog.ORACLES[name]})").fetchall(), key=repr)


def test_a_set_too_large_for_the_driver_leaves_out_short_queries_too(spark, short):
    from packdex.plans.search_queries import Index, and_set

    x = Index(spark, short)
    queries, want = and_set(x), {(r.qid, r.rec) for r in S.conjunction(x.index, and_set(x))[0].collect()}
    x.index.__dict__["pushed"] = 1
    try:
        assert {(r.qid, r.rec) for r in S.conjunction(x.index, queries)[0].collect()} == want
    finally:
        del x.index.__dict__["pushed"]


def test_words_that_begin_like_operators():
    assert parse_query("NOT NOT*") == Not(Pattern("prefix", "NOT")) and parse_query("OR* NEAR/3x").parts == (Pattern("prefix", "OR"), Term("NEAR/3x"))
    assert parse_query(quoted("AND")) == Phrase(("AND",)) and parse_query("a NEAR/3 b") == Near("a", "b", 3) and parse_query("NOT(a)") == Not(Term("a"))
