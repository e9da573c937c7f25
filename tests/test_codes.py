"""Worked examples of the codes, and the query parser."""

import pytest
from pyspark.sql import functions as F

from packdex.functions import codes as C
from packdex.functions.selector import canonical_codes, code_lengths
from packdex.plans.query_tree import And, Near, Not, Or, Pattern, Phrase, Term, parse_query


def test_gamma_and_delta(spark):
    rows = spark.range(1, 9).select(C.str_gamma("id").alias("g"), C.str_delta("id").alias("d")).collect()
    assert [r.g for r in rows] == ["1", "010", "011", "00100", "00101", "00110", "00111", "0001000"]
    assert [r.d for r in rows] == ["1", "0100", "0101", "01100", "01101", "01110", "01111", "00100000"]


def test_vector(spark):
    want = {1: "1000", 7: "1110", 8: "11110", 9: "11111", 10: "010000", 14: "010100", 15: "0101010", 36: "0111111"}
    got = spark.range(1, 118).select("id", C.str_vector("id", [9, 27, 81]).alias("s"), C.bits_vector("id", [9, 27, 81]).alias("n")).collect()
    assert {r.id: r.s for r in got if r.id in want} == want
    assert all(len(r.s) == r.n for r in got) and len({r.s for r in got}) == len(got)


def test_scale_of_one_is_gamma(spark):
    assert spark.range(1, 2000).filter(C.bits_scaled("id", F.lit(1).cast("bigint")) != C.bits_gamma("id")).isEmpty()


def test_selector_codes_are_prefix_free():
    codes = canonical_codes(code_lengths({0: 50, 1: 20, 2: 20, 3: 5, 4: 1}))
    words = sorted(codes.values())
    assert not any(b.startswith(a) for a, b in zip(words, words[1:]))
    assert sum(2.0 ** -len(w) for w in words) == 1


def test_parser():
    assert parse_query('a AND (b OR NOT "c d") e*') == And((Term("a"), Or((Term("b"), Not(Phrase(("c", "d"))))), Pattern("prefix", "e")))
    assert parse_query("a NEAR/5 b") == Near("a", "b", 5)
    for broken in ("(a", "a OR", "", ") a"):
        with pytest.raises(ValueError):
            parse_query(broken)
