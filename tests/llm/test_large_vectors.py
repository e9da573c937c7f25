"""Vectors with components beyond what sums of 64 bits hold, against plain integers."""

from fractions import Fraction
from math import floor

from packdex.llm import bitsliced_topk


def test_large_components_are_ranked_exactly(spark):
    rows = [(k, [float(k % 7) - 3, 0.25 * k]) for k in range(20)]
    rows += [(100, [1.0, -2.0]), (200, [20000.0, 1.0]), (300, [1e12, -5.5]), (400, [-1e300, 1e-3]), (500, [1e300, 1e-3]), (600, [1.5e308, 2.0]), (700, [20000.0, 1.0])]
    q = {k: [floor(1024 * Fraction(a)) for a in x] for k, x in rows}
    v = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = bitsliced_topk.top_k(v, v.filter("vec_id % 100 = 0"), k=9).orderBy("query_id", "rank").collect()
    want = []
    for a in sorted(k for k in q if k % 100 == 0):
        best = sorted((-sum(x * y for x, y in zip(q[a], q[b])), b) for b in q if b != a)[:9]
        want += [(a, rank, b, -s if -(1 << 63) <= -s < 1 << 63 else None) for rank, (s, b) in enumerate(best, 1)]
    assert [tuple(r) for r in got] == want
