"""Huffman selector codes: built on the driver from a histogram of at most 64 bucket numbers."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.functions.codes import flog2

SYMBOLS = 64


def code_lengths(counts: dict[int, int]) -> dict[int, int]:
    """Huffman code lengths; ties go by the smallest symbol below a node. A single symbol takes one bit."""
    if len(counts) == 1:
        return dict.fromkeys(counts, 1)
    heap = [(n, s, (s,)) for s, n in counts.items()]
    heapq.heapify(heap)
    lengths = dict.fromkeys(counts, 0)
    while len(heap) > 1:
        (n, s, a), (m, t, b) = heapq.heappop(heap), heapq.heappop(heap)
        for x in a + b:
            lengths[x] += 1
        heapq.heappush(heap, (n + m, min(s, t), a + b))
    return lengths


def canonical_codes(lengths: dict[int, int]) -> dict[int, str]:
    """Code words in order of (length, symbol)."""
    codes, value, last = {}, 0, 0
    for length, symbol in sorted((n, s) for s, n in lengths.items()):
        value <<= length - last
        codes[symbol] = format(value, f"0{length}b")
        value, last = value + 1, length
    return codes


def selector_histogram(gaps: DataFrame, gap: str = "gap", *by: str) -> DataFrame:
    """Counts of the bucket (from 0) of doubling size that each gap falls in."""
    return gaps.groupBy(*by, flog2(gap).cast("bigint").alias("symbol")).agg(F.count("*").alias("n"))


def fit_selector(gaps: DataFrame, gap: str = "gap", largest: int | None = None) -> dict[int, str]:
    """Code words of all buckets. With ``largest``, buckets up to that value which a sample lacks count as seen once."""
    counts = {r.symbol: r.n for r in selector_histogram(gaps, gap).collect()}  # 64 rows at most
    if largest:
        counts = {s: 1 for s in range(largest.bit_length())} | counts
    return canonical_codes(code_lengths(counts)) if counts else {}
