"""Crowded regions of the LSH forest lose no similar pair."""

import numpy as np
import pytest

from packdex.llm import near_dups


@pytest.mark.parametrize("shared", [4, 6, 8])
def test_far_neighbours_in_a_crowded_region_are_linked(spark, shared):
    rng, n, trees = np.random.default_rng(shared), 400, 2
    orders = rng.integers(0, 1 << 32, (n, trees, 8), dtype=np.uint32)
    orders[:, :, :shared] = 7
    sketch = rng.integers(0, 256, (n, 8), dtype=np.uint8)
    twins = {(k, n - 1 - k) for k in range(20, 60)}
    for a, b in twins:
        sketch[b] = sketch[a]
    rows = [(k, 100, [x.astype(">u4").tobytes() for x in orders[k]], sketch[k].tobytes()) for k in range(n)]
    df = spark.createDataFrame(rows, "id bigint, n_shingles bigint, orders array<binary>, sketch binary")
    links = {(r.b, r.a) for r in near_dups.candidate_links(df, 85, trees).collect()}
    assert twins <= links
