"""Clusters larger than a block: all links count, whichever blocks they lie in."""

import random

from test_operators import plain_components

from packdex.llm import near_dups


def rows():
    """A chain of texts that drift apart, near copies of one text, and others; more than several blocks of ten."""
    rng, out = random.Random(6), []
    base = [f"w{rng.randrange(10_000)}" for _ in range(120)]
    drift = list(base)
    for k in range(60):
        drift[2 * k % 120] = f"d{k}"
        out.append(" ".join(drift))
    out += [" ".join([*base[:-1], f"end{k}"]) for k in range(40)]
    out += [" ".join(rng.choices(base, k=60)) for _ in range(10)]
    order = list(range(len(out)))
    rng.shuffle(order)
    return [(i, out[k]) for i, k in enumerate(order)]


def test_components_do_not_depend_on_blocks(spark, monkeypatch):
    data = rows()
    docs = spark.createDataFrame(data, "doc_id bigint, text string")
    want = {k: c for k, (_, c) in plain_components(data, 80).items()}
    clusters = spark.createDataFrame([(k, 0) for k, _ in data], "node bigint, component bigint")
    for block in (7, 10, 50, 1000):
        links = [(r.a, r.b) for r in near_dups.confirmed_links(docs, clusters, 80, block=block).collect()]
        label = {k: k for k, _ in data}
        for _ in data:
            for a, b in links:
                label[a] = label[b] = min(label[a], label[b])
        assert label == want, block
