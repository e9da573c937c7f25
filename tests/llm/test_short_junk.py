"""Short junk is rejected by the quality classifier, and short good texts stay."""

import zlib

import numpy as np
import pyarrow.parquet as pq

import corpus_pipeline
from packdex.llm import quality

SF = "/root/testdata/sf0.1"


def test_short_junk_goes():
    known = pq.read_table(f"{SF}/labels.parquet", columns=["doc_id", "quality"]).to_pydict()
    label = {i: q for i, q in zip(known["doc_id"], known["quality"]) if q in (0, 1)}
    docs = pq.read_table(f"{SF}/documents.parquet", columns=["doc_id", "text"]).to_pydict()
    rows = [(i, x) for i, x in zip(docs["doc_id"], docs["text"]) if i in label]
    x, y = quality.statistics([t for _, t in rows]), np.array([label[i] for i, _ in rows])
    back = np.array([zlib.crc32(str(i).encode()) % 4 == 2 for i, _ in rows])
    order = np.lexsort(x[~back].T)
    model = quality.with_discount(x[~back][order], y[~back][order])
    good = model.scores(x) >= corpus_pipeline.LEAST_QUALITY
    short = back & (np.expm1(x[:, 0]) < 29.5)
    assert corpus_pipeline.LEAST_QUALITY == quality.THRESHOLD
    assert good[back & (y == 1)].mean() >= 0.99 and good[short & (y == 1)].mean() >= 0.95
    assert (~good)[short & (y == 0)].sum() >= 5 and (short & (y == 0)).sum() == 7


def test_no_discount_without_both_labels():
    x = quality.statistics(["a few words", "some more words here"])
    assert quality.with_discount(x, np.array([1, 1])).full_words == quality.FULL_WORDS[0]
