"""Operators against plain versions, on small fixtures with nulls, empty texts, ties and clashing names."""

import re

from packdex import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from packdex.llm import bitsliced_topk, byte_bpe, line_dedup, near_dups, packing, quality, queries, token_counts

SF = "/root/testdata/sf0.001"
TEXTS = [(1, "One two three four five six seven"), (2, "one TWO three four five six seven"), (3, None), (4, ""), (5, "  \n\t"), (6, "short text"), (7, "short text"), (8, "a b c d e f g h " * 500), (9, "naïve café 😀 <|endoftext|> ok")]


@pytest.fixture
def docs(spark):
    return spark.createDataFrame(TEXTS, "doc_id bigint, text string")


def test_byte_bpe_like_the_library(docs):
    import base64

    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb"))}
    enc = tiktoken.Encoding("t", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = byte_bpe.encode(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, with_decoded=True).collect()
    for r in got:
        text = dict(TEXTS)[r.doc_id] or ""
        assert list(r.ids) == enc.encode_ordinary(text) and bytes(r.decoded) == text.encode()
    assert len(got) == len(TEXTS)


def test_token_counts_like_the_library(docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got = {r.doc_id: r.n_tokens for r in token_counts.count_tokens(docs, _tokenizer_assets.path("word_bpe_49k.json")).collect()}
    assert got == {k: len(t.encode(x or "", add_special_tokens=False).ids) for k, x in TEXTS}


def plain_components(rows, percent):
    sets = {}
    for k, text in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
        sets[k] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    label = {k: k for k in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                both = len(sets[a] & sets[b])
                if both and 100 * both >= percent * len(sets[a] | sets[b]):
                    label[a] = label[b] = min(label[a], label[b])
    return {k: (len(sets[k]), label[k]) for k in sets}


def test_near_duplicates_like_all_pairs(spark, docs):
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in near_dups.near_duplicates(docs, 85).collect()} == plain_components(TEXTS, 85)
    more = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in queries.op4_near_dups(spark, SF).collect()}
    assert got == plain_components(more, 85)


def test_one_of_each_keeps_columns(docs):
    wide = docs.withColumn("kept", F.lit("x")).withColumn("id", F.col("doc_id") * 2)
    left = near_dups.one_of_each(wide)
    assert left.columns == wide.columns and sorted(r.doc_id for r in left.collect()) == [1, 3, 4, 5, 6, 8, 9]


def test_packing_is_gapless_and_whole(docs):
    cut = packing.pieces(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN)
    rows = packing.pack(cut).collect()
    assert sum(r.length for r in rows) == cut.agg(F.sum("length")).first()[0]
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for held in bins.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= packing.CAPACITY


def test_lines_keep_their_first_occurrence(spark):
    line = "The quick brown fox jumps over the lazy dog near the river bank today"
    rows = [(1, f"{line}\nother words of the first one, quite long as well"), (2, f"{line}!\nsomething else that only the second text has to say"), (3, None), (4, "")]
    got = {r.doc_id: (r.text, r.n_removed) for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got[1] == (rows[0][1], 0) and got[2] == ("something else that only the second text has to say", 1)
    assert got[3] == (None, 0) and got[4] == ("", 0)


def test_top_k_with_ties_and_bad_vectors(spark):
    rows = [(0, [0.5, 0.5]), (1, [0.5, 0.5]), (2, [0.5, 0.5]), (3, [-1.0, 0.25]), (4, None), (5, [float("nan"), 1.0]), (100, [1.0, 0.0])]
    v = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    got = bitsliced_topk.top_k(v, v.filter("vec_id % 100 = 0"), k=2).orderBy("query_id", "rank").collect()
    assert [(r.query_id, r.rank, r.vec_id) for r in got] == [(0, 1, 1), (0, 2, 2), (100, 1, 0), (100, 2, 1)]


def test_quality_on_rows_kept_back(spark):
    got = queries.op3_quality(spark, SF).join(spark.read.parquet(f"{SF}/labels.parquet"), "doc_id").filter("held_out").collect()
    assert sum(r.predicted == r.quality for r in got) >= 0.9 * len(got)
    assert quality.statistics([None, ""]).any() == False  # noqa: E712


def test_empty_tables(spark):
    none = spark.createDataFrame([], "doc_id bigint, text string")
    assert near_dups.near_duplicates(none).count() == 0
    assert line_dedup.dedup_lines(none).count() == 0
    assert packing.pack(packing.pieces(none, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN)).count() == 0
