"""Each operator on nulls, empty texts, repeated and null ids, clashing columns, long texts and empty tables, against plain versions."""

import random
from collections import Counter

import numpy as np
from packdex import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from packdex.llm import bitsliced_topk, byte_bpe, fingerprints, line_dedup, near_dups, packing, quality, queries, token_counts, warc

LONG = " ".join(random.Random(3).choices(["alpha", "beta", "gamma delta", "naïve", "漢字", "x\ny", "12,5"], k=30_000))
ROWS = [(1, "One line\nand another one that is long enough\n"), (None, "a null id"), (None, None), (2, None), (2, ""), (3, "twice"), (3, "twice"), (4, LONG), (5, " \n\t "), (6, "😀 é ß <|endoftext|>")]
RANKS, JSON, WORDS = (_tokenizer_assets.path(x) for x in ("byte_bpe_50k.tiktoken", "byte_bpe_50k.json", "word_bpe_49k.json"))


@pytest.fixture
def docs(spark):
    """With columns named like those that operators add or use inside."""
    clash = "n_lines bigint, kept string, id string, __id string, __text string, text_b string, score string, lang string, __gone string, node string, n_tokens string"
    return spark.createDataFrame([(*r, 7, "k", "i", "j", "t", "b", "s", "en", "g", "n", "m") for r in ROWS], "doc_id bigint, text string, " + clash)


@pytest.fixture
def none(docs):
    return docs.filter("false")


def by_id(pairs):
    return sorted(pairs, key=repr)


def test_byte_bpe(docs, none):
    enc = byte_bpe.encoding(RANKS, _tokenizer_assets.PATTERN)
    got = [(r.doc_id, list(r.ids), bytes(r.decoded)) for r in byte_bpe.encode(docs, RANKS, _tokenizer_assets.PATTERN, with_decoded=True).collect()]
    assert by_id(got) == by_id((k, enc.encode_ordinary(t or ""), (t or "").encode()) for k, t in ROWS)
    assert byte_bpe.encode(none, RANKS, _tokenizer_assets.PATTERN).count() == 0
    assert byte_bpe.decode(docs.select(F.lit(None).cast("array<int>").alias("ids")), RANKS, _tokenizer_assets.PATTERN).filter("decoded is not null").count() == 0


def test_token_counts(docs, none):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(WORDS)
    got = [tuple(r) for r in token_counts.count_tokens(docs, WORDS).collect()]
    assert by_id(got) == by_id((k, len((x or "").encode()), n, n > 2048) for k, x in ROWS for n in [len(t.encode(x or "", add_special_tokens=False).ids)])
    assert token_counts.count_tokens(none, WORDS).count() == 0
    # A file that splits in another way: whole texts are counted.
    u = Tokenizer.from_file(JSON)
    assert token_counts.pre_tokens(JSON).pattern is None and token_counts.pre_tokens(WORDS).pattern is not None
    assert by_id((r.doc_id, r.n_tokens) for r in token_counts.count_tokens(docs, JSON).collect()) == by_id((k, len(u.encode(x or "", add_special_tokens=False).ids)) for k, x in ROWS)


def test_packing_ids_like_the_library(docs, none):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(JSON)
    cut = packing.pieces(docs, JSON, _tokenizer_assets.PATTERN, with_ids=True).collect()
    held = {}
    for r in cut:
        held.setdefault(r.id, []).append(r)
    want = Counter()
    for k, x in ROWS:
        want[k] += len(t.encode(x or "", add_special_tokens=False).ids) + 1
    assert {k: sum(r.length for r in v) for k, v in held.items()} == dict(want)
    long = sorted(held[4], key=lambda r: r.piece)
    assert [i for r in long for i in r.ids] == [*t.encode(LONG, add_special_tokens=False).ids, 2] and all(r.length == 1024 for r in long[1:])
    placed = packing.pack(packing.pieces(docs, JSON, _tokenizer_assets.PATTERN))
    assert placed.count() == len(cut) and packing.pack(packing.pieces(none, JSON, _tokenizer_assets.PATTERN)).count() == 0


def test_quality_like_plain_densities(docs, none):
    rng = np.random.default_rng(1)
    x = np.concatenate([rng.normal(0, 1, (300, 4)), rng.normal(1, 2, (100, 4))])
    y = np.repeat([1, 0], [300, 100])
    m = quality.fit_arrays(x, y)
    z = np.clip((x - x.mean(0)) / x.std(0), -quality.CLIP, quality.CLIP)
    own = [z[y == c] for c in (0, 1)]
    pooled = sum((p - p.mean(0)).T @ (p - p.mean(0)) for p in own) / len(z)
    for c in (0, 1):
        cov = (1 - quality.SHRINKAGE) * np.cov(own[c].T, bias=True) + quality.SHRINKAGE * pooled + quality.RIDGE * np.eye(4)
        d = z - own[c].mean(0)
        want = -0.5 * np.einsum("ij,jk,ik->i", d, np.linalg.inv(cov), d) - 0.5 * np.linalg.slogdet(cov)[1]
        assert np.allclose(m.log_densities(x)[:, c], want)
    got = quality.score(docs, quality.fit(docs, docs.select("doc_id", F.lit(1).alias("quality")))).collect()
    assert len(got) == len(ROWS) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.7) for r in got)
    blank = quality.fit(none, none.select("doc_id", F.lit(1).alias("quality")))
    assert quality.score(none, blank).count() == 0 and quality.accepted(docs, blank, least=0.0).columns == docs.columns


def test_fingerprints_like_plain_neighbours(spark, docs, none):
    named = [(k, t) for k, t in ROWS if k is not None] + [(9, "nine"), (8, "the eighth text")]
    more = spark.createDataFrame(named, "doc_id bigint, text string").repartition(3)
    order = sorted(((k, t or "") for k, t in named), key=lambda r: (-r[0], r[1]))
    want = []
    for i, (k, t) in enumerate(order):
        after = order[(i + 1) % len(order)][1]
        half = len(t) // 2
        other = t[: len(t) - half] + after[:half]
        a, b, c = (fingerprints.sketch(x) for x in (t, other, after))
        jaccard = lambda p, q: len(set(p.tolist()) & set(q.tolist())) / len(set(p.tolist()) | set(q.tolist())) if len(p) or len(q) else 1.0
        want.append((k, len(t), other, fingerprints.to_string(a), fingerprints.to_string(b), jaccard(a, b), jaccard(a, c)))
    assert by_id(map(tuple, fingerprints.compare_with_next(more).collect())) == by_id(want)
    assert fingerprints.compare_with_next(none).count() == 0 and fingerprints.fingerprints(none).count() == 0
    assert fingerprints.compare_with_next(docs).count() == len(ROWS) == fingerprints.fingerprints(docs).count()
    one = spark.createDataFrame([(1, "alone in here")], "doc_id bigint, text string")
    assert fingerprints.compare_with_next(one).first().near_next == 1.0


def test_near_duplicates(docs, none):
    got = near_dups.near_duplicates(docs).collect()
    assert len(got) == len(ROWS) and all(r.kept and r.component_id is None for r in got if r.doc_id is None)
    assert [r.n_shingles for r in got if r.doc_id in (2, 5)] == [0, 0, 0] and {r.component_id for r in got if r.doc_id == 3} == {3}
    left = near_dups.one_of_each(docs)
    assert left.columns == docs.columns and left.count() == len(ROWS) and near_dups.one_of_each(none).count() == 0


def test_lines(docs, none):
    done = line_dedup.dedup_lines(docs)
    assert done.count() == len(ROWS) and done.select("kept", "__id", "__gone", "node").distinct().count() == 1
    got = {(r.doc_id, r.text is None): r for r in done.collect()}
    assert got[(1, False)].n_lines == 3 and got[(1, False)].n_removed == 0 and got[(2, True)].n_lines == 0 and got[(None, False)].text == "a null id"
    assert line_dedup.dedup_lines(none).count() == 0


def test_top_k(spark):
    none = spark.createDataFrame([], "vec_id bigint, embedding array<float>, dims string, n string")
    assert bitsliced_topk.top_k(none, none).count() == 0
    rows = [(1, [1.0, None], "d", "n"), (None, [1.0, 1.0], "d", "n"), (2, [], "d", "n"), (3, [0.5, 0.25], "d", "n"), (3, [0.5, 0.25], "d", "n"), (4, [0.5, 0.25], "d", "n"), (5, [1.0], "d", "n")]
    v = spark.createDataFrame(rows, none.schema)
    got = bitsliced_topk.top_k(v, v.filter("vec_id = 4"), k=3).orderBy("rank").collect()
    assert [(r.query_id, r.vec_id, r.score) for r in got] == [(4, 3, 327680), (4, 3, 327680)]


def test_archives(spark, tmp_path):
    rows = [(1, None, None, "x"), (2, "u\r\nv", "", "x"), (3, "u", "é" * 100_000 + "\r\n\r\nWARC/1.1\r\n", "x")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string, warc_type string")
    warc.write_archives(pages, f"file://{tmp_path}/a")
    records = warc.read_records(spark, f"file://{tmp_path}/a")
    got = warc.assemble(records).select("warc_type", "target_uri", F.col("capture.payload").cast("string").alias("p"), "request", "metadata").collect()
    assert by_id((r.warc_type, r.target_uri, r.p) for r in got) == by_id([("response", None, ""), ("revisit", "u%0D%0Av", ""), ("response", "u", rows[2][2])]) and all(r.request and r.metadata for r in got)
    assert warc.assemble(records.filter("warc_type <> 'request'")).filter("request is null").count() == 3
    warc.write_archives(pages.filter("false"), f"file://{tmp_path}/b")
    assert warc.assemble(warc.read_records(spark, f"file://{tmp_path}/b")).count() == 0


def test_pipeline_stages_on_odd_rows(spark, docs, none):
    wide = docs.select("doc_id", "text", "lang", F.lit("web").alias("source"), F.length("text").cast("bigint").alias("n_chars"), "n_lines", "kept", "__id")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, wide, "/root/testdata/sf0.001")
        assert out.columns == wide.columns and out.count() <= len(ROWS), name
        assert stage(spark, wide.filter("false"), "/root/testdata/sf0.001").count() == 0, name
    assert corpus_pipeline.STAGES[-1][1](spark, wide, "").select("doc_id").distinct().count() == 7


def test_queries_cover_whole_tables(spark):
    sf = "/root/testdata/sf0.001"
    n = spark.read.parquet(f"{sf}/documents.parquet").count()
    for name in ("op1_byte_bpe", "op2_language_id", "op3_quality", "op4_near_dups", "op6_line_dedup", "op9_fingerprints", "op10_token_counts"):
        assert queries.QUERIES[name](spark, sf).count() == n, name
