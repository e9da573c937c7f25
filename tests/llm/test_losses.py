"""Inputs that once crashed an operator or lost rows."""

from packdex import _tokenizer_assets
import numpy as np
from pyspark.sql import functions as F

from packdex.llm import bitsliced_topk, byte_bpe, fingerprints, packing, warc

BLANKS = [(1, "a " + " " * 1_000_000 + " b"), (2, "\n" * 700_000), (3, "x" * 300_000 + " " * 600_000 + "y z")]


def test_blank_runs_of_any_length(spark):
    docs = spark.createDataFrame(BLANKS, "doc_id bigint, text string")
    ranks = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    got = {r.doc_id: r for r in byte_bpe.encode(docs, ranks, _tokenizer_assets.PATTERN, with_decoded=True).collect()}
    assert all(bytes(got[k].decoded).decode() == text for k, text in BLANKS)
    enc = byte_bpe.encoding(ranks, _tokenizer_assets.PATTERN)
    short = "a " + " " * 1000 + " b"
    assert byte_bpe.encode_part(enc, short).tolist() == [i for m in byte_bpe._splitter(_tokenizer_assets.PATTERN).finditer(short) for i in enc._encode_single_piece(m.group())]
    back = byte_bpe.decode(byte_bpe.encode(docs, ranks, _tokenizer_assets.PATTERN), ranks, _tokenizer_assets.PATTERN).collect()
    assert {r.doc_id: bytes(r.decoded).decode() for r in back} == dict(BLANKS)
    cut = packing.pieces(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN)
    assert {r.id: r.n for r in cut.groupBy("id").agg((F.sum("length") - 1).alias("n")).collect()} == {k: got[k].n_tokens for k in got}


def test_cuts_of_long_texts_change_no_id():
    enc = byte_bpe.encoding(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    rng = np.random.default_rng(3)
    for _ in range(20):
        text = "".join(rng.choice(list("ab é漢12 '\n\ts.,!😀  "), 3000))
        for size in (1, 7, 64):
            assert byte_bpe.encode_text(enc, text, size).tolist() == enc.encode_ordinary(text)


def test_rows_that_share_an_id_keep_their_payloads(spark, tmp_path):
    rows = [(1, "u", "X"), (5, "u", "X"), (5, "u", "Y"), (5, "u", "Y"), (None, "u", "X"), (7, None, None), (8, "q", "")]
    warc.write_archives(spark.createDataFrame(rows, "page_id bigint, url string, html string"), f"file://{tmp_path}/w")
    got = warc.assemble(warc.read_records(spark, f"file://{tmp_path}/w")).select("warc_type", F.col("capture.payload").cast("string").alias("p"), warc.field(F.col("metadata.fields"), "page-id").alias("id"), warc.field(F.col("metadata.fields"), "refers-to-page-id").alias("to")).collect()
    want = [("response", "X", "1", None), ("revisit", "", "5", "1"), ("response", "Y", "5", None), ("response", "Y", "5", None), ("response", "X", None, None), ("response", "", "7", None), ("revisit", "", "8", "7")]
    assert sorted(map(tuple, got), key=repr) == sorted(want, key=repr)


def test_large_payloads_have_files_of_their_own(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(warc, "FILE_BYTES", 4_000)
    rows = [(k, "u", "x" * (900 if k % 5 == 0 else 9) + str(k)) for k in range(40)]
    warc.write_archives(spark.createDataFrame(rows, "page_id bigint, url string, html string").coalesce(1), f"file://{tmp_path}/w", file_captures=40)
    assert len(list((tmp_path / "w").glob("*.gz"))) == 3
    got = warc.read_records(spark, f"file://{tmp_path}/w").filter("warc_type = 'response'").collect()
    assert sorted(bytes(r.payload).decode() for r in got) == sorted(x for *_, x in rows)


def test_queries_beyond_a_broadcast_are_dealt(spark, monkeypatch):
    v = spark.createDataFrame([(k, [float(k % 13), float(-k % 7), 0.5 * k]) for k in range(300)], "vec_id bigint, embedding array<double>")
    want = bitsliced_topk.top_k(v, v.filter("vec_id % 20 = 0"), k=5, block_rows=40).collect()
    monkeypatch.setattr(bitsliced_topk, "BROADCAST_BYTES", -1)
    assert sorted(bitsliced_topk.top_k(v, v.filter("vec_id % 20 = 0"), k=5, block_rows=40).collect()) == sorted(want)


def test_merged_sketches_are_those_of_the_whole():
    rng = np.random.default_rng(7)
    for _ in range(300):
        parts = ["".join(rng.choice(list("abcdefgh "), rng.integers(0, 12))) for _ in range(3)]
        sets = [fingerprints.shingle_hashes(x) for x in parts]
        every = np.unique(np.concatenate(sets))
        kept = every[every < np.uint64((1 << 64) // fingerprints.SCALE)]
        want = kept if len(kept) else every[:1]
        assert fingerprints.merge(*map(fingerprints.sketch, parts)).tolist() == want.tolist()


def test_sequences_are_near_the_least_possible(spark):
    rng = np.random.default_rng(2)
    rows = [(k, 0, 0, int(n), 0) for k, n in enumerate(np.clip(rng.lognormal(5, 1, 4000), 1, 1024))]
    cut = spark.createDataFrame(rows, "id bigint, piece int, start bigint, length bigint, ids_crc32 bigint").repartition(40)
    got = packing.pack(cut).toPandas()
    least = -(-got.length.sum() // packing.CAPACITY)
    assert len(got) == len(rows) and got.sequence_id.nunique() <= 1.01 * least
    ordered = got.sort_values(["sequence_id", "offset"])
    assert (ordered.groupby("sequence_id").length.cumsum() - ordered.length == ordered.offset).all()
    half = spark.createDataFrame([(k, 0, 0, 600, 0) for k in range(500)], cut.schema).repartition(20)
    assert packing.pack(half).select("sequence_id").distinct().count() == 500
