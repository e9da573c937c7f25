"""Slices from whole records, against those from exchanged bits."""

from pyspark.sql import functions as F

from packdex.operators import signature as G
from packdex.operators.layouts import adjacent_pairs
from packdex.operators.records import tokens


def test_slices_of_records_are_those_of_exchanged_bits(spark):
    texts = [(r, t) for r, t in zip((1, 2, 3, 32_768, 32_769, 40_000, 70_000, 70_001), ("a b a b c", "", None, "same same same", "Été x 1a", "one", "a b", "don't a b"))]
    records = spark.createDataFrame(texts, "rec bigint, text string")
    for kind, rows in (("words", tokens(records).select("rec", F.col("term").alias("item")).distinct()), ("pairs", adjacent_pairs(tokens(records)).select("rec", F.concat_ws(" ", "a", "b").alias("item")))):
        items, width = G.record_items(records, kind), G.width_of(rows)
        assert G.width_of_records(items).collect() == width.collect()
        for group in (1, 4):
            got = G.slices_of_records(items, width.first().width, group=group)
            assert sorted(map(tuple, got.collect())) == sorted(map(tuple, G.build_slices(rows, width, group=group).select("slice", "bucket", "bits").collect()))


def test_density_needs_no_index(spark, monkeypatch, tmp_path):
    from packdex.plans import search_queries as Q

    spark.createDataFrame([(k, f"a b c{k} d") for k in range(9)], "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(Q, "index_of", lambda *a, **k: 1 / 0)
    assert {r.of_what: r.n for r in Q.sig_density(spark, str(tmp_path)).collect()} == {"pairs": 9, "words": 9}
