"""Ranking at four levels of what is stored: words, counts, lengths in words and lengths in weights.

Weights are whole micro-units, so that sums are exact in any order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from packdex.functions.codes import div

LEVELS = ("basic", "freq", "len_words", "len_weights")


def weights(vocab: DataFrame, n_records: DataFrame) -> DataFrame:
    """(term, w): the rarer a word, the heavier; ``n_records`` is one row with n."""
    w = F.round(F.ln(1 + F.col("n").cast("double") / F.col("f_t")) * 1_000_000).cast("bigint")
    return vocab.select("term", "f_t").crossJoin(F.broadcast(n_records)).select("term", w.alias("w"))


def record_weights(postings: DataFrame, vocab: DataFrame, n_records: DataFrame) -> DataFrame:
    """(rec, weight): lengths as sums of the weights of a record's words."""
    w = weights(vocab, n_records)
    return postings.join(w, "term").groupBy("rec").agg(F.sum(F.col("f") * F.col("w")).alias("weight"))


def scores(postings: DataFrame, queries: DataFrame, vocab: DataFrame, n_records: DataFrame, lengths: DataFrame, level: str) -> DataFrame:
    """(qid, rec, score) of all records with a word of the query, (qid, term) in ``queries``.

    ``postings`` may be those of the queries' words alone; ``lengths`` is (rec, n_words), or at level 'len_weights' (rec,
    weight), which is made once for a collection.
    """
    w = weights(vocab, n_records)
    known = queries.select("qid", "term").distinct().join(w, "term")
    value = F.col("w") if level == "basic" else F.col("f") * F.col("w")
    found = postings.select("term", "rec", "f").join(known, "term").groupBy("qid", "rec").agg(F.sum(value).alias("score"))
    if level == "len_words":
        found = found.join(lengths, "rec").withColumn("score", div("score", "n_words"))
    if level == "len_weights":
        found = found.join(lengths, "rec").withColumn("score", div(F.col("score") * 1_000_000, "weight"))
    return found.select("qid", "rec", "score")


def best(found: DataFrame, k: int = 10) -> DataFrame:
    """(qid, rank, rec, score): each query's ``k`` best records, ties to the smaller number."""
    place = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("score"), "rec"))
    return found.withColumn("rank", place).filter(F.col("rank") <= k).select("qid", "rank", "rec", "score")


def quality(ranked: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: queries with relevant records, relevant records, those among the ranked, and the sum of 1000 / first rank."""
    hits = ranked.join(truth, ["qid", "rec"]).groupBy("qid").agg(F.count("*").alias("found"), F.min("rank").alias("first"))
    per_query = truth.groupBy("qid").agg(F.count("*").alias("relevant")).join(hits, "qid", "left")
    first = F.coalesce(div(F.lit(1000), F.col("first")), F.lit(0))
    return per_query.agg(F.count("*").alias("n_queries"), F.sum("relevant").alias("relevant"), F.sum(F.coalesce("found", F.lit(0))).alias("found"), F.sum(first).alias("rr_milli"))
