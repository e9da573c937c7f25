"""Records of a text collection with dense ordinals, and their words.

Ordinals come from two prefix sums, within ranges of ids and over the ranges' totals, so that no task sees all rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from packdex.sources.tables import read

#: A word: a maximal run of letters and digits, case kept. A fixed value.
WORD = r"[\p{L}\p{N}]+"
#: Ids of a range of the two-level prefix sum.
RANGE = 1 << 14

KINDS = {"R-DOC": None, "R-P40": 40, "R-P88": 88, "R-CONV": None, "R-BENCH": None, "R-PAGE": None}


@dataclass(frozen=True)
class Collection:
    name: str
    records: DataFrame  # rec, src_id, sub_id, text, n_bytes
    tokens: DataFrame  # rec, pos, term


def prefix_sum(df: DataFrame, key: str, value: str, to: str, rows: int = RANGE, levels: int = 2) -> DataFrame:
    """``df`` with the sum of ``value`` over all smaller keys. Keys are distinct integers, dense enough for ranges of ``rows``.

    The ranges' totals are summed in the same way, and only those of ranges of ranges by one task: 700 rows for 10^11 keys.
    """
    at, total, prior, inner = (f"__{x}{levels}" for x in ("range", "total", "prior", "inner"))
    ranged = df.withColumn(at, F.floor(F.col(key) / rows))
    totals = ranged.groupBy(at).agg(F.sum(value).alias(total))
    if levels > 1:
        before = prefix_sum(totals, at, total, prior, rows, levels - 1).select(at, prior)
    else:
        before = totals.select(at, F.coalesce(F.sum(total).over(Window.orderBy(at).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias(prior))
    within = Window.partitionBy(at).orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    return ranged.withColumn(inner, F.coalesce(F.sum(value).over(within), F.lit(0))).join(before, at).withColumn(to, (F.col(inner) + F.col(prior)).cast("bigint")).drop(at, inner, prior)


def stripped(html):
    """Html without script and style blocks and without tags, each replaced by a blank."""
    return F.regexp_replace(F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " "), r"<[^>]*>", " ")


def source_texts(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(src_id, sub_id, text) of a collection before its texts are cut."""
    if kind == "R-CONV":
        return read(spark, sf_dir, "conversations", "conv_id", "turn", "text").select(F.col("conv_id").alias("src_id"), F.col("turn").cast("int").alias("sub_id"), "text")
    table, key, text = {"R-BENCH": ("benchmark", "item_id", F.col("text")), "R-PAGE": ("pages", "page_id", stripped(F.col("html")))}.get(kind, ("documents", "doc_id", F.col("text")))
    return read(spark, sf_dir, table).select(F.col(key).alias("src_id"), F.lit(0).alias("sub_id"), text.alias("text"))


def words(text):
    return F.regexp_extract_all(text, F.lit(WORD), F.lit(0))


def pieces(texts: DataFrame, width: int) -> DataFrame:
    """(src_id, sub_id, words): each text's words cut every ``width``; a text without words has no piece."""
    w = texts.select("src_id", words(F.col("text")).alias("all")).filter(F.size("all") > 0)
    last = F.floor((F.size("all") - 1) / width).cast("int")
    return w.withColumn("sub_id", F.explode(F.sequence(F.lit(0), last))).select("src_id", "sub_id", F.slice("all", F.col("sub_id") * width + 1, width).alias("words"))


def ordinals(rows: DataFrame) -> DataFrame:
    """``rows`` with ``rec``, dense from 1 in order of (src_id, sub_id)."""
    starts = prefix_sum(rows.groupBy("src_id").agg(F.count("*").alias("n")), "src_id", "n", "__start").select("src_id", "__start")
    place = F.row_number().over(Window.partitionBy("src_id").orderBy("sub_id"))
    return rows.withColumn("__place", place).join(starts, "src_id").withColumn("rec", F.col("__start") + F.col("__place")).drop("__start", "__place")


def records_from(spark: SparkSession, sf_dir: str, kind: str, width: int | None = None) -> DataFrame:
    """Records of a collection. Null texts keep their ordinal and give no words."""
    texts = source_texts(spark, sf_dir, kind)
    width = width or KINDS.get(kind)
    if width:
        texts = pieces(texts, width).select("src_id", "sub_id", F.array_join("words", " ").alias("text"))
    return ordinals(texts).select("rec", "src_id", F.col("sub_id").cast("int").alias("sub_id"), "text", F.coalesce(F.octet_length("text"), F.lit(0)).cast("bigint").alias("n_bytes"))


def tokens(records: DataFrame, case: str = "keep", stop: DataFrame | None = None) -> DataFrame:
    """(rec, pos, term): words with positions from 1; folded to lower case, or without the terms of ``stop``, on demand."""
    found = records.select("rec", F.posexplode(words(F.col("text"))).alias("pos", "term")).withColumn("pos", F.col("pos") + 1)
    if case == "fold":
        found = found.withColumn("term", F.lower("term"))
    return found if stop is None else found.join(stop.select("term"), "term", "left_anti").select("rec", "pos", "term")


def collection(spark: SparkSession, sf_dir: str, kind: str) -> Collection:
    records = records_from(spark, sf_dir, kind)
    return Collection(kind, records, tokens(records))


def text_bytes(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """One row: UTF-8 bytes of the texts that the collection indexes, before they are cut."""
    return source_texts(spark, sf_dir, kind).agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).cast("bigint").alias("n_bytes"))


def record_order(records: DataFrame, extra: DataFrame, how: str) -> DataFrame:
    """(rec, new_rec): records numbered anew, 'natural', 'clustered' by the columns of ``extra``, or 'random' by a hash."""
    cols = [c for c in extra.columns if c != "src_id"]
    rows = records.select("rec", "src_id").join(extra, "src_id")
    order = {"natural": [F.col("src_id")], "clustered": [*map(F.col, cols), F.col("src_id")], "random": [F.md5(F.col("src_id").cast("string"))]}[how]
    # Groups of equal leading values, and of a range of ids within them, are numbered apart, after the groups before them.
    lead = {"natural": lambda: F.lpad(F.floor(F.col("src_id") / RANGE).cast("string"), 12, "0"), "clustered": lambda: F.concat_ws("\u0001", *cols, F.lpad(F.floor(F.col("src_id") / RANGE).cast("string"), 12, "0")), "random": lambda: F.substring(order[0], 1, 4)}[how]()
    grouped = rows.withColumn("__lead", lead)
    counts = grouped.groupBy("__lead").agg(F.count("*").alias("__n"))
    before = counts.select("__lead", F.coalesce(F.sum("__n").over(Window.orderBy("__lead").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    place = F.row_number().over(Window.partitionBy("__lead").orderBy(*order))
    return grouped.withColumn("__place", place).join(before, "__lead").select("rec", (F.col("__before") + F.col("__place")).cast("bigint").alias("new_rec"))
