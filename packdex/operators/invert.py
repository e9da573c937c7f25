"""Inversion: tokens to postings at several levels, the vocabulary, and gaps."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from packdex.operators.records import prefix_sum

#: Bits of a number within the parts that a long list of one word is dealt in, when its gaps are taken or summed.
SPLIT = 20
#: Bits of a record number within a segment that hold all records of any collection: one segment.
WHOLE = 62


def segment_of(rec: str = "rec", shift: int = WHOLE):
    return F.shiftright(F.col(rec) - 1, shift).cast("int")


def invert(tokens: DataFrame, level: str = "freq") -> DataFrame:
    """Postings: (term, rec) at level 'record', with f at 'freq', with sorted positions at 'position'.

    A record's words stand in one task, so that partial aggregates meet all of a (term, rec) before the one exchange;
    position lists are no longer than a record.
    """
    if level == "record":
        return tokens.select("term", "rec").distinct()
    count = F.count("*").cast("int").alias("f")
    if level == "freq":
        return tokens.groupBy("term", "rec").agg(count)
    return tokens.groupBy("term", "rec").agg(count, F.sort_array(F.collect_list("pos")).alias("positions"))


def record_lengths(tokens: DataFrame) -> DataFrame:
    """(rec, n_words) of the records that have words."""
    return tokens.groupBy("rec").agg(F.count("*").alias("n_words"))


def cumulative_lengths(lengths: DataFrame) -> DataFrame:
    """(rec, start_gpos, end_gpos): places of a record's words in the sequence of all words, from 1."""
    out = prefix_sum(lengths, "rec", "n_words", "__before")
    return out.select("rec", (F.col("__before") + 1).alias("start_gpos"), (F.col("__before") + F.col("n_words")).alias("end_gpos"))


def invert_words(tokens: DataFrame) -> DataFrame:
    """(term, gpos): the word-level form, places in the sequence of all words."""
    starts = cumulative_lengths(record_lengths(tokens))
    return tokens.join(starts, "rec").select("term", (F.col("start_gpos") + F.col("pos") - 1).alias("gpos"))


def to_gaps(rows: DataFrame, part: list[str], order: str, to: str = "gap", base=0) -> DataFrame:
    """Differences of successive values, the first from ``base``."""
    before = F.lag(order).over(Window.partitionBy(*part).orderBy(order))
    return rows.withColumn(to, (F.col(order) - F.coalesce(before, F.lit(base) if isinstance(base, int) else base)).cast("bigint"))


def split_gaps(rows: DataFrame, part: list[str], order: str, to: str = "gap", shift: int = SPLIT) -> DataFrame:
    """Differences of successive values of each ``part``, the first from 0, where a part may hold a large share of all rows.

    Values are whole numbers from 1. They are dealt by their high bits; only the largest value of each piece goes on to the
    next piece of its part, so that no task sees a whole hot part.
    """
    placed = rows.withColumn("__piece", F.shiftright(F.col(order).cast("bigint") - 1, shift))
    keys = [*part, "__piece"]
    ends = placed.groupBy(*keys).agg(F.max(order).alias("__end"))
    carry = ends.select(*keys, F.lag("__end").over(Window.partitionBy(*part).orderBy("__piece")).alias("__carry")).filter("__carry is not null")
    before = F.lag(order).over(Window.partitionBy(*keys).orderBy(order))
    met = placed.withColumn("__before", before).join(carry, keys, "left")
    return met.withColumn(to, (F.col(order) - F.coalesce("__before", "__carry", F.lit(0))).cast("bigint")).select(*rows.columns, to)


def from_gaps(rows: DataFrame, part: list[str], order: str, gap: str = "gap", to: str = "value", shift: int = SPLIT) -> DataFrame:
    """Running sums that undo the gaps; ``order`` numbers each part's gaps from 1, and they are summed in two levels."""
    placed = rows.withColumn("__piece", F.shiftright(F.col(order).cast("bigint") - 1, shift))
    keys = [*part, "__piece"]
    sums = placed.groupBy(*keys).agg(F.sum(gap).alias("__sum"))
    carry = sums.select(*keys, (F.sum("__sum").over(Window.partitionBy(*part).orderBy("__piece")) - F.col("__sum")).alias("__carry")).filter("__carry > 0")
    inner = F.sum(gap).over(Window.partitionBy(*keys).orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
    met = placed.withColumn("__inner", inner).join(carry, keys, "left")
    return met.withColumn(to, (F.col("__inner") + F.coalesce("__carry", F.lit(0))).cast("bigint")).select(*rows.columns, to)


def posting_gaps(postings: DataFrame, shift: int = WHOLE) -> DataFrame:
    """Postings with ``seg`` and ``gap``; a segment's first gap counts from its base, so that segments stand alone.

    With one segment for all, long lists are dealt in pieces all the same.
    """
    rows = postings.withColumn("seg", segment_of("rec", shift))
    if shift > SPLIT:
        return split_gaps(rows, ["term", "seg"], "rec")
    return to_gaps(rows, ["term", "seg"], "rec", base=F.shiftleft(F.col("seg").cast("bigint"), shift))


def vocabulary(postings: DataFrame) -> DataFrame:
    """(term, f_t, cf): records and occurrences of each term, from postings with f."""
    return postings.groupBy("term").agg(F.count("*").alias("f_t"), F.sum("f").cast("bigint").alias("cf"))


def invert_in_batches(tokens: DataFrame, batch_records: int) -> DataFrame:
    """(batch, term, rec, f): each run of ``batch_records`` records inverted by itself; the union of batches is the whole.

    No order over all postings is made: a batch is a group of its own and as large as its records.
    """
    batch = F.floor((F.col("rec") - 1) / batch_records).cast("bigint").alias("batch")
    return tokens.groupBy(batch, "term", "rec").agg(F.count("*").cast("int").alias("f"))


def invert_sorted(tokens: DataFrame) -> DataFrame:
    """The comparator: all (term, rec, pos) sorted over the whole collection, and met as they come."""
    return tokens.orderBy("term", "rec", "pos").groupBy("term", "rec").agg(F.count("*").cast("int").alias("f"))
