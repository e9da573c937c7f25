"""Sizes of index layouts, from exact code lengths, without writing a payload."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from packdex.functions import codes as C
from packdex.operators.invert import WHOLE, invert, invert_words, posting_gaps, record_lengths, split_gaps, to_gaps, vocabulary


def total(name: str, bits: Column) -> Column:
    return F.coalesce(F.sum(bits), F.lit(0)).cast("bigint").alias(name)


def gaps_of(tokens: DataFrame, shift: int = WHOLE) -> DataFrame:
    return posting_gaps(invert(tokens, "freq"), shift)


def medians(gaps: DataFrame, by: list[str], gap: str = "gap") -> DataFrame:
    """The lower median of each group's gaps."""
    return gaps.groupBy(*by).agg(F.expr(f"percentile_disc(0.5) within group (order by {gap})").cast("bigint").alias("median"), F.count("*").alias("n"))


def scaled_bits(gaps: DataFrame, size: DataFrame, by: list[str], gap: str = "gap") -> DataFrame:
    """One row: bits of gaps under the vector scaled by each entry's median, and of the sent parameters.

    ``size`` is one row with ``n``, the count of places that gaps run over. What decoder and coder use is the scale
    got back from the quotient that is sent.
    """
    m = medians(gaps, by, gap).drop("n").crossJoin(F.broadcast(size)).withColumn("b", C.quantise_b("n", "median")).withColumn("q", C.scale_quotient("n", "median"))
    body = gaps.join(m.select(*by, "b"), by).agg(total("body", C.bits_scaled(gap, "b")))
    return body.crossJoin(m.agg(total("parameters", C.bits_gamma("q"))))


def position_gaps(tokens: DataFrame) -> DataFrame:
    return to_gaps(tokens, ["term", "rec"], "pos")


def position_bits(tokens: DataFrame, cap: bool = False, gaps: DataFrame | None = None, postings: DataFrame | None = None) -> dict[str, DataFrame]:
    """One row each: bits of in-record positions by delta, and by global and local geometric models with what they store."""
    gaps = position_gaps(tokens) if gaps is None else gaps
    postings = invert(tokens, "freq") if postings is None else postings
    lengths = record_lengths(tokens)
    words = lengths.agg(F.sum("n_words").alias("w"), F.max("n_words").alias("longest"))
    counts = postings.groupBy("term").agg(F.sum("f").cast("bigint").alias("cf"))
    scale = C.golomb_b("cf", "w")
    if cap:
        # A rare word's chance is taken as one place in the longest record, at least.
        scale = C.golomb_b(F.greatest(F.col("cf") * F.col("longest"), F.col("w")), F.col("w") * F.col("longest"))
    scaled = counts.crossJoin(F.broadcast(words)).select("term", "cf", scale.alias("b"))
    whole = gaps.join(scaled, "term").agg(total("body", C.bits_golomb("gap", "b"))).crossJoin(counts.agg(total("stored", C.bits_gamma("cf"))))
    own = postings.join(lengths, "rec").select("term", "rec", C.golomb_b("f", "n_words").alias("b"))
    local = gaps.join(own, ["term", "rec"]).agg(total("body", C.bits_golomb("gap", "b"))).crossJoin(lengths.agg(total("stored", C.bits_gamma("n_words"))))
    delta = gaps.agg(total("body", C.bits_delta("gap"))).withColumn("stored", F.lit(0).cast("bigint"))
    return {"delta": delta, "global": whole, "local": local}


def word_level_bits(tokens: DataFrame) -> DataFrame:
    gaps = split_gaps(invert_words(tokens), ["term"], "gpos")
    return scaled_bits(gaps, tokens.agg(F.count("*").alias("n")), ["term"])


def adjacent_pairs(tokens: DataFrame) -> DataFrame:
    """(rec, a, b): distinct pairs of neighbouring words of a record."""
    follow = F.lead("term").over(Window.partitionBy("rec").orderBy("pos"))
    return tokens.select("rec", F.col("term").alias("a"), follow.alias("b")).filter("b is not null").distinct()


def layout_bits(tokens: DataFrame, n_records: DataFrame, gaps: DataFrame | None = None, places: DataFrame | None = None, word_gaps: DataFrame | None = None) -> DataFrame:
    """(layout, nbits) of the five layouts, of which those with frequencies and positions build on the first."""
    gaps = gaps_of(tokens) if gaps is None else gaps
    ids = scaled_bits(gaps, n_records, ["term", "seg"]).select((F.col("body") + F.col("parameters")).alias("ids"))
    freq = gaps.agg(total("freq", C.bits_gamma("f")))
    pos = position_bits(tokens, gaps=places, postings=gaps)["global"].select((F.col("body") + F.col("stored")).alias("pos"))
    word = (word_level_bits(tokens) if word_gaps is None else scaled_bits(word_gaps, tokens.agg(F.count("*").alias("n")), ["term"])).select((F.col("body") + F.col("parameters")).alias("word"))
    pairs = adjacent_pairs(tokens).agg((8 * F.count("*")).alias("pairs"))
    row = ids.crossJoin(freq).crossJoin(pos).crossJoin(word).crossJoin(pairs)
    return row.select(F.expr("stack(5, 'record', ids, 'frequency', ids + freq, 'position', ids + freq + pos, 'word_level', word, 'pair_signature', ids + freq + pairs) as (layout, nbits)"))


def percent(nbits: str = "nbits", n_bytes: str = "n_bytes") -> Column:
    """Size in hundredths of a per cent of the text, rounded down: whole numbers compare exactly."""
    return C.div(F.col(nbits) * 10000, F.col(n_bytes) * 8)


def size_percent(nbits: int, n_bytes: int) -> float:
    return round(100 * nbits / 8 / n_bytes, 2)


__all__ = ["adjacent_pairs", "gaps_of", "layout_bits", "medians", "percent", "position_bits", "position_gaps", "scaled_bits", "size_percent", "total", "vocabulary", "word_level_bits"]
