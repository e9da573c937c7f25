"""Bit-sliced signatures of words and of pairs of neighbouring words.

A slice is a vector with a bit for each record, held in buckets of 32,768 records as binary columns: slices are built by an
aggregate, AND-ed bucket by bucket, and only what is left becomes record numbers again. No more than the slices that a
query asks for are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from packdex.functions.codes import div
from packdex.operators.records import words
from packdex.operators.search import asked

#: Records of a bucket, and bytes of its vector: what Spark's bitmap functions hold.
BUCKET = 32_768
#: Slices whose bits are set at once, and vectors that a task holds of a bucket before it hands them on.
AT_ONCE, HELD = 256, 16_384


def hash_bit(text: Column, k: int, width: Column) -> Column:
    """The ``k``-th slice (from 0) of a string: eight hexadecimal digits of its MD5, modulo the width."""
    return F.pmod(F.conv(F.substring(F.md5(text.cast("binary")), 8 * k + 1, 8), 16, 10).cast("bigint"), width)


def width_of(items: DataFrame, multiple: int = 8) -> DataFrame:
    """One row (width, n): slices for (rec, item), ``multiple`` times the mean number of items of a record."""
    n = F.count_distinct("rec")
    return items.agg(F.greatest(div(F.count("*") * multiple, n), F.lit(1).cast("bigint")).alias("width"), n.alias("n"))


def set_bits(items: DataFrame, width: DataFrame, bits: int = 2, group: int = 1) -> DataFrame:
    """(slice, rec): the bits set by (rec, item), some of them repeatedly. With ``group``, one bit stands for so many records."""
    at = F.explode(F.array(*(hash_bit(F.col("item"), k, F.col("width")) for k in range(bits)))).alias("slice")
    rec = F.col("rec") if group == 1 else (div(F.col("rec") - 1, F.lit(group)) + 1).alias("rec")
    return items.crossJoin(F.broadcast(width)).select(at, rec)


def build_slices(items: DataFrame, width: DataFrame, bits: int = 2, group: int = 1) -> DataFrame:
    """(slice, bucket, bits): the vectors; a bucket of a slice without a set bit is left out."""
    at = [F.call_function("bitmap_bucket_number", "rec").alias("bucket"), F.call_function("bitmap_bit_position", "rec").alias("bit")]
    return set_bits(items, width, bits, group).select("slice", *at).groupBy("slice", "bucket").agg(F.call_function("bitmap_construct_agg", "bit").alias("bits"))


def record_items(records: DataFrame, kind: str) -> DataFrame:
    """(rec, items): the distinct 'words' of each record, or its distinct 'pairs' of neighbouring words; records without any are left out."""
    w = records.select("rec", words(F.col("text")).alias("w"))
    if kind == "pairs":
        after = F.slice("w", 2, F.size("w") - 1)
        w = w.filter(F.size("w") > 1).withColumn("w", F.zip_with(F.slice("w", 1, F.size("w") - 1), after, lambda a, b: F.concat_ws(" ", a, b)))
    return w.filter(F.size("w") > 0).select("rec", F.array_distinct("w").alias("items"))


def width_of_records(items: DataFrame, multiple: int = 8) -> DataFrame:
    """The same row as ``width_of``, from (rec, items) with a row for each record."""
    return items.agg(F.greatest(div(F.sum(F.size("items").cast("bigint")) * multiple, F.count("*")), F.lit(1).cast("bigint")).alias("width"), F.count("*").alias("n"))


def slices_of_records(items: DataFrame, width: int, bits: int = 2, group: int = 1) -> DataFrame:
    """The same vectors as ``build_slices``, from (rec, items): each task sets the bits of its records, and only vectors are exchanged.

    Records that stand in order of their numbers give a vector for each slice, bucket and task.
    """

    def numbers(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        """The record, from 0, and the slice of each bit."""
        held = batch.column("items")
        coded = held.flatten().dictionary_encode()
        digests = b"".join(hashlib.md5(x.encode()).digest()[: 4 * bits] for x in coded.dictionary.to_pylist())
        own = np.frombuffer(digests, ">u4").astype(np.int64).reshape(-1, bits) % width
        recs = (batch.column("rec").to_numpy() - 1) // group
        sizes = np.diff(held.offsets.to_numpy())
        return np.repeat(recs, sizes * bits), own[coded.indices.to_numpy()].ravel()

    def vectors(bucket: int, held: dict[int, np.ndarray]) -> Iterator[pa.RecordBatch]:
        names = list(held)
        for k in range(0, len(names), AT_ONCE):
            part = names[k : k + AT_ONCE]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), pa.array([bucket] * len(part), pa.int64()), pa.array([held[s].tobytes() for s in part], pa.binary())], ["slice", "bucket", "bits"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = 0, {}
        for batch in batches:
            if not batch.num_rows:
                continue
            rec, slices = numbers(batch)
            order = np.lexsort((slices, rec // BUCKET))
            rec, slices = rec[order], slices[order]
            for bucket in np.unique(rec // BUCKET).tolist():
                if bucket + 1 != now or len(held) > HELD:
                    yield from vectors(now, held)
                    now, held = bucket + 1, {}
                a, b = np.searchsorted(rec // BUCKET, [bucket, bucket + 1])
                names, row = np.unique(slices[a:b], return_inverse=True)
                at = rec[a:b] % BUCKET
                for k in range(0, len(names), AT_ONCE):
                    part = names[k : k + AT_ONCE]
                    c, d = np.searchsorted(row, [k, k + len(part)])
                    plane = np.zeros((len(part), BUCKET), bool)
                    plane[row[c:d] - k, at[c:d]] = True
                    for s, packed in zip(part.tolist(), np.packbits(plane, axis=1, bitorder="little")):
                        held[s] = held[s] | packed if s in held else packed.copy()
        yield from vectors(now, held)

    set_ = items.mapInArrow(run, "slice bigint, bucket bigint, bits binary")
    return set_.groupBy("slice", "bucket").agg(F.call_function("bitmap_or_agg", "bits").alias("bits"))


def count(slices: DataFrame) -> DataFrame:
    """(slice, n_set): bits set in each slice."""
    return slices.groupBy("slice").agg(F.sum(F.call_function("bitmap_count", "bits")).cast("bigint").alias("n_set"))


def wanted_slices(asked_items: DataFrame, width: DataFrame, bits: int = 2, most: int | None = None) -> DataFrame:
    """(qid, slice): slices of all items of a query, (qid, item); with ``most``, the first so many by number only."""
    at = F.explode(F.array(*(hash_bit(F.col("item"), k, F.col("width")) for k in range(bits)))).alias("slice")
    every = asked_items.crossJoin(F.broadcast(width)).select("qid", at).distinct()
    if most is None:
        return every
    own = every.groupBy("qid").agg(F.slice(F.sort_array(F.collect_list("slice")), 1, most).alias("s"))
    return own.select("qid", F.explode("s").alias("slice"))


def meet(slices: DataFrame, wanted: DataFrame) -> DataFrame:
    """(qid, bucket, bits): the AND of the slices of each query, of buckets that all of them have."""
    sizes = wanted.groupBy("qid").agg(F.count("*").alias("n"))
    met = slices.join(asked(wanted), "slice").groupBy("qid", "bucket").agg(F.count("*").alias("m"), F.call_function("bitmap_and_agg", "bits").alias("bits"))
    return met.join(asked(sizes), "qid").filter("m = n").select("qid", "bucket", "bits").filter(F.call_function("bitmap_count", "bits") > 0)


def records_of(vectors: DataFrame, *keys: str) -> DataFrame:
    """(*keys, rec): the records whose bits are set. Bytes without a bit are skipped."""
    hexed = F.hex("bits")
    rows = vectors.select(*keys, "bucket", F.posexplode(F.split(F.regexp_replace(hexed, "(..)", "$1 "), " ")).alias("byte", "h")).filter("h not in ('', '00')")
    value = F.conv("h", 16, 10).cast("int")
    bit = rows.withColumn("v", value).withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(7)))).filter("(shiftright(v, b) & 1) = 1")
    return bit.select(*keys, ((F.col("bucket") - 1) * BUCKET + F.col("byte") * 8 + F.col("b") + 1).cast("bigint").alias("rec"))


def candidates(slices: DataFrame, asked_items: DataFrame, width: DataFrame, bits: int = 2, most: int | None = None, group: int = 1) -> DataFrame:
    """(qid, rec): records with all bits of a query's items, or of the first ``most`` of its slices.

    Of blocked slices, all records of a block are candidates; some of the last block may lie beyond the collection.
    """
    found = records_of(meet(slices, wanted_slices(asked_items, width, bits, most)), "qid")
    if group == 1:
        return found
    return found.select("qid", F.explode(F.sequence((F.col("rec") - 1) * group + 1, F.col("rec") * group)).alias("rec"))


def density(slices: DataFrame, width: DataFrame) -> DataFrame:
    """One row: slices, records, bits set, and their share in hundredths of a per cent."""
    return count(slices).agg(F.coalesce(F.sum("n_set"), F.lit(0)).alias("bits_set")).crossJoin(width).select("width", "n", "bits_set", div(F.col("bits_set") * 10000, F.col("width") * F.col("n")).alias("fill_x100"))


def row_signatures(items: DataFrame, width: DataFrame, bits: int = 2) -> DataFrame:
    """(rec, slices): the untransposed form, each record's set bits in order."""
    return set_bits(items, width, bits).groupBy("rec").agg(F.sort_array(F.collect_set("slice")).alias("slices"))


def common_vectors(postings: DataFrame, vocab: DataFrame, least: int) -> DataFrame:
    """(term, bucket, bits): entries of words in ``least`` records or more, as bit vectors."""
    common = vocab.filter(F.col("f_t") >= least).select("term")
    at = [F.call_function("bitmap_bucket_number", "rec").alias("bucket"), F.call_function("bitmap_bit_position", "rec").alias("bit")]
    return postings.join(asked(common), "term", "left_semi").select("term", *at).groupBy("term", "bucket").agg(F.call_function("bitmap_construct_agg", "bit").alias("bits"))


def hybrid_candidates(vectors: DataFrame, slices: DataFrame, queries: DataFrame, vocab: DataFrame, least: int, width: DataFrame, bits: int = 2) -> DataFrame:
    """(qid, rec): common words (in ``least`` records or more) by their own vectors, the others by their slices."""
    known = queries.select("qid", "term").distinct().join(vocab.select("term", "f_t"), "term", "left").withColumn("common", F.coalesce(F.col("f_t") >= least, F.lit(False)))
    rare = wanted_slices(known.filter("not common").select("qid", F.col("term").alias("item")), width, bits).withColumn("key", F.col("slice").cast("string")).select("qid", "key")
    own = known.filter("common").select("qid", F.concat(F.lit("w:"), "term").alias("key"))
    held = slices.select(F.col("slice").cast("string").alias("key"), "bucket", "bits").union(vectors.select(F.concat(F.lit("w:"), "term"), "bucket", "bits"))
    return records_of(meet(held.withColumnRenamed("key", "slice"), rare.union(own).withColumnRenamed("key", "slice")), "qid")


def expected_fill(pairs: Column, width: Column, bits: int = 2) -> Column:
    """The share of set bits to expect when each of ``pairs`` items of a record sets ``bits`` of ``width``."""
    return 1 - F.exp(-F.lit(float(bits)) * pairs.cast("double") / width)


def true_share_after(share: Column, fill: Column, bits: int = 2) -> Column:
    """The share of true matches among what ``bits`` slices of that fill leave, when it was ``share`` before."""
    return share / (share + (1 - share) * F.pow(fill, F.lit(float(bits))))
