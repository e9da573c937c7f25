"""Document fingerprints: a threshold-scaled sketch of character shingles.

A sketch keeps every shingle hash below a fixed share of the hash range, however long the text. So sketches of parts
merge by union, and containment can be estimated between documents of very unequal length.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.llm.common import text_slices, window_hashes

#: Code points of a shingle; a shorter text is one shingle.
WIDTH = 6
#: One hash of so many is kept: texts of 60 code points keep some 14.
SCALE = 4


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def shingle_hashes(text: str, width: int = WIDTH) -> np.ndarray:
    cps = code_points(text).astype(np.uint64) + np.uint64(1)
    return window_hashes(cps, min(width, len(cps))) if len(cps) else np.empty(0, np.uint64)


def sketch(text: str | None, width: int = WIDTH, scale: int = SCALE) -> np.ndarray:
    """Sorted hashes below 2**64 / ``scale``; where there are none, the least hash of a text that isn't empty."""
    hashes = shingle_hashes(text or "", width)
    kept = np.unique(hashes[hashes < np.uint64((1 << 64) // scale)])
    return kept if len(kept) or not len(hashes) else hashes.min(keepdims=True)


def to_string(hashes: np.ndarray) -> str:
    return hashes.astype(">u8").tobytes().hex()


def from_string(text: str) -> np.ndarray:
    return np.frombuffer(bytes.fromhex(text), ">u8").astype(np.uint64)


def merge(*sketches: np.ndarray, scale: int = SCALE) -> np.ndarray:
    """The sketch of what several sketches cover together, as if their shingles had been in one text.

    A hash above the threshold stands for a text that has none below: it stays only if no sketch has one, and then the least.
    """
    whole = np.unique(np.concatenate(sketches)) if sketches else np.empty(0, np.uint64)
    kept = whole[whole < np.uint64((1 << 64) // scale)]
    return kept if len(kept) else whole[:1]


def common(a: np.ndarray, b: np.ndarray) -> int:
    return len(np.intersect1d(a, b, assume_unique=True))


def containment(a: np.ndarray, b: np.ndarray) -> float:
    """The estimated share of ``a``'s shingles that ``b`` has; 1 if ``a`` is empty."""
    return common(a, b) / len(a) if len(a) else 1.0


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """The estimated share of shingles of either that both have; 1 for two empty texts."""
    both = common(a, b)
    return both / (len(a) + len(b) - both) if len(a) or len(b) else 1.0


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, scale: int = SCALE) -> DataFrame:
    """(id, n_hashes, fingerprint): of each whole text; a null text counts as empty, which has an empty fingerprint."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_slices(batches, "__text", 1 << 20):
            got = [sketch(x, width, scale) for x in part.column("__text").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("__id"), pa.array([len(x) for x in got], pa.int64()), pa.array([to_string(x) for x in got])], ["__id", "n_hashes", "fingerprint"])

    return docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).mapInArrow(run, f"__id {id_type}, n_hashes bigint, fingerprint string").withColumnRenamed("__id", id_col)


def edited(text: str, following: str) -> str:
    """``text`` whose last half, rounded down, is replaced by as many first code points of ``following``, or all."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def compare_with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, scale: int = SCALE) -> DataFrame:
    """Each document with the next one in falling order of id, and after the last the first.

    (id, n_chars, edited_text, fingerprint, edited_fingerprint, near_edited, near_next); ``edited_text`` ends like the
    next document. Null texts count as empty. Rows that share an id follow each other in order of their texts; rows
    with a null id come last. A table of one row has itself as next; an empty one gives no rows.

    Texts are dealt once, by ranges of ids between sampled bounds; the head of each range is sent to the range
    before it as well, so that no task needs to see more than its own range.
    """
    spark = docs.sparkSession
    id_type = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("__id"), F.coalesce(F.col(text_col), F.lit("")).alias("__text"))
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    shares = [k / parts for k in range(1, parts)]
    known = rows.filter("__id is not null")
    bounds = sorted({*(known.select(F.percentile_approx("__id", F.array(*map(F.lit, shares)), 10_000)).first()[0] or [])}, reverse=True) if shares else []
    # Ranges by falling id: range 0 holds the ids above the first bound.
    of = F.lit(len(bounds))
    if bounds:
        of = F.when(F.col("__id").isNull(), F.lit(len(bounds))).otherwise(F.lit(len(bounds)) - F.size(F.filter(F.array(*map(F.lit, bounds)), lambda b: F.col("__id") > b)))
    placed = rows.withColumn("__range", of)
    # The ids alone tell the head of each range.
    heads = {r[0]: r[1] for r in rows.select("__id").withColumn("__range", of).groupBy("__range").agg(F.max("__id")).collect()}
    full = sorted(heads)
    if not full:
        return spark.createDataFrame([], f"{id_col} {id_type}, n_chars bigint, edited_text string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    before = {r: full[k - 1] for k, r in enumerate(full)}
    head_ids = [heads[r] for r in full if heads[r] is not None]
    to_range = F.create_map(*[x for r in full for x in (F.lit(r), F.lit(before[r]))])
    is_head = F.col("__id").isin(head_ids) if head_ids else F.lit(False)
    if any(v is None for v in heads.values()):  # a range of null ids only
        is_head = is_head | F.col("__id").isNull()
    twice = F.when(is_head, F.array(F.struct(F.col("__range").alias("to"), F.lit(False).alias("guest")), F.struct(to_range[F.col("__range")].alias("to"), F.lit(True).alias("guest")))).otherwise(F.array(F.struct(F.col("__range").alias("to"), F.lit(False).alias("guest"))))
    dealt = placed.withColumn("__at", F.explode(twice)).select("__id", "__text", F.col("__at.to").alias("__to"), F.col("__at.guest").alias("__guest"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple | None = None  # the row that waits for its next: range, id, text, sketch
        left = None  # a range whose first guest has come

        def row(now: tuple, text: str, hashes: np.ndarray) -> tuple:
            _, own_id, own, own_hashes = now
            other = edited(own, text)
            changed = sketch(other, width, scale)
            return own_id, len(own), other, to_string(own_hashes), to_string(changed), likeness(own_hashes, changed), likeness(own_hashes, hashes)

        for part in text_slices(batches, "__text", 1 << 20):
            out = []
            for now_id, text, to, guest in zip(*(part.column(c).to_pylist() for c in ("__id", "__text", "__to", "__guest"))):
                if guest and (left == to or held is None):
                    continue
                hashes = sketch(text, width, scale)
                if held is not None:
                    out.append(row(held, text, hashes))
                held = None if guest else (to, now_id, text, hashes)
                left = to if guest else None
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], names)
        if held is not None:
            raise RuntimeError("a range came without the head of the next")

    names = ["__id", "n_chars", "edited_text", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    types = [docs.select(id_col).limit(0).toArrow().schema.field(0).type, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
    schema = f"__id {id_type}, n_chars bigint, edited_text string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    dealt = dealt.repartition(parts, "__to").sortWithinPartitions("__to", "__guest", F.col("__id").desc_nulls_last(), "__text")
    return dealt.mapInArrow(run, schema).withColumnRenamed("__id", id_col)
