"""Exact top-k search by inner product over a bit-sliced index.

Vectors are quantised to integers. The index holds, for each block of rows, each attribute as bit slices: bitmaps of
the rows that have a bit of the attribute set. For a query, each slice is added at the places of the bits of the
query's weight, by full adders on whole bitmaps; a negative weight takes the complement. The sum is again a list of
slices. Rows are selected from its most significant slice downward, until as many as are wanted are certain; rows that
tie at the boundary are settled by their ids. Vectors with components too large for sums of 64 bits are kept apart as they
are, and their products summed as integers of any size.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from packdex.llm.common import stored

SCALE = 1024
#: Rows of a block of the index, and queries of a group.
BLOCK_ROWS = 16_384
GROUP_QUERIES = 64
#: Sums must fit 64 bits: the largest absolute quantised component of a vector that is sliced.
LARGEST = 1 << 24
#: Bytes of the order of a sum beyond 64 bits; products of the largest doubles have under 2**2100.
ORDER_BYTES = 300
#: Bytes of all queries' groups up to which they are broadcast.
BROADCAST_BYTES = 32 << 20
#: Rows that are summed at once as integers of any size.
EXACT_ROWS = 1024

_INDEX = "dims int, n int, large boolean, ids binary, lows binary, widths binary, slices binary"
_GROUPS = "dims int, n int, large boolean, query_ids binary, weights binary"


def _vectors(batches: Iterator[pa.RecordBatch], scale: int) -> Iterator[tuple[tuple[int, bool], np.ndarray, np.ndarray]]:
    """((dims, large), ids, vectors) of the rows that take part: quantised, or as they are if a component is beyond ``LARGEST``."""
    for batch in batches:
        lists, ids = batch.column("__vector"), batch.column("__id").to_numpy(zero_copy_only=False)
        sizes = np.nan_to_num(np.asarray(lists.value_lengths().to_numpy(zero_copy_only=False), float)).astype(np.int64)
        flat = np.asarray(lists.flatten().to_numpy(zero_copy_only=False), np.float64)
        starts = np.cumsum(sizes) - sizes
        for d in np.unique(sizes[sizes > 0]).tolist():
            rows = np.flatnonzero(sizes == d)
            x = flat[starts[rows, None] + np.arange(d)]
            good = np.isfinite(x).all(axis=1)
            own, x = ids[rows[good]].astype(np.int64), x[good]
            with np.errstate(over="ignore"):
                q = np.floor(scale * x)
            large = (np.abs(q) > LARGEST).any(axis=1)
            yield (d, False), own[~large], q[~large].astype(np.int64)
            yield (d, True), own[large], x[large]


def quantised(x: np.ndarray, scale: int) -> np.ndarray:
    """floor(scale * x) of doubles, as integers of any size."""
    with np.errstate(over="ignore"):
        q = np.floor(scale * x)
    return np.array([int(a) if np.isfinite(a) else int(b) * scale for a, b in zip(q.ravel(), x.ravel())], object).reshape(x.shape)


def unsliced(lows: np.ndarray, widths: np.ndarray, slices: np.ndarray, n: int) -> np.ndarray:
    """The integers that ``sliced`` was given, (n, columns)."""
    bits = np.unpackbits(np.ascontiguousarray(slices).view(np.uint8), axis=1, bitorder="little")[:, :n].astype(np.int64)
    out, at = np.repeat(lows[None, :], n, axis=0), 0
    for d, width in enumerate(widths.tolist()):
        for b in range(width):
            out[:, d] += bits[at] << b
            at += 1
    return out


def exact_top(x: np.ndarray, weights: np.ndarray, ids: np.ndarray, query: int, k: int) -> list[tuple[int, int]]:
    """(row, sum) of the ``k`` largest inner products, ties to smaller ids, without rows of the query's own id."""
    sums = [v for a in range(0, len(x), EXACT_ROWS) for v in (x[a : a + EXACT_ROWS].astype(object) * weights).sum(axis=1)]
    rows = sorted(np.flatnonzero(ids != query).tolist(), key=lambda r: (-sums[r], ids[r]))[:k]
    return [(r, int(sums[r])) for r in rows]


def _ranked(total: int) -> tuple[int, bytes | None, int | None]:
    """(side, order, score): of a sum beyond 64 bits, its side and its order on that side instead of a score."""
    if -(1 << 63) <= total < 1 << 63:
        return 0, None, total
    return (1 if total > 0 else -1), (total + (1 << (8 * ORDER_BYTES - 1))).to_bytes(ORDER_BYTES, "big"), None


def _gathered(batches: Iterator[pa.RecordBatch], scale: int, most: int) -> Iterator[tuple[tuple[int, bool], np.ndarray, np.ndarray]]:
    held: dict[tuple[int, bool], list] = {}
    for d, ids, x in _vectors(batches, scale):
        held.setdefault(d, []).append((ids, x))
        while sum(len(i) for i, _ in held[d]) >= most:
            ids, x = (np.concatenate(c) for c in zip(*held[d]))
            yield d, ids[:most], x[:most]
            held[d] = [(ids[most:], x[most:])]
    for d, parts in held.items():
        ids, x = (np.concatenate(c) for c in zip(*parts))
        if len(ids):
            yield d, ids, x


def sliced(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Least value and number of bits of each column of integers, and the slices, column by column from the lowest bit."""
    lows = x.min(axis=0)
    widths = np.array([int(v).bit_length() for v in x.max(axis=0) - lows], np.int64)
    up = (x - lows).T
    bits = np.zeros((int(widths.sum()), -(-len(x) // 64) * 64), np.uint8)
    at = 0
    for row, width in zip(up, widths.tolist()):
        for b in range(width):
            bits[at, : len(x)] = (row >> b) & 1
            at += 1
    return lows, widths, np.packbits(bits, axis=1, bitorder="little").view("<u8").reshape(len(bits), bits.shape[1] // 64)


def build_index(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = SCALE, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """Blocks of bit slices of all vectors that take part; rows of a block are in order of ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (d, large), ids, x in _gathered(batches, scale, block_rows):
            order = np.argsort(ids, kind="stable")
            none = np.zeros(d, np.int64)
            lows, widths, slices = (none, none, x[order].astype("<f8")) if large else sliced(x[order])
            yield pa.RecordBatch.from_arrays([pa.array([d], pa.int32()), pa.array([len(ids)], pa.int32()), pa.array([large]), *(pa.array([v.astype("<i8").tobytes()]) for v in (ids[order], lows, widths)), pa.array([slices.tobytes()])], ["dims", "n", "large", "ids", "lows", "widths", "slices"])

    rows = vectors.select(F.col(id_col).cast("bigint").alias("__id"), F.col(vector_col).alias("__vector")).filter("__id is not null and __vector is not null")
    return rows.mapInArrow(run, _INDEX)


def query_groups(queries: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = SCALE, group: int = GROUP_QUERIES) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (d, large), ids, x in _gathered(batches, scale, group):
            yield pa.RecordBatch.from_arrays([pa.array([d], pa.int32()), pa.array([len(ids)], pa.int32()), pa.array([large]), pa.array([ids.astype("<i8").tobytes()]), pa.array([x.astype("<f8" if large else "<i8").tobytes()])], ["dims", "n", "large", "query_ids", "weights"])

    rows = queries.select(F.col(id_col).cast("bigint").alias("__id"), F.col(vector_col).alias("__vector")).filter("__id is not null and __vector is not null")
    return rows.mapInArrow(run, _GROUPS)


def add_slices(places: list[np.ndarray]) -> np.ndarray:
    """The sum of bitmaps, of which ``places[p]`` (n, words) count 2**p each: its slices, from the lowest."""
    out, carries = [], []
    p = 0
    while p < len(places) or carries:
        here = ([places[p]] if p < len(places) and len(places[p]) else []) + carries
        rows, carries = (np.concatenate(here) if here else None), []
        while rows is not None and len(rows) > 1:
            n = len(rows) // 3
            if n:
                a, b, c = rows[:n], rows[n : 2 * n], rows[2 * n : 3 * n]
                half = a ^ b
                carries.append((a & b) | (c & half))
                rows = np.concatenate([half ^ c, rows[3 * n :]])
            else:
                carries.append(rows[:1] & rows[1:])
                rows = rows[:1] ^ rows[1:]
        out.append(rows[0] if rows is not None else None)
        p += 1
    words = next(x for x in out if x is not None)
    return np.stack([np.zeros_like(words) if x is None else x for x in out]) if out else np.empty((0, 0), np.uint64)


def weighted_sum(weights: np.ndarray, lows: np.ndarray, widths: np.ndarray, slices: np.ndarray) -> tuple[np.ndarray, int]:
    """Slices of the inner product of each row with ``weights``, less the constant that is returned with them."""
    first = np.cumsum(widths) - widths
    constant = int((weights * lows).sum())
    chosen: dict[int, list[int]] = {}
    flip = np.repeat(weights < 0, widths)
    turned = slices ^ np.where(flip, ~np.uint64(0), np.uint64(0))[:, None]
    for d in np.flatnonzero((weights != 0) & (widths > 0)).tolist():
        w, k = int(abs(weights[d])), int(widths[d])
        if weights[d] < 0:
            constant -= w * ((1 << k) - 1)
        for a in range(w.bit_length()):
            if w >> a & 1:
                for b in range(k):
                    chosen.setdefault(a + b, []).append(int(first[d]) + b)
    if not chosen:
        return np.zeros((1, slices.shape[1]), np.uint64), constant
    return add_slices([turned[chosen.get(p, [])] for p in range(max(chosen) + 1)]), constant


def _rows(bitmap: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(bitmap.view(np.uint8), bitorder="little"))


def select_top(total: np.ndarray, allowed: np.ndarray, k: int) -> np.ndarray:
    """Rows of the ``k`` largest sums among ``allowed`` (a bitmap), in row order among equal ones; all if fewer."""
    sure, open_ = np.zeros_like(allowed), allowed.copy()
    count = lambda x: int(np.bitwise_count(x).sum())
    if count(allowed) <= k:
        return _rows(allowed)
    have = 0
    for bits in total[::-1]:
        high = open_ & bits
        n = count(high)
        if have + n > k:
            open_ = high
        else:
            sure |= high
            have += n
            open_ &= ~bits
            if have == k:
                break
    return np.concatenate([_rows(sure), _rows(open_)[: k - have]])


def met(index: DataFrame, groups: DataFrame) -> DataFrame:
    """Each block with each group of queries of as many components: blocks stay where they are if the groups can be broadcast.

    Otherwise blocks are dealt to as many places as the shuffle has partitions, and each place gets all groups.
    """
    size = groups.agg(F.sum(F.length("weights") + F.length("query_ids"))).first()[0] or 0
    if size <= BROADCAST_BYTES:
        return index.join(F.broadcast(groups), F.col("dims") == F.col("query_dims"))
    places = max(1, int(index.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = index.withColumn("place", F.pmod(F.xxhash64("ids"), F.lit(places)).cast("int"))
    everywhere = groups.withColumn("at", F.explode(F.sequence(F.lit(0), F.lit(places - 1))))
    return dealt.join(everywhere.hint("shuffle_hash"), (F.col("dims") == F.col("query_dims")) & (F.col("place") == F.col("at")))


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = SCALE, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score): for each query the ``k`` highest integer inner products, ties to smaller ids.

    A component x counts as floor(scale * x). Rows of the query's own id are no candidates. Vectors that are null,
    empty or hold null or non-finite components take no part, nor do null ids; a vector is compared with queries of as
    many components. Finite components may be of any size: a vector with one beyond ``LARGEST`` after quantisation takes
    part like others and is ranked by its exact sums; a sum that doesn't fit 64 bits has a null score. Of rows that repeat an id, each is a candidate. An empty table gives no rows. All queries meet all blocks, so that
    the work is their product; queries are broadcast up to ``BROADCAST_BYTES`` and dealt beyond.
    """
    index = stored(build_index(vectors, id_col, vector_col, scale, block_rows), "slices")
    groups = stored(query_groups(queries, id_col, vector_col, scale), "queries").withColumnsRenamed({"dims": "query_dims", "n": "queries", "large": "large_queries"})
    pairs = met(index, groups)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                n, raw = batch.column("n")[row].as_py(), lambda c: np.frombuffer(batch.column(c)[row].as_py(), "<i8")  # noqa: B023, E731
                ids, lows, widths = raw("ids"), raw("lows"), raw("widths")
                words = -(-n // 64)
                large, large_queries = (batch.column(c)[row].as_py() for c in ("large", "large_queries"))
                slices = np.frombuffer(batch.column("slices")[row].as_py(), "<f8" if large else "<u8").reshape(-1, len(lows) if large else words)
                if large or large_queries:
                    x = quantised(slices, scale) if large else unsliced(lows, widths, slices, n)
                    asked = np.frombuffer(batch.column("weights")[row].as_py(), "<f8" if large_queries else "<i8").reshape(-1, len(lows))
                    asked = quantised(asked, scale) if large_queries else asked.astype(object)
                    got = [(int(q), int(ids[r]), *_ranked(total)) for q, w in zip(raw("query_ids"), asked) for r, total in exact_top(x, w, ids, q, k)]
                    yield pa.RecordBatch.from_pylist([dict(zip(found_as.names, g)) for g in got], schema=found_as)
                    continue
                everyone = np.zeros(words * 64, np.uint8)
                everyone[:n] = 1
                out = []
                for query, weights in zip(raw("query_ids"), raw("weights").reshape(-1, len(lows))):
                    total, constant = weighted_sum(weights, lows, widths, slices)
                    allowed = everyone.copy()
                    allowed[np.searchsorted(ids, query, "left") : np.searchsorted(ids, query, "right")] = 0
                    rows = select_top(total, np.packbits(allowed, bitorder="little").view("<u8"), k)
                    bits = (total[:, rows // 64] >> (rows % 64).astype(np.uint64)) & np.uint64(1)
                    scores = constant + (bits.astype(np.int64) << np.arange(len(total))[:, None]).sum(axis=0)
                    out.append((np.full(len(rows), query), ids[rows], scores))
                query_ids, vec_ids, scores = (pa.array(np.concatenate(c).astype(np.int64)) for c in zip(*out))
                yield pa.RecordBatch.from_arrays([query_ids, vec_ids, pa.array(np.zeros(len(scores), np.int32)), pa.nulls(len(scores), pa.binary()), scores], schema=found_as)

    found_as = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("side", pa.int32()), ("order", pa.binary()), ("score", pa.int64())])
    found = pairs.select("n", "large", "ids", "lows", "widths", "slices", "large_queries", "query_ids", "weights").mapInArrow(run, "query_id bigint, vec_id bigint, side int, order binary, score bigint")
    best = Window.partitionBy("query_id").orderBy(F.col("side").desc(), F.col("order").desc(), F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
