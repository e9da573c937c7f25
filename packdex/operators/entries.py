"""Compressed entries: postings to payloads and back.

An entry holds one term's postings in one segment of record numbers. Record gaps, frequencies and position gaps stand in
columns of their own, so that a query reads only those it needs; a segment's first gap counts from the segment's base, so
that each entry is read by itself.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from packdex.functions import payloads as P
from packdex.sources.tables import ENTRIES

#: Bits of a record number within a segment: entries of at most 2**18 postings.
SEGMENT_SHIFT = 18
#: Postings that a decoded batch holds, about.
OUT_ROWS = 1 << 17

_COLUMNS = [f.name for f in ENTRIES.fields]


def segment(rec: Column | str = "rec", shift: int = SEGMENT_SHIFT) -> Column:
    rec = F.col(rec) if isinstance(rec, str) else rec
    return F.shiftright(rec.cast("bigint") - 1, shift).cast("int")


def postings_by_segment(tokens: DataFrame, shift: int = SEGMENT_SHIFT, parts: int | None = None) -> DataFrame:
    """(term, seg, rec, f, positions) in order of (term, seg, rec), each part a range of (term, seg).

    The one exchange serves the grouping, the order within entries and the order of files. A hot term is dealt over its
    segments.
    """
    parts = parts or max(1, int(tokens.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    placed = tokens.withColumn("seg", segment("rec", shift)).repartitionByRange(parts, "term", "seg")
    grouped = placed.groupBy("term", "seg", "rec").agg(F.count("*").cast("int").alias("f"), F.sort_array(F.collect_list("pos")).alias("positions"))
    return grouped.sortWithinPartitions("term", "seg", "rec")


def quantised(places: int, medians: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The quotient that is sent for an entry's median gap, and the scale that coder and decoder get from it."""
    q = np.maximum(places // np.maximum(medians, 1), 1)
    return q, np.maximum(places // q, 1)


def _lower_medians(gaps: np.ndarray, entry: np.ndarray, first: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    ordered = gaps[np.lexsort((gaps, entry))]
    return ordered[first + (sizes - 1) // 2]


def _golomb_b(p: np.ndarray, places: np.ndarray | int) -> np.ndarray:
    r = np.asarray(p, float) / places
    with np.errstate(divide="ignore", invalid="ignore"):
        b = np.ceil(-np.log(2 - r) / np.log1p(-r))
    return np.where(r >= 1, 1, np.maximum(np.nan_to_num(b, nan=1, posinf=1), 1)).astype(np.int64)


def encode(postings: DataFrame, places: int, code: str = "scaled", pos_code: str = "delta", shift: int = SEGMENT_SHIFT, selector: dict[int, str] | None = None, suppressed: tuple[str, ...] = ()) -> DataFrame:
    """Entries of ``postings``, which must come in order of (term, seg, rec) with all of an entry in one partition.

    ``places`` is the number of records that gaps run over. Frequencies are written in gamma; position gaps in
    ``pos_code``, 'delta' or 'golomb' with a bucket size of each entry, or not at all ('none'); ``suppressed`` words have no
    positions. Rows come batch by batch, and only the entry that a batch ends in is held over. An empty table gives no
    entries.
    """

    def entries(part: pa.Table) -> pa.RecordBatch:
        seg, rec = part.column("seg").to_numpy(), part.column("rec").to_numpy()
        term = part.column("term").combine_chunks()
        codes = term.dictionary_encode().indices.to_numpy()
        new = np.flatnonzero(np.append(True, (np.diff(codes) != 0) | (np.diff(seg) != 0)))
        sizes = np.diff(np.append(new, len(rec)))
        entry = np.repeat(np.arange(len(new)), sizes)
        gaps = np.diff(rec, prepend=0)
        gaps[new] = rec[new] - (seg[new].astype(np.int64) << min(shift, 40) if shift < 40 else 0)
        param = sent = None
        if code == "scaled":
            sent, param = quantised(places, _lower_medians(gaps, entry, new, sizes))
        elif code == "golomb":
            param = _golomb_b(sizes, places)
            sent = sizes
        p_rec, nbits = P.pack(gaps, sizes, code, param, selector)
        if sent is not None:
            nbits = nbits + 2 * P.flog2(sent) + 1
        f = part.column("f").to_numpy().astype(np.int64)
        p_freq, freq_bits = P.pack(f, sizes, "gamma")
        occurrences = np.add.reduceat(f, new)
        pos_param, pos_bits, p_pos = np.zeros(len(new), np.int64), np.zeros(len(new), np.int64), [None] * len(new)
        if pos_code != "none":
            flat = pa.concat_arrays([x.flatten() for x in part.column("positions").chunks]).to_numpy().astype(np.int64)
            begins = np.cumsum(f) - f
            pos_gaps = np.diff(flat, prepend=0)
            pos_gaps[begins] = flat[begins]
            if pos_code == "golomb":
                pos_param = _golomb_b(occurrences, np.add.reduceat(np.append(pos_gaps, 0), np.append(0, np.cumsum(occurrences))[:-1]))
            p_pos, pos_bits = P.pack(pos_gaps, occurrences, pos_code, pos_param if pos_code == "golomb" else None)
            if suppressed:
                bare = pa.compute.is_in(term.take(pa.array(new)), pa.array(suppressed, term.type)).to_numpy(zero_copy_only=False)
                pos_bits, p_pos = np.where(bare, 0, pos_bits), [None if b else x for b, x in zip(bare, p_pos)]
        n = len(new)
        columns = {
            "term": term.take(pa.array(new)), "seg": pa.array(seg[new], pa.int32()), "n_post": pa.array(sizes, pa.int64()), "n_occ": pa.array(occurrences, pa.int64()),
            "first_rec": pa.array(rec[new], pa.int64()), "last_rec": pa.array(rec[new + sizes - 1], pa.int64()), "code": pa.array([code] * n), "param": pa.array(np.zeros(n, np.int64) if param is None else param, pa.int64()),
            "nbits": pa.array(nbits, pa.int64()), "freq_bits": pa.array(freq_bits, pa.int64()), "pos_code": pa.array([pos_code] * n), "pos_param": pa.array(pos_param, pa.int64()), "pos_bits": pa.array(pos_bits, pa.int64()),
            "p_rec": pa.array(p_rec, pa.binary()), "p_freq": pa.array(p_freq, pa.binary()), "p_pos": pa.array(p_pos, pa.binary()),
        }
        return pa.RecordBatch.from_arrays([columns[c] for c in _COLUMNS], _COLUMNS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            now = pa.Table.from_batches([batch])
            held = now if held is None else pa.concat_tables([held, now])
            if held.num_rows < OUT_ROWS // 8:
                continue
            term, seg = held.column("term"), held.column("seg").to_numpy()
            last = held.num_rows - 1
            same = (np.asarray(pa.compute.equal(term, term[last])) & (seg == seg[last])).nonzero()[0][0]
            if same:
                yield entries(held.slice(0, same))
                held = held.slice(same)
        if held is not None and held.num_rows:
            yield entries(held)

    return postings.select("term", "seg", "rec", "f", "positions").mapInArrow(run, ENTRIES)


def decode(entries: DataFrame, freq: bool = True, positions: bool = False, shift: int = SEGMENT_SHIFT, selector: dict[int, str] | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
    """(term, rec[, f][, positions], *keep): the postings of entries, of which only the columns that are asked for are read.

    With ``positions``, entries without any are left out.
    """
    freq = freq or positions
    if positions:
        entries = entries.filter("p_pos is not null")
    wanted = ["term", "seg", "n_post", "n_occ", "code", "param", "p_rec", *(["p_freq"] if freq else []), *(["pos_code", "pos_param", "p_pos"] if positions else []), *(c for c in keep if c not in ("term", "seg"))]
    out_types = {f.name: f.dataType.simpleString() for f in entries.schema.fields}
    schema = "term string, rec bigint" + ", f int" * freq + ", positions array<int>" * positions + "".join(f", {c} {out_types[c]}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = batch.column("n_post").to_numpy()
            cuts = np.flatnonzero(np.diff(np.cumsum(sizes) // OUT_ROWS, prepend=0)).tolist()
            for a, b in zip([0, *cuts], [*cuts, batch.num_rows]):
                if b > a:
                    yield postings(batch.slice(a, b - a))

    def postings(part: pa.RecordBatch) -> pa.RecordBatch:
        n_post, code = part.column("n_post").to_numpy(), part.column("code")[0].as_py()
        param = part.column("param").to_numpy()
        gaps = P.unpack(part.column("p_rec").to_pylist(), n_post, code, np.maximum(param, 1), selector)
        first = np.cumsum(n_post) - n_post
        base = part.column("seg").to_numpy().astype(np.int64) << shift if shift < 40 else np.zeros(len(n_post), np.int64)
        total = np.cumsum(gaps)
        rec = total - np.repeat(total[first] - gaps[first] - base, n_post)
        at = pa.array(np.repeat(np.arange(len(n_post)), n_post))
        columns = [part.column("term").take(at), pa.array(rec, pa.int64())]
        if freq:
            f = P.unpack(part.column("p_freq").to_pylist(), n_post, "gamma")
            columns.append(pa.array(f, pa.int32()))
        if positions:
            n_occ = part.column("n_occ").to_numpy()
            pos_gaps = P.unpack(part.column("p_pos").to_pylist(), n_occ, part.column("pos_code")[0].as_py(), np.maximum(part.column("pos_param").to_numpy(), 1))
            ends = np.cumsum(f)
            run_sum = np.cumsum(pos_gaps)
            begins = ends - f
            pos = run_sum - np.repeat(run_sum[begins] - pos_gaps[begins], f)
            columns.append(pa.ListArray.from_arrays(pa.array(np.append(0, ends), pa.int32()), pa.array(pos, pa.int32())))
        columns += [part.column(c).take(at) for c in keep]
        names = ["term", "rec", *(["f"] if freq else []), *(["positions"] if positions else []), *keep]
        return pa.RecordBatch.from_arrays(columns, names)

    return entries.select(*wanted).mapInArrow(run, schema)
