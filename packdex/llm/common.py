"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that a Python worker handles at once, whatever the size of Spark's batches.
SLICE_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    """A given table, pruned to ``cols`` if any are named."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


#: The temporary folder of a local session, which goes with the process.
_LOCAL: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one in local mode."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get()
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        if not _LOCAL:
            _LOCAL.append(tempfile.mkdtemp(prefix="packdex-"))
            atexit.register(shutil.rmtree, _LOCAL[0], ignore_errors=True)
        named = "file://" + _LOCAL[0]
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(named)
    return named


def cut(df: DataFrame) -> DataFrame:
    """``df`` computed once and kept in the shared folder, without its lineage."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, what: str) -> DataFrame:
    """``df`` written as compressed Parquet in the shared folder, and read again."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def dropped(df: DataFrame) -> None:
    """Delete the files that ``stored`` wrote for ``df``, once nothing reads them any more."""
    spark = df.sparkSession
    folder = spark._jvm.org.apache.hadoop.fs.Path(df.inputFiles()[0]).getParent() if df.inputFiles() else None
    if folder is not None:
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def released(spark: SparkSession) -> None:
    """Have Spark delete the shuffle files and checkpoints of frames that are gone: it does so when the driver collects garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def learning_rows(id_col: str = "doc_id"):
    """True for rows that models may learn from: crc32 of the id's text, modulo 4, is not 2."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 != 2, F.lit(False))


def held_out(id_col: str = "doc_id"):
    """True for the rows kept back from learning."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def bounded_sample(df: DataFrame, bound: int, key: str = "doc_id") -> DataFrame:
    """At most about ``bound`` rows, chosen by a hash of the key; all of them if there are fewer."""
    rows = df.count()
    if rows <= bound:
        return df
    return df.filter(F.pmod(F.xxhash64(F.col(key)), F.lit(1 << 30)) < int((1 << 30) * bound / rows))


def text_slices(batches: Iterator[pa.RecordBatch], col: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The rows of ``batches`` in slices of about ``most`` text bytes; one long text makes a slice."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = np.nan_to_num(np.asarray(pc.binary_length(batch.column(col)).to_numpy(zero_copy_only=False), dtype="float64"))
        ends = np.floor(np.cumsum(sizes) / most)
        cuts = np.flatnonzero(np.diff(ends, prepend=ends[0] if len(ends) else 0)).tolist()
        for a, b in zip([0, *cuts], [*cuts, batch.num_rows]):
            if b > a:
                yield batch.slice(a, b - a)


#: Rows of a few integers each that may be broadcast.
BROADCAST_ROWS = 250_000


def bounded(rows: DataFrame, bound: int = BROADCAST_ROWS) -> DataFrame:
    """``rows`` of some integers each, marked for broadcast if they are few enough; count them where they are stored."""
    return F.broadcast(rows) if rows.limit(bound + 1).count() <= bound else rows


def rows_where(docs: DataFrame, text_col: str, decide: Callable[[list[str | None]], np.ndarray], most: int = 1 << 20) -> DataFrame:
    """The rows of ``docs``, all columns, for whose texts ``decide`` gives True; texts come in lists, nulls included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_slices(batches, text_col, most):
            yield part.filter(pa.array(decide(part.column(text_col).to_pylist()), pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_POWERS = {_BASE: np.ones(1, np.uint64), _INVERSE: np.ones(1, np.uint64)}


def powers(n: int, base: int = _BASE) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept for later calls."""
    if len(_POWERS[base]) < n:
        out = np.full(max(n, 1 << 16), base, np.uint64)
        out[0] = 1
        with np.errstate(over="ignore"):
            _POWERS[base] = np.cumprod(out)
    return _POWERS[base][:n]


def window_hashes(values: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all runs of ``width`` values (uint64); equal runs have equal hashes wherever they stand."""
    n = len(values)
    if n < width:
        return np.empty(0, np.uint64)
    total = np.zeros(n + 1, np.uint64)
    with np.errstate(over="ignore"):
        np.cumsum(mix(values) * powers(n), out=total[1:])
        return mix((total[width:] - total[:-width]) * powers(n - width + 1, _INVERSE))


_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True


def word_hashes(raw: bytes) -> np.ndarray:
    """Hashes of the words of UTF-8 ``raw``: maximal runs without ASCII white space, A-Z lower-cased."""
    if not raw:
        return np.empty(0, np.uint64)
    b = np.frombuffer(raw, np.uint8)
    edge = np.diff(np.concatenate(([True], _BLANK[b], [True])).astype(np.int8))
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    if not len(starts):
        return np.empty(0, np.uint64)
    total = np.zeros(len(b) + 1, np.uint64)
    with np.errstate(over="ignore"):
        np.cumsum(mix(_LOWER[b].astype(np.uint64) + np.uint64(1)) * powers(len(b)), out=total[1:])
        return mix((total[ends] - total[starts]) * powers(len(b), _INVERSE)[starts] + (ends - starts).astype(np.uint64))


def shingle_set(raw: bytes, width: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the runs of ``width`` words; of fewer words, one hash of the whole sequence."""
    words = word_hashes(raw)
    if not len(words):
        return words
    return np.unique(window_hashes(words, min(width, len(words))) + np.uint64(max(0, width - len(words))))
