"""Byte-level BPE encoding and decoding with tiktoken and a local rank file."""

from __future__ import annotations

import base64
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.llm.common import text_slices

#: Characters of a part of a long text, at least; a part ends at the next safe boundary.
PART_CHARS = 1 << 16

#: A piece of the pattern never goes on from a non-blank to a blank, from a letter to another kind or from a
#: digit to another kind, and what follows such a place doesn't change the piece before it.
SAFE = regex.compile(r"(?<=\S)(?=\s)|(?<=\p{L})(?=[^\p{L}])|(?<=\p{N})(?=[^\p{N}])")


@lru_cache(maxsize=4)
def encoding(ranks_path: str, pattern: str):
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def safe_parts(text: str, part_chars: int = PART_CHARS) -> Iterator[str]:
    """``text`` cut at safe boundaries into parts of ``part_chars`` characters or some more."""
    at = 0
    while len(text) - at > part_chars:
        m = SAFE.search(text, at + part_chars)
        if m is None:
            break
        yield text[at : m.start()]
        at = m.start()
    yield text[at:] if at else text


@lru_cache(maxsize=4)
def _splitter(pattern: str):
    return regex.compile(pattern)


def encode_part(enc, text: str) -> np.ndarray:
    """Ids of a text. One whose blanks are too many for the library's own splitting is split here, by the same pattern."""
    try:
        return enc.encode_to_numpy(text, disallowed_special=())
    except ValueError:
        pieces = (m.group() for m in _splitter(enc._pat_str).finditer(text))
        return np.fromiter((i for x in pieces for i in enc._encode_single_piece(x)), np.uint32)


def encode_text(enc, text: str, part_chars: int = PART_CHARS) -> np.ndarray:
    """Token ids (uint32) of a text; special strings are ordinary text."""
    if len(text) <= part_chars:
        return encode_part(enc, text)
    return np.concatenate([encode_part(enc, x) for x in safe_parts(text, part_chars)])


def encode(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", part_chars: int = PART_CHARS, with_decoded: bool = False) -> DataFrame:
    """(id, ids ARRAY<INT>, n_tokens[, decoded BINARY]): the BPE ids of each text, and the bytes they decode to.

    A null or empty text gives an empty array; a text may be of any length, and without any safe boundary. Ids may be null or repeated: each row is encoded by itself.
    Other columns of ``docs`` are left aside, whatever their names. An empty table gives an empty result.
    """
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(ranks_path, pattern)
        for rows in text_slices(batches, "__text", 1 << 20):
            ids = [encode_text(enc, x or "", part_chars) for x in rows.column("__text").to_pylist()]
            out = {"__id": rows.column("__id"), "ids": id_lists(ids), "n_tokens": pa.array([len(x) for x in ids], pa.int64())}
            if with_decoded:
                out["decoded"] = pa.array([enc._core_bpe.decode_bytes(x.tolist()) for x in ids], pa.binary())
            yield pa.RecordBatch.from_pydict(out)

    schema = f"__id {id_type}, ids array<int>, n_tokens bigint" + ", decoded binary" * with_decoded
    return docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).mapInArrow(run, schema).withColumnRenamed("__id", id_col)


def id_lists(ids: list[np.ndarray]) -> pa.ListArray:
    ends = np.cumsum([0, *map(len, ids)], dtype=np.int64)
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(ids).astype(np.int32)))


def decode(encoded: DataFrame, ranks_path: str, pattern: str, ids_col: str = "ids", to_col: str = "decoded") -> DataFrame:
    """``encoded`` with ``to_col`` BINARY: the raw bytes of the ids, which need not be valid UTF-8. Null ids give null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(ranks_path, pattern)
        for batch in batches:
            step = 256
            for a in range(0, batch.num_rows, step):
                rows = batch.slice(a, step)
                raw = [None if x is None else enc._core_bpe.decode_bytes(x) for x in rows.column(ids_col).to_pylist()]
                yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(raw, pa.binary())], [*rows.schema.names, to_col])

    from pyspark.sql.types import BinaryType, StructType

    if to_col in encoded.columns:
        raise ValueError(f"{to_col} is a column already")
    return encoded.mapInArrow(run, StructType([*encoded.schema.fields]).add(to_col, BinaryType()))
