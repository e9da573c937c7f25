"""Best-fit packing of token sequences by hierarchical residuals.

Texts are tokenised and cut into pieces. Each partition packs its own pieces, best fit in falling order of length, and
emits the sequences that are nearly full. The others go on as items: in each round of a tree, fewer partitions pack them
again. The pieces that the last few partitions leave are packed as a whole, by counts of equal lengths: the driver fits
at most ``CAPACITY`` classes, and pieces take their places by their rank in their class.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from packdex.llm.byte_bpe import encode_text
from packdex.llm.common import stored, text_slices

CAPACITY = 1024
#: Free tokens of a sequence that counts as full.
NEARLY = 8
#: Partitions whose residuals one partition packs in the next round.
FAN_IN = 8
#: Parts of the items of a class whose ranks are counted apart.
CLASS_PARTS = 64


def _byte_of_letter() -> dict[str, int]:
    """The byte that each letter of a byte-level vocabulary stands for: printable ones stand for themselves."""
    plain = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    other = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(other)}


@lru_cache(maxsize=2)
def json_encoder(path: str, pattern: str):
    """tiktoken over the vocabulary of a byte-level BPE file of the tokenizers library, and its special strings.

    The merges of such a file are in order of their ids, so that ids are ranks; ids equal those of that library.
    """
    import tiktoken

    with open(path, encoding="utf-8") as f:
        held = json.load(f)
    special = {x["content"]: x["id"] for x in held["added_tokens"]}
    letters = _byte_of_letter()
    ranks = {bytes(map(letters.__getitem__, k)): v for k, v in held["model"]["vocab"].items() if k not in special}
    return tiktoken.Encoding("json", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), special


def encode_with_specials(enc, special: dict[str, int], text: str) -> np.ndarray:
    """Ids of a text, in which special strings become their ids."""
    if special and any(x in text for x in special):
        parts = regex.split("(" + "|".join(map(regex.escape, sorted(special, key=len, reverse=True))) + ")", text)
    else:
        parts = [text]
    out = []
    for part in parts:
        if part in special:
            out.append(np.array([special[part]], np.uint32))
        elif part:
            out.append(encode_text(enc, part))
    return np.concatenate(out) if out else np.empty(0, np.uint32)


def pieces(docs: DataFrame, vocabulary: str, pattern: str, end_id: int = 2, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(id, piece, start, length, ids_crc32[, ids]): each text's ids and ``end_id``, cut if longer than ``capacity``.

    The first piece of a cut text takes what the others, of ``capacity`` ids each, leave. A null text counts as empty
    and gives one piece of one id.
    """
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, special = json_encoder(vocabulary, pattern)
        for part in text_slices(batches, "__text", 1 << 20):
            rows, kept = [], []
            for k, text in enumerate(part.column("__text").to_pylist()):
                ids = np.append(encode_with_specials(enc, special, text or ""), np.uint32(end_id)).astype("<u4")
                at = 0
                for piece, end in enumerate(range((len(ids) - 1) % capacity + 1, len(ids) + 1, capacity)):
                    rows.append((k, piece, at, end - at, zlib.crc32(ids[at:end].tobytes())))
                    if with_ids:
                        kept.append(ids[at:end].astype(np.int32))
                    at = end
            table = np.array(rows, np.int64).reshape(-1, 5)
            out = {"id": part.column("__id").take(pa.array(table[:, 0])), "piece": pa.array(table[:, 1].astype(np.int32)), "start": pa.array(table[:, 2]), "length": pa.array(table[:, 3]), "ids_crc32": pa.array(table[:, 4])}
            yield pa.RecordBatch.from_pydict(out | ({"ids": pa.array(kept, pa.list_(pa.int32()))} if with_ids else {}))

    schema = f"id {id_type}, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids
    return docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).mapInArrow(run, schema)


def best_fit(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bin and offset of each item, and what each bin holds: the fullest bin with room takes the next largest item."""
    bins, offsets = np.empty(len(sizes), np.int64), np.empty(len(sizes), np.int64)
    used: list[int] = []
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms = 0  # bit r: some bin has room r
    for k in np.argsort(-sizes, kind="stable").tolist():
        size = int(sizes[k])
        fit = rooms >> size
        if fit:
            room = size + (fit & -fit).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                rooms &= ~(1 << room)
        else:
            room, b = capacity, len(used)
            used.append(0)
        bins[k], offsets[k] = b, used[b]
        used[b] += size
        if room > size:
            by_room[room - size].append(b)
            rooms |= 1 << (room - size)
    return bins, offsets, np.array(used, np.int64)


def _packer(level: int, capacity: int, nearly: int):
    """Packs the items of a partition: rows of equal sequence_id are one item. Adds the level's sequences."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = list(batches)  # a few integers for each piece of the partition
        if not sum(x.num_rows for x in rows):
            return
        held = pa.Table.from_batches(rows)
        length, at = held.column("length").to_numpy(), held.column("offset").to_numpy()
        if level:
            _, item = np.unique(held.column("sequence_id").to_numpy(), return_inverse=True)
        else:
            item = np.arange(len(length))
        sizes = np.bincount(item, weights=length).astype(np.int64)
        bins, offsets, used = best_fit(sizes, capacity)
        first = (level << 56) | (TaskContext.get().partitionId() << 32)
        done = used >= capacity - nearly
        out = {c: held.column(c) for c in ("id", "piece", "start", "length", "ids_crc32")}
        out |= {"sequence_id": pa.array(bins[item] + first), "offset": pa.array(at + offsets[item]), "done": pa.array(done[bins[item]])}
        yield from pa.table(out).to_batches()

    return run


def fit_classes(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """(size, from_rank, to_rank, copies, offset, first_bin): best fit of ``counts`` items of each size.

    The largest size left opens a bin, which takes the largest that fits, and so on; as many equal bins are made as the
    counts allow, so that each step uses up a size. Items of ranks from_rank up to to_rank fill bins from ``first_bin`` on,
    ``copies`` to a bin from ``offset`` on.
    """
    left, used, out, bins = dict(counts), dict.fromkeys(counts, 0), [], 0
    sizes = sorted(left, reverse=True)
    while sizes:
        room, chosen = capacity, []
        for s in sizes:
            if s <= room:
                n = min(left[s], room // s)
                chosen.append((s, n))
                room -= s * n
        times = min(left[s] // n for s, n in chosen)
        at = 0
        for s, n in chosen:
            out.append((s, used[s], used[s] + n * times, n, at, bins))
            used[s] += n * times
            left[s] -= n * times
            at += s * n
        bins += times
        sizes = [s for s in sizes if left[s]]
    return out


def pack_classes(rows: DataFrame, capacity: int, first_id: int) -> DataFrame:
    """``rows`` of underfull sequences, placed by a best fit over all of their pieces: pieces of equal length are alike."""
    spark = rows.sparkSession
    # Ranks in a class: dealt by a hash of the place so far, counted within and over the parts.
    items = stored(rows.withColumn("part", F.pmod(F.xxhash64("sequence_id", "offset"), F.lit(CLASS_PARTS))), "items")
    each = items.groupBy("length", "part").agg(F.count("*").alias("n"))
    before = F.sum("n").over(Window.partitionBy("length").orderBy("part")) - F.col("n")
    counts = {r["length"]: r["n"] for r in each.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # ``capacity`` rows at most
    places = spark.createDataFrame(fit_classes(counts, capacity), "fit bigint, low bigint, high bigint, copies bigint, at bigint, bin bigint")
    rank = F.row_number().over(Window.partitionBy("length", "part").orderBy("sequence_id", "offset")) - 1 + F.col("before")
    ranked = items.join(F.broadcast(each.withColumn("before", before).drop("n")), ["length", "part"]).withColumn("rank", rank)
    within = (F.col("length") == F.col("fit")) & (F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high"))
    to = F.lit(first_id) + F.col("bin") + F.expr("(rank - low) div copies")
    offset = F.col("at") + (F.col("rank") - F.col("low")) % F.col("copies") * F.col("length")
    return ranked.join(F.broadcast(places), within).withColumns({"sequence_id": to, "offset": offset}).select(*rows.columns)


def pack(cut_texts: DataFrame, capacity: int = CAPACITY, nearly: int = NEARLY, fan_in: int = FAN_IN) -> DataFrame:
    """``cut_texts`` (of ``pieces``) with sequence_id and offset: each sequence is gapless from 0 and holds ``capacity`` at most.

    Every row of ``cut_texts`` is placed once, repeats and null ids too; a length beyond the capacity is an error of the
    caller. An empty table gives no rows.
    """
    cols = ["id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    schema = f"id {cut_texts.schema['id'].dataType.simpleString()}, piece int, start bigint, length bigint, ids_crc32 bigint, sequence_id bigint, offset bigint, done boolean"
    items = cut_texts.select(*cols[:5], F.lit(0).cast("bigint").alias("sequence_id"), F.lit(0).cast("bigint").alias("offset"))
    packed = stored(items.mapInArrow(_packer(0, capacity, nearly), schema), "packed")
    number = F.shiftright("sequence_id", 32).bitwiseAND(F.lit((1 << 24) - 1)).cast("int")
    parts, level, full = packed.agg(F.coalesce(F.max(number), F.lit(-1))).first()[0] + 1, 0, []
    while parts > fan_in:
        level, parts = level + 1, -(-parts // fan_in)
        full.append(packed.filter("done"))
        # Neighbouring partitions meet by their number; all rows of an item come together.
        again = packed.filter("not done").select(*cols).repartitionById(parts, F.floor(number / fan_in).cast("int"))
        packed = stored(again.mapInArrow(_packer(level, capacity, nearly), schema), "packed")
    out = packed.filter("done").select(*cols)
    if parts > 1:
        out = out.union(pack_classes(packed.filter("not done").select(*cols), capacity, (level + 1) << 56).select(*cols))
    else:
        out = packed.select(*cols)
    for x in full:
        out = out.union(x.select(*cols))
    return out
