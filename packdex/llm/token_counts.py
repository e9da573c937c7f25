"""Token counts of whole texts without their ids.

Texts are normalised and split into pre-tokens as the vocabulary's file says, and counted per document. The pieces of
each distinct pre-token are counted once, in the one partition that owns it, joined to the documents' frequencies
there, and summed per document. Frequencies travel by chunk of documents: each distinct pre-token of a chunk once for
its owner, with the places and counts of the documents that hold it, packed and compressed.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

from packdex.llm.common import text_slices

#: Text bytes of a chunk of documents.
CHUNK_BYTES = 24 << 20
#: Partitions that own pre-tokens, at most.
OWNERS = 4096
LIMIT = 2048

#: Stands between packed pre-tokens: half a surrogate, which no text of Spark has.
BETWEEN = "\ud800"

#: What a vocabulary's file does before its own split, if pre-tokens can be counted apart: a fixed value of such files.
NORMALIZERS = ({"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"})


def split_of(held: dict) -> str | None:
    """The pattern whose matches a vocabulary's file takes as pre-tokens, each turned to bytes by itself; None for other files."""
    normal, pre = held.get("normalizer") or {}, held.get("pre_tokenizer") or {}
    steps = pre.get("pretokenizers") or []
    if tuple(normal.get("normalizers") or ()) != NORMALIZERS or [x.get("type") for x in steps] != ["Split", "ByteLevel"]:
        return None
    split, raw = steps
    plain = split.get("invert") and split.get("behavior") == "Removed" and not raw.get("add_prefix_space") and not raw.get("use_regex")
    return split.get("pattern", {}).get("Regex") if plain else None


class PreTokens:
    """What a tokenizers file does to a text before its merges, and the pieces of a pre-token.

    A file of another kind than ``split_of`` knows has whole texts as pre-tokens: right, but without much to share.
    """

    def __init__(self, path: str):
        import json

        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        with open(path, encoding="utf-8") as f:
            pattern = split_of(json.load(f))
        self.pattern = regex.compile(pattern) if pattern else None
        self.whole = Tokenizer.from_file(path)
        self.alone = Tokenizer.from_file(path)
        self.whole.no_truncation()
        self.whole.no_padding()
        if self.pattern:
            self.alone.normalizer = None
            self.alone.pre_tokenizer = ByteLevel(add_prefix_space=False, use_regex=False)
        self.alone.no_truncation()
        self.alone.no_padding()
        added = [x.content for x in self.whole.get_added_tokens_decoder().values()]
        self.special = regex.compile("(" + "|".join(map(regex.escape, sorted(added, key=len, reverse=True))) + ")") if added else None

    def frequencies(self, text: str) -> tuple[Counter, int]:
        """Pre-tokens of a text with their counts, and the number of special strings in it."""
        if self.pattern is None:
            return Counter([text] if text else []), 0
        parts, specials = [text], 0
        if self.special and self.special.search(text):
            parts = self.special.split(text)
            parts, specials = parts[::2], len(parts) // 2
        out: Counter = Counter()
        for part in parts:
            try:
                part.encode("latin-1")
                out.update(self.pattern.findall(part.lower()))  # such a text is composed already
            except UnicodeEncodeError:
                out.update(w for w, _ in self.split(part))
        return out, specials

    def split(self, part: str) -> list[tuple[str, tuple[int, int]]]:
        """The library's own normalisation; its byte letters are turned back."""
        low = self.whole.normalizer.normalize_str(part)
        return [(low[a:b], (a, b)) for _, (a, b) in self.whole.pre_tokenizer.pre_tokenize_str(low)]

    def pieces(self, words: list[str]) -> list[int]:
        return [len(x) for x in self.alone.encode_batch_fast(words, add_special_tokens=False)]


@lru_cache(maxsize=2)
def pre_tokens(path: str) -> PreTokens:
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return PreTokens(path)


_FREQUENCIES = "owner int, chunk bigint, docs int, payload binary, ids array<{0}>, own array<bigint>, bytes array<bigint>"
_PARTS = "chunk bigint, payload binary, ids array<{0}>, own array<bigint>, bytes array<bigint>"


def _packed(*arrays: np.ndarray, words: list[str] | None = None) -> bytes:
    head = np.array([len(x) for x in arrays], "<u4").tobytes()
    return zstandard.compress(head + b"".join(x.tobytes() for x in arrays) + (BETWEEN.join(words).encode("utf-8", "surrogatepass") if words is not None else b""), 3)


def _unpacked(raw: bytes, *types: str) -> tuple[list[np.ndarray], bytes]:
    raw, at, out = zstandard.decompress(raw), 4 * len(types), []
    for n, t in zip(np.frombuffer(raw[:at], "<u4"), types):
        size = int(n) * np.dtype(t).itemsize
        out.append(np.frombuffer(raw[at : at + size], t))
        at += size
    return out, raw[at:]


def count_tokens(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit): UTF-8 bytes and tokens of each whole text, and whether tokens pass ``limit``.

    Special strings inside a text count one token each, as the library takes them by default; none are added. A null
    text counts as empty. Each row is counted by itself, so repeated and null ids are kept; other columns are left
    aside; an empty table gives no rows.
    """
    spark = docs.sparkSession
    id_type = docs.schema[id_col].dataType.simpleString()
    arrow_id = pa.list_(docs.select(id_col).limit(0).toArrow().schema.field(0).type)
    owners = max(1, min(OWNERS, int(spark.conf.get("spark.sql.shuffle.partitions"))))

    def chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own_part, number = TaskContext.get().partitionId(), 0
        held, size = [], 0
        for part in text_slices(batches, "__text"):
            held.append(part)
            size += part.nbytes
            if size >= chunk_bytes:
                yield from chunk(held, (own_part << 24) | number)
                held, size, number = [], 0, number + 1
        if held:
            yield from chunk(held, (own_part << 24) | number)

    def chunk(held: list[pa.RecordBatch], key: int) -> Iterator[pa.RecordBatch]:
        tokens, ids = pre_tokens(vocabulary), pa.chunked_array([x.column("__id") for x in held]).combine_chunks()
        place: dict[str, int] = {}
        words, counts, ends, own, sizes = [], [], [], [], []
        for text in (x for part in held for x in part.column("__text").to_pylist()):
            found, specials = tokens.frequencies(text or "")
            words += [place.setdefault(w, len(place)) for w in found]
            counts += found.values()
            ends.append(len(words))
            own.append(specials)
            sizes.append(len((text or "").encode("utf-8", "surrogatepass")))
        n = len(own)
        names = [*place]
        owner_of = np.fromiter((xxh3_64_intdigest(w.encode("utf-8", "surrogatepass")) % owners for w in names), np.int64, len(names))
        word, times = np.array(words, np.int64), np.array(counts, "<u4")
        of = np.repeat(np.arange(n, dtype="<u4"), np.diff(ends, prepend=0))
        order = np.lexsort((of, word, owner_of[word])) if len(word) else word
        word, times, of = word[order], times[order], of[order]
        cuts = np.searchsorted(owner_of[word], np.arange(owners + 1))
        out = {"owner": [key % owners], "chunk": [key], "docs": [n], "payload": [None], "ids": [ids], "own": [own], "bytes": [sizes]}
        for k in range(owners):
            a, b = cuts[k], cuts[k + 1]
            if a < b:
                new = np.flatnonzero(np.diff(word[a:b], prepend=-1))
                each = np.diff(np.append(new, b - a)).astype("<u4")
                row = _packed(each, of[a:b], times[a:b], words=[names[i] for i in word[a:b][new].tolist()])
                for c, v in zip(out, (k, key, n, row, None, None, None)):
                    out[c].append(v)
        out["ids"] = pa.concat_arrays([pa.ListArray.from_arrays(pa.array([0, len(ids)], pa.int32()), ids).cast(arrow_id), pa.nulls(len(out["owner"]) - 1, arrow_id)])
        yield pa.RecordBatch.from_arrays([pa.array(out["owner"], pa.int32()), pa.array(out["chunk"], pa.int64()), pa.array(out["docs"], pa.int32()), pa.array(out["payload"], pa.binary()), out["ids"], pa.array(out["own"], pa.list_(pa.int64())), pa.array(out["bytes"], pa.list_(pa.int64()))], ["owner", "chunk", "docs", "payload", "ids", "own", "bytes"])

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """In the partition that owns them: pieces of each distinct pre-token, once, and a chunk's sums over its documents."""
        tokens, pieces = pre_tokens(vocabulary), {}
        for batch in batches:
            sums = []
            for docs_of, raw in zip(batch.column("docs").to_pylist(), batch.column("payload").to_pylist()):
                if raw is None:
                    sums.append(None)
                    continue
                (each, of, times), names = _unpacked(raw, "<u4", "<u4", "<u4")
                names = names.decode("utf-8", "surrogatepass").split(BETWEEN)
                new = [w for w in names if w not in pieces]
                pieces.update(zip(new, tokens.pieces(new)))
                n = np.repeat(np.fromiter(map(pieces.__getitem__, names), np.int64, len(names)), each) * times
                sums.append(_packed(np.bincount(of, weights=n, minlength=docs_of).astype("<u4")))
            yield pa.RecordBatch.from_arrays([batch.column("chunk"), pa.array(sums, pa.binary()), *(batch.column(c) for c in ("ids", "own", "bytes"))], ["chunk", "payload", "ids", "own", "bytes"])

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, total, rows = None, None, None

        def done() -> pa.RecordBatch:
            ids, own, sizes = rows
            n = np.asarray(own) + (0 if total is None else total)
            return pa.RecordBatch.from_arrays([ids, pa.array(sizes, pa.int64()), pa.array(n, pa.int64()), pa.array(n > limit)], ["__id", "n_bytes", "n_tokens", "over_limit"])

        for batch in batches:
            for i, (now, raw) in enumerate(zip(batch.column("chunk").to_pylist(), batch.column("payload").to_pylist())):
                if now != key:
                    if key is not None:
                        yield done()
                    key, total = now, None
                if raw is None:
                    rows = batch.column("ids")[i].values, batch.column("own")[i].as_py(), batch.column("bytes")[i].as_py()
                else:
                    part = _unpacked(raw, "<u4")[0][0].astype(np.int64)
                    total = part if total is None else total + part
        if key is not None:
            yield done()

    rows = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).mapInArrow(chunks, _FREQUENCIES.format(id_type))
    parts = rows.repartition(owners, "owner").mapInArrow(joined, _PARTS.format(id_type))
    out = parts.repartition("chunk").sortWithinPartitions("chunk").mapInArrow(summed, f"__id {id_type}, n_bytes bigint, n_tokens bigint, over_limit boolean")
    return out.withColumnRenamed("__id", id_col)
