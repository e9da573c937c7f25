"""Byte payloads of integer codes: many sequences are packed and unpacked at once, in numpy.

Every code word is ``z`` zeros before a value of ``w`` bits, so that one packer serves all codes. Unpacking finds, for
every bit, how long a word would be that began there; the words are then found by following those lengths.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np

_ONE = np.uint64(1)
#: Payload bytes that are unpacked at once; a single longer sequence is unpacked alone.
CHUNK_BYTES = 1 << 16


@dataclass(frozen=True)
class CodeSpec:
    """What an encoder must know before it can write: nothing, an entry's own statistic, or one of the collection."""

    name: str
    needs_entry_stats: bool = False
    needs_collection_stats: bool = False

    @property
    def one_pass(self) -> bool:
        return not (self.needs_entry_stats or self.needs_collection_stats)


SPECS = {
    s.name: s
    for s in (CodeSpec("unary"), CodeSpec("gamma"), CodeSpec("delta"), CodeSpec("scaled", needs_entry_stats=True), CodeSpec("golomb", needs_entry_stats=True), CodeSpec("selector", needs_collection_stats=True))
}


def flog2(x: np.ndarray) -> np.ndarray:
    """Floor of the base-2 logarithm of integers of 1 or more."""
    x = np.asarray(x, np.uint64)
    out = np.zeros(x.shape, np.int64)
    for s in (32, 16, 8, 4, 2, 1):
        high = (x >> np.uint64(s)) > 0
        out += s * high
        x = np.where(high, x >> np.uint64(s), x)
    return out


def clog2(v: np.ndarray) -> np.ndarray:
    v = np.asarray(v, np.int64)
    return np.where(v <= 1, 0, flog2(np.maximum(v - 1, 1)) + 1)


def _truncated(d: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Value and bits of ``d`` among ``v`` when as many codes as possible are a bit shorter."""
    c = clog2(v)
    short = (1 << c) - v
    low = d < short
    return np.where(v <= 1, 0, np.where(low, d, d + short)), np.where(v <= 1, 0, np.where(low, c - 1, c))


def words_of(x: np.ndarray, code: str, param: np.ndarray | None = None, selector: dict[int, str] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(z, value, w) of each of the values ``x`` of 1 or more; ``param`` is the scale or bucket size of each."""
    x = np.asarray(x, np.int64)
    if code == "unary":
        return x - 1, np.ones_like(x), np.ones_like(x)
    if code in ("scaled", "golomb"):
        b = np.asarray(param, np.int64)
        k = flog2((x - 1) // b + 1) if code == "scaled" else (x - 1) // b
        size = b << k if code == "scaled" else b
        t, bits = _truncated(x - 1 - b * ((1 << k) - 1) if code == "scaled" else (x - 1) % b, size)
        return k, (np.int64(1) << bits) | t, bits + 1
    low = flog2(x)
    if code == "gamma":
        return low, x, low + 1
    rest = x - (np.int64(1) << low)
    if code == "delta":
        n = flog2(low + 1)
        return n, ((low + 1) << low) | rest, n + 1 + low
    if code == "selector":
        lead = np.array([int("1" + (selector or {}).get(k, ""), 2) for k in range(64)], object)
        width = np.array([len((selector or {}).get(k, "")) for k in range(64)], np.int64)
        value = np.array([int(v) - (1 << int(w)) for v, w in zip(lead, width)], np.int64)
        if len(low) and not width[np.unique(low)].all():
            raise ValueError("the selector code lacks a bucket")
        return np.zeros_like(x), (value[low] << low) | rest, width[low] + low
    raise ValueError(f"{code} is no code")


def pack(x: np.ndarray, sizes: Sequence[int], code: str, param: np.ndarray | None = None, selector: dict[int, str] | None = None) -> tuple[list[bytes], np.ndarray]:
    """The payload and its number of bits of each of the sequences that ``x`` holds one after the other.

    ``param`` has one value for each sequence, or for each value of ``x``.
    """
    sizes = np.asarray(sizes, np.int64)
    if param is not None and len(param) == len(sizes) and len(sizes) != len(x):
        param = np.repeat(param, sizes)
    z, value, w = words_of(x, code, param, selector)
    length = z + w
    ends = np.cumsum(length)
    first = np.cumsum(sizes) - sizes
    nbits = np.add.reduceat(np.append(length, 0), np.minimum(first, len(length))) if len(sizes) else np.zeros(0, np.int64)
    nbits = np.where(sizes > 0, nbits, 0)
    nbytes = (nbits + 7) // 8
    begins = 8 * (np.cumsum(nbytes) - nbytes)
    # Where a word's value begins: its place in its sequence, which begins at a byte.
    of = np.repeat(np.arange(len(sizes)), sizes)
    before = np.append(0, ends)[first]
    at = begins[of] + (ends - length) - before[of] + z
    bits = np.zeros(8 * int(nbytes.sum()), np.uint8)
    widest = int(w.max()) if len(w) else 0
    for k in range(widest):  # the k-th last bit of all words at once
        on = (w > k) & ((value >> k) & 1 == 1)
        bits[(at + w - 1 - k)[on]] = 1
    raw = np.packbits(bits).tobytes()
    cuts = np.append(0, np.cumsum(nbytes)).tolist()
    return [raw[a:b] for a, b in zip(cuts, cuts[1:])], nbits


def _windows(raw: np.ndarray) -> np.ndarray:
    """The 64 bits from every bit of ``raw`` on."""
    padded = np.concatenate([raw, np.zeros(9, np.uint8)]).astype(np.uint64)
    n = len(raw)
    word = np.zeros(n, np.uint64)
    for k in range(8):
        word = (word << np.uint64(8)) | padded[k : k + n]
    shift = np.arange(8, dtype=np.uint64)
    after = padded[8 : 8 + n]
    return ((word[:, None] << shift) | np.where(shift > 0, after[:, None] >> (np.uint64(8) - np.maximum(shift, _ONE)), np.uint64(0))).ravel()


def _take(windows: np.ndarray, at: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """The number that the ``bits`` bits at ``at`` write."""
    at = np.minimum(at, len(windows) - 1)
    bits = np.asarray(bits, np.int64)
    out = windows[at] >> np.uint64(64) - np.clip(bits, 1, 64).astype(np.uint64)
    return np.where(bits > 0, out, np.uint64(0)).astype(np.int64)


def _read(windows: np.ndarray, ones: np.ndarray, p: np.ndarray, code: str, b: np.ndarray | None, table: tuple | None) -> tuple[np.ndarray, np.ndarray]:
    """Value and length of the words that would begin at the bits ``p``; ``ones`` is the next set bit from each bit on."""
    if code == "selector":
        lengths, limits, firsts, symbols = table
        symbol, used = np.full(len(p), -1, np.int64), np.zeros(len(p), np.int64)
        for n, limit, first, own in zip(lengths, limits, firsts, symbols):
            v = _take(windows, p, np.full(len(p), n))
            hit = (symbol < 0) & (v >= first) & (v < limit)
            symbol[hit] = own[(v - first)[hit]]
            used[hit] = n
        symbol = np.maximum(symbol, 0)
        return (np.int64(1) << symbol) + _take(windows, p + used, symbol), np.maximum(used + symbol, 1)
    z = np.minimum(ones[p] - p, 62) if code in ("gamma", "delta", "scaled") else ones[p] - p
    at = p + z
    if code == "unary":
        return z + 1, z + 1
    if code == "gamma":
        return _take(windows, at, z + 1), 2 * z + 1
    if code == "delta":
        z = np.minimum(z, 6)
        low = np.clip(_take(windows, p + z, z + 1) - 1, 0, 62)
        return (np.int64(1) << low) + _take(windows, p + 2 * z + 1, low), 2 * z + 1 + low
    if code == "scaled":
        z = np.minimum(z, 62 - np.minimum(flog2(np.maximum(b, 1)), 61))
    size = b << z if code == "scaled" else b
    c = clog2(size)
    short = (np.int64(1) << c) - size
    t = _take(windows, at + 1, np.maximum(c - 1, 0))
    long = (c > 0) & (t >= short)
    t = np.where(long, _take(windows, at + 1, c) - short, t)
    start = b * ((np.int64(1) << z) - 1) if code == "scaled" else b * z
    return start + t + 1, z + 1 + np.where(c > 0, c - 1 + long, 0)


def _selector_table(selector: dict[int, str]) -> tuple:
    lengths = sorted({len(c) for c in selector.values()})
    groups = [sorted((int(c, 2), s) for s, c in selector.items() if len(c) == n) for n in lengths]
    return lengths, [g[-1][0] + 1 for g in groups], [g[0][0] for g in groups], [np.array([s for _, s in g], np.int64) for g in groups]


def unpack(payloads: Sequence[bytes], sizes: Sequence[int], code: str, param: Sequence[int] | None = None, selector: dict[int, str] | None = None) -> np.ndarray:
    """The values of all sequences, one after the other; ``sizes`` are their numbers of values, ``param`` one for each sequence."""
    table = _selector_table(selector) if selector else None
    out, k, total = [], 0, len(payloads)
    sizes = [int(n) for n in sizes]
    while k < total:
        held, last = 0, k
        while last < total and (last == k or held + len(payloads[last]) <= CHUNK_BYTES):
            held += len(payloads[last])
            last += 1
        out.append(_unpack_some(payloads[k:last], sizes[k:last], code, None if param is None else np.asarray(param[k:last], np.int64), table))
        k = last
    return np.concatenate(out) if out else np.empty(0, np.int64)


def _unpack_some(payloads: Sequence[bytes], sizes: Sequence[int], code: str, param: np.ndarray | None, table: tuple | None) -> np.ndarray:
    raw = np.frombuffer(b"".join(payloads), np.uint8)
    if not len(raw):
        return np.empty(0, np.int64)
    windows = _windows(raw)
    n = len(windows)
    bits = np.unpackbits(raw)
    place = np.where(bits == 1, np.arange(n), n)
    ones = np.minimum.accumulate(place[::-1])[::-1]
    begins = 8 * np.append(0, np.cumsum([len(x) for x in payloads]))
    b = None if param is None else np.repeat(param, np.diff(begins))
    follow = (np.arange(n) + _read(windows, ones, np.arange(n), code, b, table)[1]).tolist()
    starts = np.empty(sum(sizes), np.int64)
    i = 0
    for at, count in zip(begins.tolist(), sizes):
        for _ in range(count):
            starts[i] = at
            i += 1
            at = follow[at] if at < n else at
    return _read(windows, ones, starts, code, None if b is None else b[starts], table)[0]
