"""Language identification: script ranges, per-word scores, and Viterbi labelling of spans.

A word is a maximal run of letters and marks. The script of its letters narrows the candidate languages; a
letter-trigram model of each language scores it; Viterbi with a penalty for each switch labels the words, and
equal neighbours make spans. The language of most letters is the document's.
"""

from __future__ import annotations

import sys
import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.llm.common import bounded_sample, learning_rows, mix, rows_where, text_slices

UNDETERMINED = "und"
#: Documents a model learns from, about, at most.
SAMPLE_DOCS = 8_000
#: Slots of the hashed trigram table of each language.
SLOTS = 1 << 16
#: Log-likelihood that a switch of language costs.
SWITCH_PENALTY = 12.0
#: Words of a block of the search, at most.
STEPS = 1 << 10
#: Log-likelihood of a word in a language that doesn't write its script: below any sum of others.
IMPOSSIBLE = -1e12
#: Text bytes whose words are scored at once: a byte takes some 100 bytes of arrays.
SLICE = 1 << 20

#: Unicode blocks of scripts, as (first, last, script).
SCRIPT_RANGES = [
    (0x0041, 0x024F, "latin"), (0x0250, 0x02AF, "latin"), (0x0370, 0x03FF, "greek"), (0x0400, 0x052F, "cyrillic"),
    (0x0530, 0x058F, "armenian"), (0x0590, 0x05FF, "hebrew"), (0x0600, 0x077F, "arabic"), (0x0900, 0x097F, "devanagari"),
    (0x0980, 0x09FF, "bengali"), (0x0A00, 0x0A7F, "gurmukhi"), (0x0A80, 0x0AFF, "gujarati"), (0x0B80, 0x0BFF, "tamil"),
    (0x0C00, 0x0C7F, "telugu"), (0x0C80, 0x0CFF, "kannada"), (0x0D00, 0x0D7F, "malayalam"), (0x0E00, 0x0E7F, "thai"),
    (0x10A0, 0x10FF, "georgian"), (0x1100, 0x11FF, "hangul"), (0x1E00, 0x1EFF, "latin"), (0x1F00, 0x1FFF, "greek"),
    (0x3040, 0x30FF, "kana"), (0x3400, 0x4DBF, "han"), (0x4E00, 0x9FFF, "han"), (0xAC00, 0xD7AF, "hangul"),
]
SCRIPTS = ["other", *dict.fromkeys(s for *_, s in SCRIPT_RANGES)]


@dataclass(frozen=True)
class LanguageModel:
    languages: tuple[str, ...]
    scores: np.ndarray  # (SLOTS, languages): log probability of a trigram of letters
    candidates: np.ndarray  # (scripts, languages): whether the script is written in the language


@lru_cache(maxsize=1)
def _tables() -> tuple[np.ndarray, np.ndarray]:
    """Of each code point: 0 if not of a word, 1 if a mark, 2 if a letter; the script."""
    kind = np.zeros(sys.maxunicode + 1, np.uint8)
    for cp in range(0x40000):  # no letters are assigned beyond
        c = unicodedata.category(chr(cp))
        kind[cp] = 2 if c[0] == "L" else c[0] == "M"
    script = np.zeros(sys.maxunicode + 1, np.uint8)
    for a, b, s in SCRIPT_RANGES:
        script[a : b + 1] = SCRIPTS.index(s)
    return kind, script


def words_of(texts: list[str]) -> dict[str, np.ndarray]:
    """The words of several texts: per word its text, start, end, letters, script; per trigram its word and slot."""
    kind, script = _tables()
    # One code point stays one code point, so that spans fit the text as it was.
    parts = [np.frombuffer(t.encode("utf-32-le", "surrogatepass"), np.uint32) for t in texts]
    sizes = np.array([len(p) for p in parts], np.int64)
    first = np.concatenate(([0], np.cumsum(sizes + 1)))[:-1]
    cps = np.zeros(int(sizes.sum()) + len(parts) + 1, np.uint32)
    for a, p in zip(first, parts):
        cps[a : a + len(p)] = p
    inside = kind[cps] > 0
    edge = np.diff(np.concatenate(([0], inside.astype(np.int8))))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    letters = np.concatenate(([0], np.cumsum(kind[cps] == 2)))
    n_letters = letters[ends] - letters[starts]
    own = np.searchsorted(first, starts, side="right") - 1
    low = _lower()[cps]
    low[~inside] = 0
    # A word of n letters has n + 1 trigrams; they end at its letters and at the blank after it.
    at = np.repeat(starts, ends - starts + 1) + _ramp(ends - starts + 1)
    c3, c2 = low[at], np.where(at > 0, low[at - 1], 0)
    c1 = np.where((at > 1) & (c2 > 0), low[at - 2], 0)
    with np.errstate(over="ignore"):
        three = mix(mix(c1.astype(np.uint64) * np.uint64(0x110000) + c2) + c3)
    word = np.repeat(np.arange(len(starts)), ends - starts + 1)
    # The script of most of a word's letters; marks and letters of no known script don't vote.
    votes = script[cps[at]] * (kind[cps[at]] == 2)
    counts = np.bincount(word * len(SCRIPTS) + votes, minlength=len(starts) * len(SCRIPTS)).reshape(len(starts), len(SCRIPTS))
    counts[:, 0] = 0
    scripts = counts.argmax(axis=1)
    return {"text": own, "start": starts - first[own], "end": ends - first[own], "letters": n_letters, "script": scripts, "word": word, "three": (three % np.uint64(SLOTS)).astype(np.int64)}


@lru_cache(maxsize=1)
def _lower() -> np.ndarray:
    out = np.arange(sys.maxunicode + 1, dtype=np.uint32)
    for cp in range(0x20000):
        low = chr(cp).lower()
        if len(low) == 1:
            out[cp] = ord(low)
    return out


def _ramp(sizes: np.ndarray) -> np.ndarray:
    """0..n-1 for each n of ``sizes``, one after the other."""
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - sizes, sizes)


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = SAMPLE_DOCS) -> LanguageModel:
    """A model of the languages of ``lang_col``, from about ``sample`` of its rows that may be learnt from.

    The rows are chosen by a hash of their id. Rows without text or language teach nothing; without any rows
    the model knows no language and predicts "und".
    """
    rows = docs.filter(learning_rows(id_col) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    rows = bounded_sample(rows.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text"), F.col(lang_col).alias("__lang")), sample, "__id")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, np.ndarray] = {}
        for part in text_slices(batches, "__text", SLICE):
            names = part.column("__lang").to_pylist()
            w = words_of(part.column("__text").to_pylist())
            for name in dict.fromkeys(names):
                mine = np.array([x == name for x in names])
                tri = mine[w["text"]][w["word"]]
                total = seen.setdefault(name, np.zeros(SLOTS + len(SCRIPTS), np.int64))
                total[:SLOTS] += np.bincount(w["three"][tri], minlength=SLOTS)
                total[SLOTS:] += np.bincount(w["script"][mine[w["text"]]], minlength=len(SCRIPTS))
        yield pa.RecordBatch.from_pydict({"lang": pa.array([*seen], pa.string()), "counts": pa.array([x.tobytes() for x in seen.values()], pa.binary())})

    totals: dict[str, np.ndarray] = {}
    for row in rows.repartition(4).mapInArrow(count, "lang string, counts binary").toLocalIterator():
        totals[row.lang] = totals.get(row.lang, 0) + np.frombuffer(bytes(row.counts), np.int64)
    names = sorted(totals)
    scores, candidates = np.zeros((SLOTS, len(names)), np.float32), np.ones((len(SCRIPTS), len(names)), bool)
    for k, name in enumerate(names):
        three, scripts = np.split(totals[name], [SLOTS])
        scores[:, k] = np.log((three + 0.1) / (three.sum() + 0.1 * SLOTS))
        candidates[:, k] = scripts >= 0.002 * max(1, scripts.sum())
    candidates[~candidates.any(axis=1)] = True
    return LanguageModel(tuple(names), scores, candidates)


def word_scores(model: LanguageModel, w: dict[str, np.ndarray]) -> np.ndarray:
    """(words, languages): log-likelihoods. Only the languages that a word's script leaves are scored; the others can't have it."""
    n = len(w["start"])
    out = np.full((n, len(model.languages)), IMPOSSIBLE, np.float64)
    if not n:
        return out
    firsts = np.flatnonzero(np.diff(w["word"], prepend=-1))
    sizes = np.diff(np.append(firsts, len(w["word"])))
    for s in np.unique(w["script"]).tolist():
        own = np.flatnonzero(w["script"] == s)
        names = np.flatnonzero(model.candidates[s])
        if len(own) == n:
            three, begins = w["three"], firsts
        else:
            three = w["three"][np.repeat(w["script"] == s, sizes)]
            begins = np.cumsum(sizes[own]) - sizes[own]
        for k in names.tolist():
            out[own, k] = np.add.reduceat(model.scores[three, k], begins)
    return out


def viterbi(scores: np.ndarray, text: np.ndarray, n_texts: int, penalty: float) -> np.ndarray:
    """The best label of each word, where words of a text stand together.

    All words are dealt in blocks of ``STEPS``, which go forward step by step at once: first each block for each label that
    it may begin with, then from the labels that the blocks before leave. So a text of any length takes as many steps as one.
    """
    n, k = scores.shape
    if not n or k < 2:
        return np.zeros(n, np.int32)
    new_text = np.append(True, np.diff(text) != 0)
    steps = max(1, min(STEPS, int(np.ceil(np.sqrt(n)))))
    blocks = -(-n // steps)
    pad = blocks * steps - n
    s = np.concatenate([scores, np.zeros((pad, k))]).reshape(blocks, steps, k)
    new = np.append(new_text, np.ones(pad, bool)).reshape(blocks, steps)
    # way[b, i, j]: the best score of a block that is entered with label i (before its first word) and left with j.
    way = np.where(np.eye(k, dtype=bool), 0.0, -np.inf)[None].repeat(blocks, 0)
    for t in range(steps):
        top = way.max(axis=2, keepdims=True)
        way = np.where(new[:, t, None, None], top, np.maximum(way, top - penalty)) + s[:, t, None, :]
    entry = np.empty((blocks, k))
    now = np.zeros(k)
    for b in range(blocks):
        entry[b] = now
        now = (now[:, None] + way[b]).max(axis=0)
        now = now - now.max()
    # Forward again from the right scores, keeping where each label comes from; then back.
    best, came = entry, np.empty((blocks, steps), np.int32)
    switched = np.empty((blocks, steps, k), bool)
    for t in range(steps):
        top = best.argmax(axis=1)
        high = best[np.arange(blocks), top]
        fresh = new[:, t, None]
        by_switch = np.where(fresh, high[:, None], high[:, None] - penalty)
        change = fresh | (by_switch > best)
        came[:, t], switched[:, t] = top, change
        best = np.where(change, by_switch, best) + s[:, t]
    # The label before a block, for each label that it may end with; then the labels of all blocks at once.
    start = np.tile(np.arange(k), (blocks, 1))
    rows = np.arange(blocks)[:, None]
    for t in range(steps - 1, -1, -1):
        start = np.where(switched[rows, t, start], came[:, t, None], start)
    ends = np.empty(blocks, np.int64)
    last = int(best[-1].argmax())
    for b in range(blocks - 1, -1, -1):
        ends[b] = last
        last = int(start[b, last])
    labels = np.empty((blocks, steps), np.int32)
    label = ends
    for t in range(steps - 1, -1, -1):
        labels[:, t] = label
        label = np.where(switched[np.arange(blocks), t, label], came[:, t], label)
    return labels.ravel()[:n]


_BLANK = regex.compile(r"[^\p{L}\p{M}]")


def scored(texts: list[str], model: LanguageModel) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """The words of all texts and their scores; long texts are scored part by part, cut between words."""
    parts, of, starts = [], [], []
    for k, text in enumerate(texts):
        at = 0
        while len(text) - at > SLICE:
            cut = _BLANK.search(text, at + SLICE)
            if cut is None:
                break
            parts.append(text[at : cut.start()])
            of.append(k)
            starts.append(at)
            at = cut.start()
        parts.append(text[at:] if at else text)
        of.append(k)
        starts.append(at)
    of, starts = np.array(of, np.int64), np.array(starts, np.int64)
    found, scores, a = [], [], 0
    while a < len(parts):
        b, size = a + 1, len(parts[a])
        while b < len(parts) and size + len(parts[b]) <= SLICE:
            size += len(parts[b])
            b += 1
        w = words_of(parts[a:b])
        scores.append(word_scores(model, w))
        own = w["text"] + a
        found.append({"text": of[own] if len(of) else own, "start": w["start"] + starts[own], "end": w["end"] + starts[own], "letters": w["letters"]})
        a = b
    if not found:
        return {c: np.empty(0, np.int64) for c in ("text", "start", "end", "letters")}, np.empty((0, len(model.languages)))
    return {c: np.concatenate([x[c] for x in found]) for c in found[0]}, np.concatenate(scores)


def label_texts(model: LanguageModel, texts: list[str | None], penalty: float = SWITCH_PENALTY) -> tuple[dict[str, np.ndarray], np.ndarray, list[str], np.ndarray]:
    """The words of all texts with a label for each, and each text's language of most letters with its share of them."""
    names, n = model.languages, len(texts)
    w, scores = scored([x or "" for x in texts], model)
    if not len(names):
        w = {k: v[:0] for k, v in w.items()}
    labels = viterbi(scores, w["text"], n, penalty) if len(names) else np.zeros(0, np.int32)
    width = max(1, len(names))
    share = np.bincount(w["text"] * width + labels, weights=w["letters"], minlength=n * width).reshape(n, -1)
    total, lead = share.sum(axis=1), share.argmax(axis=1)
    pred = [names[k] if s else UNDETERMINED for k, s in zip(lead.tolist(), total.tolist())]
    return w, labels, pred, share[np.arange(n), lead] / np.maximum(total, 1)


def accepted(docs: DataFrame, model: LanguageModel, text_col: str = "text", least: float = 0.5, penalty: float = SWITCH_PENALTY) -> DataFrame:
    """The rows of ``docs``, unchanged, of whose letters one language has ``least`` or more; texts without letters go."""
    handed = docs.sparkSession.sparkContext.broadcast(model)

    def decide(texts: list[str | None]) -> np.ndarray:
        _, _, pred, score = label_texts(handed.value, texts, penalty)
        return (score >= least) & (np.array(pred, dtype=object) != UNDETERMINED)

    return rows_where(docs, text_col, decide)


def identify(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text", penalty: float = SWITCH_PENALTY) -> DataFrame:
    """(id, lang_pred, score, spans): language of each whole text and of its spans.

    ``spans`` holds (start, end, lang) in code points. ``lang_pred`` is the language of most letters and
    ``score`` its share of the letters; ties go to the first in order of names. Text that is null or has no
    letter gives "und", score 0 and no span. Each row stands for itself, so repeated ids and null ids are kept.
    Other columns are left aside.
    """
    id_type = docs.schema[id_col].dataType.simpleString()
    handed = docs.sparkSession.sparkContext.broadcast(model)
    schema = f"__id {id_type}, lang_pred string, score double, spans array<struct<start:bigint,end:bigint,lang:string>>"
    span_type = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("lang", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = handed.value
        names = np.array(m.languages, dtype=object)
        for part in text_slices(batches, "__text", SLICE):
            n = part.num_rows
            w, labels, pred, score = label_texts(m, part.column("__text").to_pylist(), penalty)
            text = w["text"]
            new = np.flatnonzero((np.diff(text, prepend=-1) != 0) | (np.diff(labels, prepend=-1) != 0))
            ends = w["end"][np.append(new[1:], len(text)) - 1] if len(new) else new
            spans = pa.StructArray.from_arrays([pa.array(w["start"][new], pa.int64()), pa.array(ends, pa.int64()), pa.array(names[labels[new]] if len(new) else [], pa.string())], ["start", "end", "lang"])
            offsets = np.concatenate(([0], np.cumsum(np.bincount(text[new], minlength=n))))
            yield pa.RecordBatch.from_arrays([part.column("__id"), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), spans).cast(span_type)], ["__id", "lang_pred", "score", "spans"])

    return docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).mapInArrow(run, schema).withColumnRenamed("__id", id_col)
