"""Quality classifier: regularised quadratic discriminant over transformed statistics of whole texts."""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from packdex.llm.common import bounded_sample, learning_rows, rows_where, text_slices

#: Labelled documents a model learns from, about, at most.
SAMPLE_DOCS = 12_000
#: Share of the pooled covariance in that of a class, and of the identity besides.
SHRINKAGE, RIDGE = 0.5, 0.05
#: Deviations from the mean beyond which a statistic counts no more.
CLIP = 3.0
#: Words from which on a text's statistics count in full, to choose from by the labels; fewer words count by the square of their share.
FULL_WORDS = (60, 40, 20, 10, 5, 0)
#: Parts of the labelled rows, each judged by a model of the others to choose among ``FULL_WORDS``.
FOLDS = 5
THRESHOLD = 0.7

STATISTICS = (
    "words", "word_length", "letter_share", "upper_share", "digit_share", "mark_share", "symbol_share", "symbol_runs",
    "line_length", "distinct_words", "distinct_triples", "repeated_lines", "commonest_word", "compressibility", "short_words",
)

_LETTER, _UPPER, _DIGIT, _BLANK, _MARK, _SYMBOL = range(6)
_KIND = np.full(256, _LETTER, np.uint8)
_KIND[:128] = _SYMBOL
_KIND[[9, 10, 11, 12, 13, 32]] = _BLANK
_KIND[97:123], _KIND[65:91], _KIND[48:58] = _LETTER, _UPPER, _DIGIT
_KIND[[ord(c) for c in ".,;:'\"-?()"]] = _MARK


def statistics(texts: list[str | None]) -> np.ndarray:
    """(texts, STATISTICS): shares as angles, sizes as logarithms; zeros for a null or empty text."""
    out = np.zeros((len(texts), len(STATISTICS)))
    angle = lambda part, whole: np.arcsin(np.sqrt(min(1.0, part / max(1, whole))))
    for row, text in zip(out, texts):
        if not text:
            continue
        raw = text.encode("utf-8", "surrogatepass")
        kinds = _KIND[np.frombuffer(raw, np.uint8)]
        letters, upper, digits, blanks, marks, symbols = np.bincount(kinds, minlength=6).tolist()
        dark = max(1, len(raw) - blanks)
        symbol = kinds == _SYMBOL
        words = text.split()
        n, counts = len(words), Counter(words)
        lines = [x for x in text.split("\n") if x]
        row[:] = (
            np.log1p(n), np.log1p(dark / max(1, n)), angle(letters + upper, dark), angle(upper, letters + upper), angle(digits, dark), angle(marks, dark),
            angle(symbols, dark), angle(np.count_nonzero(symbol[1:] & symbol[:-1]), n), np.log1p(n / max(1, len(lines))), angle(len(counts), n),
            angle(len(set(zip(words, words[1:], words[2:]))), n - 2), angle(len(lines) - len(set(lines)), len(lines)), angle(max(counts.values(), default=0), n),
            np.log(len(zlib.compress(raw, 1)) / (len(raw) + 20)), angle(sum(c for w, c in counts.items() if len(w) < 4), n),
        )
    return out


@dataclass(frozen=True)
class QualityModel:
    """Whitened class densities: ``factors`` are inverses of Cholesky factors, made once."""

    centre: np.ndarray
    scale: np.ndarray
    means: np.ndarray
    factors: np.ndarray
    offsets: np.ndarray  # minus half the log determinant
    prior: float  # log odds of class 1
    full_words: int = FULL_WORDS[0]

    def log_densities(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.centre) / self.scale, -CLIP, CLIP)
        return np.stack([o - 0.5 * np.square((z - m) @ f.T).sum(axis=1) for m, f, o in zip(self.means, self.factors, self.offsets)], axis=1)

    def scores(self, x: np.ndarray) -> np.ndarray:
        """The chance of class 1; of a text of fewer words than count in full, nearer to the prior."""
        d = self.log_densities(x)
        weight = np.minimum(1.0, np.expm1(x[:, 0]) / self.full_words) ** 2 if self.full_words else 1.0
        return 1 / (1 + np.exp(-np.clip(self.prior + weight * (d[:, 1] - d[:, 0]), -500, 500)))


def fit_arrays(x: np.ndarray, y: np.ndarray, shrinkage: float = SHRINKAGE, ridge: float = RIDGE) -> QualityModel:
    """A model of rows ``x`` with labels ``y`` (0 or 1). A class without rows has the pooled mean and an even prior."""
    k = x.shape[1]
    centre, scale = (x.mean(axis=0), x.std(axis=0)) if len(x) else (np.zeros(k), np.ones(k))
    scale = np.where(scale > 1e-9, scale, 1.0)
    z = np.clip((x - centre) / scale, -CLIP, CLIP)
    parts = [z[y == c] for c in (0, 1)]
    means = np.stack([p.mean(axis=0) if len(p) else np.zeros(k) for p in parts])
    pooled = sum((p - m).T @ (p - m) for p, m in zip(parts, means)) / max(1, len(z)) if len(z) else np.eye(k)
    factors, offsets = [], []
    for p, m in zip(parts, means):
        own = (p - m).T @ (p - m) / max(1, len(p)) if len(p) > 1 else pooled
        root = np.linalg.cholesky((1 - shrinkage) * own + shrinkage * pooled + ridge * np.eye(k))
        factors.append(np.linalg.inv(root))
        offsets.append(-np.log(np.diag(root)).sum())
    return QualityModel(centre, scale, means, np.stack(factors), np.array(offsets), float(np.log((len(parts[1]) + 1) / (len(parts[0]) + 1))))


def with_discount(x: np.ndarray, y: np.ndarray) -> QualityModel:
    """A model of the rows, with the discount of short texts that judges rows left out best; the larger one of equals."""
    model, fold = fit_arrays(x, y), np.arange(len(x)) % FOLDS
    short = np.expm1(x[:, 0]) < FULL_WORDS[0]
    if not {0, 1} <= set(y[short].tolist()):
        return model
    loss = dict.fromkeys(FULL_WORDS, 0.0)
    for f in range(FOLDS):
        own, part = fit_arrays(x[fold != f], y[fold != f]), short & (fold == f)
        for words in FULL_WORDS:
            s = np.clip(replace(own, full_words=words).scores(x[part]), 1e-3, 1 - 1e-3)
            loss[words] -= np.log(np.where(y[part] == 1, s, 1 - s)).sum()
    return replace(model, full_words=min(FULL_WORDS, key=loss.get))


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = SAMPLE_DOCS) -> QualityModel:
    """A model of ``label_col`` from about ``sample`` labelled rows that may be learnt from, chosen by a hash of the id.

    Rows with a null label, or one that is not 0 or 1, teach nothing. A document with several labels counts once for each.
    """
    known = labels.filter(learning_rows(id_col) & F.col(label_col).isin(0, 1)).select(F.col(id_col).alias("__id"), F.col(label_col).cast("int").alias("__label"))
    known = bounded_sample(known, sample, "__id")
    # The sample is bounded by a parameter, so that it can be sent to each task that reads texts.
    rows = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).join(F.broadcast(known), "__id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_slices(batches, "__text"):
            x = statistics(part.column("__text").to_pylist())
            yield pa.RecordBatch.from_arrays([part.column("__label"), pa.array(list(x), pa.list_(pa.float64()))], ["label", "x"])

    got = rows.select("__label", "__text").mapInArrow(run, "label int, x array<double>").toArrow()
    x = np.array(got.column("x").to_pylist(), dtype=float).reshape(-1, len(STATISTICS))
    order = np.lexsort(x.T)  # sums don't depend on how the rows arrive
    return with_discount(x[order], np.array(got.column("label").to_pylist(), dtype=int)[order])


def score(docs: DataFrame, model: QualityModel, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """(id, score, predicted): the chance that each whole text is of class 1, and 1 if it reaches ``threshold``.

    Null and empty texts are scored as texts of which all statistics are 0: with any discount, the prior. Each row stands for itself, so repeated
    and null ids are kept. Other columns are left aside.
    """
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_slices(batches, "__text"):
            s = model.scores(statistics(part.column("__text").to_pylist()))
            yield pa.RecordBatch.from_arrays([part.column("__id"), pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["__id", "score", "predicted"])

    return docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).mapInArrow(run, f"__id {id_type}, score double, predicted int").withColumnRenamed("__id", id_col)


def accepted(docs: DataFrame, model: QualityModel, text_col: str = "text", least: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs``, unchanged, whose text scores ``least`` or more; a null text is scored as an empty one."""
    return rows_where(docs, text_col, lambda texts: model.scores(statistics(texts)) >= least)
