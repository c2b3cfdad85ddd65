"""Quality classifier: logistic regression on hashed word n-grams, trained with follow-the-regularised-leader updates.

Features are words, pairs of words, and pairs of word shapes, where a word that repeats the one before it is a pair of
its own. A feature's value is its share of the text's n-grams, so long and short texts weigh alike.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame

from dagprobe.llm import labelled
from dagprobe.llm.common import process_cache

BITS = 18
#: At most so many training rows of either label.
TRAIN_ROWS = 3000
SCALE = 12.0
_SPLIT = re.compile(r"[^\W\d_]+|\d+|[^\w\s]+|_+").findall
_SAME = 0x5BD1E995


class WordCodes(dict):
    """word -> its hash in the low 32 bits and its shape above them."""

    def __missing__(self, word: str) -> int:
        import xxhash

        first = word[0]
        if first.isalpha():
            shape = 1 if word.islower() else 2 if len(word) > 1 and word.isupper() else 3 if word[1:].islower() else 4
        else:
            shape = 5 if first.isdigit() else 6 + min(len(word), 4) + 5 * (word == first * len(word)) if first not in ".,;:?'\"()-" else 16 + min(len(word), 2)
        code = shape << 32 | xxhash.xxh32_intdigest(word.lower())
        if len(self) >= 400_000:
            self.clear()
        self[word] = code
        return code


def features(text: str, codes: dict) -> np.ndarray:
    """Indices of all n-grams of a text, with repeats."""
    words = _SPLIT(text)
    if not words:
        return np.empty(0, dtype=np.int64)
    code = np.fromiter(map(codes.__getitem__, words), dtype=np.uint64, count=len(words))
    word, shape = code & np.uint64(0xFFFFFFFF), code >> np.uint64(32)
    same = word[1:] == word[:-1]
    pair = np.where(same, np.uint64(_SAME), (word[:-1] * np.uint64(0x9E3779B97F4A7C15) + word[1:] * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(24))
    shapes = (shape[:-1] * np.uint64(64) + shape[1:]) * np.uint64(2) + same
    top = np.uint64((1 << BITS) - 1)
    # Shapes are few: they have the lowest places for themselves, whatever words share them.
    return np.concatenate([word & top, pair & top, shapes & np.uint64(8191)]).astype(np.int64)


def train(texts: list[str], labels: list[int], passes: int = 3, alpha: float = 0.3, beta: float = 0.1, l1: float = 0.002, l2: float = 0.5) -> np.ndarray:
    """Weights (the last is the intercept) by per-coordinate follow-the-regularised-leader steps on the logistic loss."""
    size = (1 << BITS) + 1
    z, n = np.zeros(size), np.zeros(size)
    codes = WordCodes()
    rows = []
    for text in texts:
        f = features(text, codes)
        at, counts = np.unique(f, return_counts=True)
        rows.append((np.append(at, size - 1), np.append(counts * (SCALE / max(1, len(f))), 1.0)))
    # Either label counts as half of the loss, then the intercept moves back to the labels' shares.
    share = min(max(float(np.mean(labels)) if labels else 0.5, 1e-3), 1 - 1e-3)
    weight = (0.5 / (1 - share), 0.5 / share)

    def leader(at: np.ndarray) -> np.ndarray:
        zz = z[at]
        w = -(zz - np.sign(zz) * l1) / ((beta + np.sqrt(n[at])) / alpha + l2)
        w[np.abs(zz) <= l1] = 0
        return w

    for _ in range(passes):
        for (at, x), y in zip(rows, labels, strict=True):
            w = leader(at)
            p = 1 / (1 + np.exp(-np.clip(w @ x, -35, 35)))
            g = weight[y] * (p - y) * x
            sigma = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / alpha
            z[at] += g - sigma * w
            n[at] += g * g
    weights = leader(np.arange(size))
    return weights.astype(np.float32)


def score_with(weights: np.ndarray, texts: list[str], codes: dict) -> list[float]:
    """Sparse dot products through the logistic function."""
    out = []
    for text in texts:
        f = features(text, codes)
        value = float(weights[-1]) + (SCALE * float(weights[f].mean(dtype=np.float64)) if len(f) else 0.0)
        out.append(float(1 / (1 + np.exp(-np.clip(value, -35, 35)))))
    return out


def quality(docs: DataFrame, labels: DataFrame, label: str = "quality", threshold: float = 0.5, most: int = TRAIN_ROWS) -> DataFrame:
    """docs(doc_id, text, ...), labels(doc_id, quality) -> doc_id, held_out, score, predicted. One row for each input row; an empty table gives none.

    A null or empty text has no n-grams and gets the intercept's score. The model learns from at most `most` rows of
    either label, drawn by hash; null labels are left out, the higher of two labels of one doc_id holds. Without any
    training row every score is 0.5. Texts are read whole; columns but doc_id and text are never inputs.
    """
    model = labelled.fitted(labelled.training_rows(docs, labels, label, most), train)
    if model is None:
        model = np.zeros((1 << BITS) + 1, dtype=np.float32)
    sent = docs.sparkSession.sparkContext.broadcast(model)  # 1 MB, whatever the input
    return labelled.scored(docs, lambda texts: score_with(sent.value, texts, process_cache("word_codes", WordCodes)), threshold)
