"""Toxicity: a support vector machine on a subsequence string kernel with Nyström landmarks.

The kernel of two words sums over the three-letter subsequences they share, each weighed down by the letters it spans,
so gaps and inserted characters cost a little and not everything. Landmarks turn it into a short feature vector; as the
machine is linear in that, its decision over a word folds into one weight for each subsequence. A document is as toxic
as its worst word; letters set apart by blanks, and punctuation inside a word, are put together again first.
"""

from __future__ import annotations

import heapq
import re
import unicodedata
from collections import Counter
from zlib import crc32

import numpy as np
from pyspark.sql import DataFrame

from dagprobe.llm import labelled
from dagprobe.llm.common import process_cache

TRAIN_ROWS = 4000
LANDMARKS = 320
#: A word counts as one that makes texts toxic from a log-likelihood ratio of this plus the logarithm of the number of
#: words tested, if so large a share of its texts is toxic.
LEAST_EVIDENCE, LEAST_SHARE = 1.5, 0.9
#: Bounds of the machine's training set: words that make texts toxic (the strongest), usual words, other clean words (drawn
#: from a fixed seed), and clean words that come out as bad and join the next round. They bound the fit only; every word of
#: every text is scored.
MOST_BAD, MOST_USUAL, MOST_CLEAN, MOST_HARD = 2000, 800, 1500, 1000
DECAY, SPAN, WIDTH = 0.6, 6, 24
#: Codes of a word's two ends, which take part in subsequences like letters.
START, END = 28, 29
#: Pairs of distances between the three letters of a subsequence.
STEPS = [(a, b) for a in range(1, SPAN - 1) for b in range(1, SPAN - a)]
_KEEP = bytes(48 if chr(c).isdigit() else c if chr(c).isalpha() else 32 for c in range(128)) + bytes([32] * 128)
_DROP = bytes(c for c in range(33, 127) if not chr(c).isalnum())
_CODES = np.zeros(256, dtype=np.int64)
for _i, _c in enumerate(b"abcdefghijklmnopqrstuvwxyz"):
    _CODES[_c] = _i + 1
_CODES[ord("0")] = 27  # any digit
_RUNS = re.compile(rb"([a-z0])\1{2,}")
_LETTERS = re.compile(rb"(?<![^ ])(?:[a-z0] +){2,}[a-z0](?![^ ])")


class Letters(dict):
    """Code point -> letter from a to z for letters of other alphabets, blank for other signs, nothing for marks on letters."""

    def __missing__(self, c: int) -> str | None:
        if c < 128:
            out = chr(c)
        else:
            kind = unicodedata.category(chr(c))[0]
            out = None if kind == "M" else chr(97 + c * 7 % 26) if kind == "L" else "0" if kind == "N" else " "
        self[c] = out
        return out


_LETTERS_OF = Letters()


def words_of(text: str) -> set[bytes]:
    """Distinct folded words: accents off, letters of other alphabets each as one of a to z, lower case, punctuation inside a word gone, digits alike, a letter at most twice
    in a row, spelled-out words joined; longer ones in overlapping windows."""
    raw = text.encode() if text.isascii() else unicodedata.normalize("NFKD", text.casefold()).translate(_LETTERS_OF).encode()
    raw = _RUNS.sub(rb"\1\1", raw.lower().translate(_KEEP, _DROP))
    words = set(raw.split())
    words.update(_RUNS.sub(rb"\1\1", m.replace(b" ", b"")) for m in _LETTERS.findall(raw))
    for w in [w for w in words if len(w) > WIDTH]:
        words.discard(w)
        words.update(w[i : i + WIDTH] for i in range(0, len(w) - WIDTH // 2, WIDTH // 2))
    return words


def letters(words: list[bytes]) -> np.ndarray:
    """Codes of each word between its two ends, zeros after."""
    out = np.zeros((len(words), WIDTH + 2), dtype=np.int64)
    out[:, 0] = START
    out[:, 1:-1] = _CODES[np.array(words, dtype=f"S{WIDTH}").view(np.uint8).reshape(len(words), WIDTH)]
    out[np.arange(len(words)), (out > 0).sum(axis=1)] = END
    return out


def occurrences(codes: np.ndarray):
    """For each pair of distances the subsequence at each place of each word (0 where the word ends before), and its weight."""
    for a, b in STEPS:
        last = codes.shape[1] - a - b
        x, y, z = codes[:, :last], codes[:, a : a + last], codes[:, a + b :]
        yield np.where((x > 0) & (y > 0) & (z > 0), (x << 10) + (y << 5) + z, 0), DECAY ** (a + b + 1)


def lengths(codes: np.ndarray) -> np.ndarray:
    """The norm that each word's occurrences give it."""
    return np.sqrt(sum((at > 0).sum(axis=1) * weight**2 for at, weight in occurrences(codes))) + 1e-9


def vectors(codes: np.ndarray) -> np.ndarray:
    """Explicit feature vectors of a few words (landmarks)."""
    out = np.zeros((len(codes), 32 * 1024), dtype=np.float32)
    for at, weight in occurrences(codes):
        np.add.at(out, (np.arange(len(codes))[:, None], at), weight)
    out[:, 0] = 0
    return (out / lengths(codes)[:, None]).astype(np.float32)


def against(codes: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Products of each word's feature vector with a column or with each column of a table."""
    total = sum(table[at].sum(axis=1) * weight for at, weight in occurrences(codes))
    norm = lengths(codes)
    return total / (norm if total.ndim == 1 else norm[:, None])


def support_vector_machine(x: np.ndarray, y: np.ndarray, cost: np.ndarray, passes: int = 15) -> np.ndarray:
    """Linear machine with hinge loss by dual coordinate descent; the bias is the last feature."""
    x = np.hstack([x, np.ones((len(x), 1))])
    alpha, w, norm = np.zeros(len(x)), np.zeros(x.shape[1]), (x * x).sum(axis=1)
    order = np.random.default_rng(5)
    for _ in range(passes):
        for i in order.permutation(len(x)):
            new = min(max(alpha[i] - (y[i] * (w @ x[i]) - 1) / norm[i], 0.0), cost[i])
            if new != alpha[i]:
                w += (new - alpha[i]) * y[i] * x[i]
                alpha[i] = new
    return w


def platt(g: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and intercept of the logistic curve through decisions and labels, by Newton steps with a little regularisation."""
    theta = np.array([1.0, 0.0])
    x = np.stack([g, np.ones_like(g)], axis=1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ theta, -35, 35)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(2), x.T @ (p - y) + 1e-2 * theta * [1, 0])
        theta -= np.clip(step, -2, 2)
    return float(theta[0]), float(theta[1])


def train(texts: list[str], labels: list[int]) -> dict:
    """Learns from labelled texts which words make them toxic, then the machine on those words, then the curve on documents."""
    bags = [words_of(t) for t in texts]
    # Copies of a text speak once: texts that share the two first of their longer words, by hash, count as one.
    families: dict[tuple, tuple[set, set]] = {}
    for k, (bag, y) in enumerate(zip(bags, labels, strict=True)):
        first = heapq.nsmallest(2, (crc32(w) for w in bag if len(w) >= 8))
        families.setdefault(tuple(first) if len(first) == 2 else (k,), (set(), set()))[y].update(bag)
    seen, n = [Counter(), Counter()], [1, 1]
    for pair in families.values():
        for y in (0, 1):
            seen[y].update(pair[y])
            n[y] += bool(pair[y])
    share = n[1] / (n[0] + n[1])

    def evidence(w: bytes) -> float:
        """Log-likelihood ratio of the word's share of toxic texts against theirs of all; so rare words don't enter by chance."""
        t, c = seen[1][w], seen[0][w]
        p = t / (t + c)
        return (t * np.log(p / share) + (c * np.log((1 - p) / (1 - share)) if c else 0.0)) if p > max(share, LEAST_SHARE) else 0.0

    weighed = {w: evidence(w) for w, c in seen[1].items() if c >= 3 and len(w) >= 3}
    bad = sorted((w for w in weighed if weighed[w] > LEAST_EVIDENCE + np.log(len(weighed))), key=lambda w: (-weighed[w], w))
    flat = {"weights": np.zeros(32 * 1024, dtype=np.float32), "bias": 0.0, "curve": (0.0, -2.0)}
    if not bad or 0 not in labels:
        return flat
    known, bad = set(bad), bad[:MOST_BAD]
    rng = np.random.default_rng(11)
    clean = sorted(w for w in seen[0] if w not in known and len(w) >= 3)
    usual = sorted(clean, key=lambda w: (-seen[0][w], w))[:MOST_USUAL]
    good = sorted(set(usual) | {clean[i] for i in rng.integers(0, len(clean), MOST_CLEAN)})
    hard: list[bytes] = []
    for _ in range(3):
        # Landmarks: the words that speak most for toxicity, the clean ones most like them, and usual ones.
        marks = bad[: LANDMARKS // 2] + hard[: LANDMARKS * 3 // 8]
        marks = list(dict.fromkeys(marks + usual[: LANDMARKS - len(marks)]))
        basis = vectors(letters(marks))
        values, axes = np.linalg.eigh((basis @ basis.T).astype(np.float64))
        table = (basis.T @ (axes / np.sqrt(np.maximum(values, 1e-4))).astype(np.float32)).astype(np.float32)
        words = bad + good
        x = np.vstack([vectors(letters(words[i : i + 256])) @ table for i in range(0, len(words), 256)]).astype(np.float64)
        y = np.array([1.0] * len(bad) + [-1.0] * len(good))
        weight = np.array([seen[1][w] for w in bad] + [1.0] * len(good))
        w = support_vector_machine(x, y, 4.0 * np.where(y > 0, np.minimum(weight / 3, 5), 1.0))
        model = {"weights": (table @ w[:-1].astype(np.float32)).astype(np.float32), "bias": float(w[-1])}
        # Clean words that come out as bad join the next round.
        value = decisions(model, clean)
        worst = [clean[i] for i in np.argsort(-value, kind="stable")[:MOST_HARD] if value[i] > -1]
        hard = list(dict.fromkeys(worst[:150] + hard))
        good = sorted(set(good) | set(worst))
    table_of = dict(zip(clean + bad, np.concatenate([value, decisions(model, bad)]).tolist(), strict=True))
    rest = sorted({w for bag in bags for w in bag if w not in table_of})
    table_of.update(zip(rest, decisions(model, rest).tolist(), strict=True))
    g = np.array([max((table_of[w] for w in bag), default=-3.0) for bag in bags])
    model["curve"] = platt(np.clip(g, -4, 4), np.array(labels, dtype=float))
    return model


def decisions(model: dict, words: list[bytes]) -> np.ndarray:
    out = [against(letters(words[i : i + 2048]), model["weights"]) for i in range(0, len(words), 2048)]
    return np.concatenate([*out, np.empty(0)]).astype(np.float64) + model["bias"]


def score_with(model: dict, texts: list[str], known: dict[bytes, float]) -> list[float]:
    """Scores of texts by their worst word; the decisions over words are remembered up to a bound."""
    bags = [words_of(t) for t in texts]
    new = list(set().union(*bags).difference(known))
    if len(known) + len(new) > 500_000:
        known.clear()
        new = list(set().union(*bags))
    known.update(zip(new, decisions(model, new).tolist(), strict=True))
    slope, shift = model["curve"]
    g = np.array([max(map(known.__getitem__, bag), default=-3.0) for bag in bags])
    return (1 / (1 + np.exp(-(slope * np.clip(g, -4, 4) + shift)))).tolist()


def toxicity(docs: DataFrame, labels: DataFrame, label: str = "toxic", threshold: float = 0.7, most: int = TRAIN_ROWS) -> DataFrame:
    """docs(doc_id, text, ...), labels(doc_id, toxic) -> doc_id, held_out, score, predicted. One row for each input row.

    A null or empty text scores as one whose words are all harmless. The model learns from at most `most` rows of
    either label, drawn by hash; null labels are left out, the higher of two labels of one doc_id holds; without toxic
    and clean rows every text scores low. Texts are read whole, in every alphabet (other letters than a to z each count as
    one of them); columns but doc_id and text are never inputs. An empty table gives no rows.
    """
    model = labelled.fitted(labelled.training_rows(docs, labels, label, most), train)
    if model is None:
        model = train([], [])
    sent = docs.sparkSession.sparkContext.broadcast(model)  # 130 kB, whatever the input
    name = f"word_decisions_{sent.id if hasattr(sent, 'id') else id(model)}_{hash(model['weights'].tobytes())}"
    return labelled.scored(docs, lambda texts: score_with(sent.value, texts, process_cache(name, dict)), threshold)
