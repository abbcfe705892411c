"""Quality of texts: logistic regression on hashed word n-grams, trained by follow-the-regularised-leader.

Features are the n-grams (one and two tokens) of a text's words and runs of punctuation, and the
n-grams (one to three) of their shapes: capitals, digits, letter case, whether a word repeats one
of the words just before it, and punctuation as it stands. Each is hashed to one of 2^BITS weights and
counts with its relative frequency, so a score is one sparse dot product, 1 / (1 + exp(-w.x)).
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from .labelled import SAMPLE_ROWS, fitted, sample, scored
from .textvec import CLASSES, FOLD, groups, hashes, joined, mix, tokens, utf8

BITS = 18
PARTS, HELD = 5, 0
#: FTRL-proximal: learning rate, its smoothing, L1 and L2; passes over the sample; weight of a whole text's features.
ALPHA, BETA, L1, L2, PASSES, SCALE = 0.3, 1.0, 0.02, 0.5, 4, 12.0


def features(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Weight indices of all n-grams and the text that each is in, in no special order."""
    starts, ends, doc, kind = tokens(buf, offsets, CLASSES)
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    word = hashes(buf, starts, ends, FOLD)
    is_word = kind == 1
    upper = np.zeros(len(buf) + 1, np.int64)
    np.cumsum((buf >= 65) & (buf <= 90), out=upper[1:])
    digit = np.zeros(len(buf) + 1, np.int64)
    np.cumsum((buf >= 48) & (buf <= 57), out=digit[1:])
    capitals, length = upper[ends] - upper[starts], ends - starts
    shape = np.where(capitals == 0, 1, np.where((capitals == 1) & (length > 1), 2, 3)) + 4 * (digit[ends] > digit[starts])
    near = np.zeros(len(word), bool)
    for back in (1, 2):
        near[back:] |= (word[back:] == word[:-back]) & (doc[back:] == doc[:-back])
    shape = shape + 8 * near + 16 * (length > 12)
    shape = mix(np.where(is_word, shape.astype(np.uint64), word))
    found = []
    for stream, longest, salt in ((word, 2, 1), (shape, 3, 5)):
        for n in range(1, longest + 1):
            h, at = joined(stream, doc, n)
            found.append(((mix(h + np.uint64(salt * 16 + n)) >> np.uint64(64 - BITS)).astype(np.int64), doc[at]))
    return np.concatenate([x for x, _ in found]), np.concatenate([x for _, x in found])


def fit(texts: list, y: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Weights, the last one the bias; one label or none gives a constant score."""
    w, z, n = np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1)
    bias = 1 << bits
    rows = []
    for column in texts:
        buf, offsets = utf8(column)
        for a, b in groups(offsets):
            i, d = features(buf[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
            order = np.argsort(d, kind="stable")
            cuts = np.searchsorted(d[order], np.arange(b - a + 1))
            for k in range(b - a):
                ids, counts = np.unique(i[order[cuts[k] : cuts[k + 1]]], return_counts=True)
                total = counts.sum()
                rows.append((np.append(ids, bias).astype(np.int32), np.append(counts * (SCALE / max(total, 1)), 1.0).astype(np.float32)))
    turns = np.random.default_rng(11)
    for _ in range(PASSES):
        for r in turns.permutation(len(rows)):
            i, x = rows[r]
            zi, ni = z[i], n[i]
            l1 = np.where(i == bias, 0.0, L1)
            wi = np.where(np.abs(zi) <= l1, 0.0, -(zi - np.sign(zi) * l1) / ((BETA + np.sqrt(ni)) / ALPHA + L2))
            p = 1 / (1 + np.exp(-np.clip(wi @ x, -35, 35)))
            g = (p - y[r]) * x
            sigma = (np.sqrt(ni + g * g) - np.sqrt(ni)) / ALPHA
            z[i] += g - sigma * wi
            n[i] += g * g
            w[i] = wi
    l1 = np.full(len(w), L1)
    l1[bias] = 0
    return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((BETA + np.sqrt(n)) / ALPHA + L2)).astype(np.float32)


def scorer(w: np.ndarray):
    bias = len(w) - 1

    def score(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        out = np.empty(len(offsets) - 1)
        for a, b in groups(offsets):
            i, d = features(buf[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
            total = np.bincount(d, weights=w[i], minlength=b - a)
            size = np.bincount(d, minlength=b - a)
            out[a:b] = float(w[bias]) + SCALE * total / np.maximum(size, 1)
        return 1 / (1 + np.exp(-np.clip(out, -35, 35)))

    return score


def quality_scores(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """doc_id, held_out, score (0 to 1) and predicted of every row of ``docs``.

    Learned from at most ``rows`` labelled rows of the parts that are not held out. Null and empty
    texts get the score of the bias alone; null ids are scored and never held out; repeated rows
    are scored each; without labels every score is 0.5. Only doc_id and text are read.
    """
    return scored(docs, scorer(fitted(sample(docs, labels, "quality", PARTS, HELD, rows), fit)), PARTS, HELD)
