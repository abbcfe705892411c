"""Toxicity by multiple-instance learning: a text is a bag of sentences, of which one suffices.

A sentence's probability is logistic in its hashed words and their first bytes; a text's is the noisy-or
of its sentences, 1 - prod(1 - p). Only labels of texts are known; the weights maximise their
likelihood, and the sentences then show which of them offend.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .labelled import SAMPLE_ROWS, THRESHOLD, fitted, judgement, sample, with_scores
from .textvec import CLASSES, FOLD, groups, hashes, mix, tokens, utf8

BITS = 20
PARTS, HELD = 4, 2
#: A feature counts if that many texts of the sample have it. Follow-the-regularised-leader: passes, rate, smoothing, L1, L2; the bias's rate.
LEAST_TEXTS, PASSES, ALPHA, BETA, L1, L2, RATE = 4, 5, 0.8, 1.0, 1.0, 0.02, 0.1
#: Lengths in bytes of the beginnings of longer words that count as features too.
STEMS = (4, 6)
_ENDS = np.isin(np.arange(256), np.frombuffer(b".!?\n", np.uint8))
_WORDS = np.where(CLASSES == 1, 1, 0).astype(np.uint8)


def bags(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Feature of each word and stem, its sentence; each sentence's text and first byte. A sentence without words is none."""
    starts, ends, doc, _ = tokens(buf, offsets, _WORDS)
    if not len(starts):
        none = np.zeros(0, np.int64)
        return none, none, none, none
    h = hashes(buf, starts, ends, FOLD)
    mark = np.cumsum(_ENDS[buf])[starts] + doc
    new = np.append(True, mark[1:] != mark[:-1])
    sentence = np.cumsum(new) - 1
    shift = np.uint64(64 - BITS)
    feature, owner = [mix(h + np.uint64(1)) >> shift], [sentence]
    for n in STEMS:
        long = ends - starts > n
        feature.append(mix(hashes(buf, starts[long], starts[long] + n, FOLD) + np.uint64(n)) >> shift)
        owner.append(sentence[long])
    return np.concatenate(feature).astype(np.int64), np.concatenate(owner), doc[new], starts[new]


def fit(texts: list, y: np.ndarray) -> np.ndarray:
    """Weights, the last one the sentences' bias."""
    w = np.zeros((1 << BITS) + 1)
    w[-1] = -6.0
    if not len(y):
        w[-1] = -30.0
        return w.astype(np.float32)
    feature, sentence, doc, base, first = [], [], [], 0, 0
    often = np.zeros(1 << BITS, np.int64)
    for column in texts:
        buf, offsets = utf8(column)
        for a, b in groups(offsets):
            f, s, d, _ = bags(buf[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
            once = np.unique(s << BITS | f)  # by sentence, so the rows of a text stay together
            f, s = (once & ((1 << BITS) - 1)).astype(np.int32), (once >> BITS).astype(np.int32)
            if len(d):
                often += np.bincount(np.unique(d[s].astype(np.int64) << BITS | f) & ((1 << BITS) - 1), minlength=1 << BITS)
            feature.append(f)
            sentence.append(s + base)
            doc.append(d + first + a)
            base += len(d)
        first += len(column)
    feature, sentence, doc = np.concatenate(feature), np.concatenate(sentence), np.concatenate(doc)
    names = np.flatnonzero(often >= LEAST_TEXTS)
    code = np.full(1 << BITS, -1, np.int32)
    code[names] = np.arange(len(names))
    keep = code[feature] >= 0
    f, s = code[feature[keep]], sentence[keep]
    del feature, sentence
    at_doc = np.searchsorted(doc, np.arange(len(y) + 1))  # sentences of a text are together
    cuts = np.searchsorted(s, at_doc)
    start = np.log(max(y.mean(), 1e-3) / max(1.0, base / len(y)))
    z, n, bias, n_bias = np.zeros(len(names)), np.zeros(len(names)), start, 1.0
    turns = np.random.default_rng(8)
    for _ in range(PASSES):
        for k in turns.permutation(len(y)):
            lines = at_doc[k + 1] - at_doc[k]
            if not lines:
                continue
            i, row = f[cuts[k] : cuts[k + 1]], s[cuts[k] : cuts[k + 1]] - at_doc[k]
            zi, ni = z[i], n[i]
            wi = np.where(np.abs(zi) <= L1, 0.0, -(zi - np.sign(zi) * L1) / ((BETA + np.sqrt(ni)) / ALPHA + L2))
            odds = np.clip(np.bincount(row, weights=wi, minlength=lines) + bias, -30, 30)
            p = 1 / (1 + np.exp(-odds))
            clean = np.exp(-np.logaddexp(0, odds).sum())
            # the loss's slope in a sentence's log-odds
            slope = p * (-clean / max(1 - clean, 1e-9) if y[k] > 0 else 1.0)
            inner, which = np.unique(i, return_inverse=True)
            g = np.bincount(which, weights=slope[row])
            zu, nu = z[inner], n[inner]
            wu = np.where(np.abs(zu) <= L1, 0.0, -(zu - np.sign(zu) * L1) / ((BETA + np.sqrt(nu)) / ALPHA + L2))
            z[inner] = zu + g - (np.sqrt(nu + g * g) - np.sqrt(nu)) / ALPHA * wu
            n[inner] = nu + g * g
            total = slope.sum()
            n_bias += total * total
            bias -= RATE * total / np.sqrt(n_bias)
    v = np.where(np.abs(z) <= L1, 0.0, -(z - np.sign(z) * L1) / ((BETA + np.sqrt(n)) / ALPHA + L2))
    w[names], w[-1] = v, bias
    return w.astype(np.float32)


def sentence_log_odds(w: np.ndarray, buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    feature, sentence, doc, at = bags(buf, offsets)
    base = max(1, len(doc))
    order = np.flatnonzero(w[feature])
    once = np.unique(feature[order] * base + sentence[order])
    return np.clip(np.bincount(once % base, weights=w[once // base], minlength=len(doc))[: len(doc)] + w[-1], -30, 30), doc, at


def scorer(w: np.ndarray):
    def score(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        out = np.empty(len(offsets) - 1)
        for a, b in groups(offsets):
            z, doc, _ = sentence_log_odds(w, buf[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
            out[a:b] = -np.expm1(np.bincount(doc, weights=-np.logaddexp(0, z), minlength=b - a))
        return out

    return score


def judged(w: np.ndarray, buf: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Groups of texts a .. b - 1, with each sentence's probability, text (from a on), number in it, first byte and end byte there.

    A sentence reaches from its first word to the next sentence's first word (or the text's end).
    """
    for a, b in groups(offsets):
        base = offsets[a]
        z, doc, at = sentence_log_odds(w, buf[base : offsets[b]], offsets[a : b + 1] - base)
        ends = offsets[a + doc + 1] - base
        following = np.append(at[1:], ends[-1:])
        begin = offsets[a + doc] - base
        yield a, b, 1 / (1 + np.exp(-z)), doc, np.arange(len(doc)) - np.searchsorted(doc, doc), at - begin, np.minimum(following, ends) - begin


def toxicity_scores(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """doc_id, held_out, score (0 to 1) and predicted of every row of ``docs``; and which sentences say so: n_sentences, the worst
    one's number, first byte, end byte and own probability (null where there is none), and the numbers of all whose own probability is THRESHOLD or more.

    Learned from at most ``rows`` labelled rows of the parts that are not held out. Null, empty and
    wordless texts have no sentences and score 0; null ids are scored and never held out; repeated
    rows are scored each; of equally bad sentences the first is the worst; without labels scores are about 0. Only doc_id and text are read.
    """
    w = fitted(sample(docs, labels, "toxic", PARTS, HELD, rows), fit)
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "score", "n_sentences", "worst_sentence", "worst_first", "worst_last", "worst_score", "offending"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, p, doc, number, first, last in judged(w, *utf8(batch.column(1))):
                n = np.bincount(doc, minlength=b - a)
                score = -np.expm1(np.bincount(doc, weights=np.log1p(-np.minimum(p, 1 - 1e-16)), minlength=b - a))
                worst = np.full(b - a, -1)
                order = np.lexsort((-number, p))  # the last of a text's is its worst
                worst[doc[order]] = order
                none = worst < 0
                take = lambda x, t: pa.array(x[np.maximum(worst, 0)] if len(x) else np.zeros(b - a), t, mask=none)
                hit = np.flatnonzero(p >= THRESHOLD)
                lists = pa.ListArray.from_arrays(pa.array(np.searchsorted(doc[hit], np.arange(b - a + 1)).astype(np.int32)), pa.array(number[hit], pa.int32()))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(score), pa.array(n, pa.int32()), take(number, pa.int32()), take(first, pa.int64()), take(last, pa.int64()), take(p, pa.float64()), lists], names)

    schema = f"doc_id {kind}, score double, n_sentences int, worst_sentence int, worst_first long, worst_last long, worst_score double, offending array<int>"
    return judgement(docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, schema), PARTS, HELD)


def without_toxic(docs: DataFrame, labels: DataFrame, least: float = THRESHOLD, rows: int = SAMPLE_ROWS) -> DataFrame:
    """The rows of ``docs``, with all columns, whose score is below ``least``; scores as in toxicity_scores."""
    w = fitted(sample(docs, labels, "toxic", PARTS, HELD, rows), fit)
    name = "toxicity_score"
    while name in docs.columns:
        name = f"_{name}"
    return with_scores(docs, scorer(w), name).where(F.col(name) < least).drop(name)


def offending_sentences(docs: DataFrame, labels: DataFrame, least: float = THRESHOLD, rows: int = SAMPLE_ROWS) -> DataFrame:
    """The sentences whose own probability is at least ``least``: doc_id, sentence number, first byte, end byte, score, text.

    Bytes are those of the UTF-8 text. Texts without words have no sentences; an empty table gives no rows.
    """
    w = fitted(sample(docs, labels, "toxic", PARTS, HELD, rows), fit)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, offsets = utf8(batch.column(1))
            for a, _, p, doc, number, first, last in judged(w, buf, offsets):
                hit = np.flatnonzero(p >= least)
                base = offsets[a + doc[hit]]
                pieces = [bytes(buf[x:y]).decode("utf-8", "replace").strip() for x, y in zip((base + first[hit]).tolist(), (base + last[hit]).tolist())]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array(a + doc[hit])), pa.array(number[hit]), pa.array(first[hit]), pa.array(last[hit]), pa.array(p[hit]), pa.array(pieces, pa.string())],
                    ["doc_id", "sentence", "first", "last", "score", "text"],
                )

    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, sentence long, first long, last long, score double, text string")
