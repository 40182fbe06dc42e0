"""Toxicity by multiple-instance learning.

A text is a bag of sentences.  A sentence scores by a logistic model over hashed words and word beginnings, whose weights
are never negative, so that a long harmless sentence does not outweigh what it hides; the sentence
probabilities combine by noisy-or to that of the text, 1 - prod(1 - p).  Only labels of whole texts are used: the
gradient of the text's loss goes to each sentence in proportion to its own probability.  The same sentence scores
then locate what offends.  Labels, language, source and id are never inputs of a score.

The model is fitted on a bounded sample (``PER_CLASS`` documents of each class) in one task; every row is scored.
Defined results: null and empty texts have no sentence and score 0; without both classes among the labels all
scores are 0; repeated rows score alike; an empty table gives an empty table; extra columns are ignored;
texts of any length are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.llm.learning import labelled_sample, remainder, train_in_one_task
from snapdelta.llm.textscan import ALNUM, slabs, word_hashes, words
from snapdelta.ship import arrow_map

PER_CLASS = 2500
BITS = 18
PREFIXES = (4, 5)
EPOCHS = 16
RATE = 0.3
START = -4.0
#: pull of every weight towards nothing, in units of the gradient
SPARSE = 0.02
#: a feature counts if this many training texts have it; rarer ones would only be learnt by heart
LEAST_TEXTS = 5
ENDERS = np.zeros(256, bool)
ENDERS[[10, 33, 46, 63]] = True


def sentence_features(data: np.ndarray, offsets: np.ndarray):
    """Feature numbers (words x kinds), first word of each sentence, text of each sentence, word starts and ends."""
    starts, ends, first = words(data, offsets, ALNUM)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    breaks = np.flatnonzero(ENDERS[data])
    number = np.searchsorted(breaks, starts) + text
    heads = np.flatnonzero(np.append(True, number[1:] != number[:-1])) if len(number) else np.zeros(0, np.int64)
    kinds = [word_hashes(data, starts, ends)]
    for k in PREFIXES:
        kinds.append(word_hashes(data, starts, np.minimum(ends, starts + k)) ^ np.uint64(0x5BD1E995 * k))
    ids = (np.stack(kinds, axis=1) >> np.uint64(64 - BITS)).astype(np.int32) if len(starts) else np.zeros((0, 1 + len(PREFIXES)), np.int32)
    return ids, heads, text[heads] if len(heads) else heads, starts, ends


def train(batches: Iterator[pa.RecordBatch]) -> bytes:
    """Weights and bias as float32 bytes, by AdaGrad over the bags."""
    bags, ys, ws = [], [], []
    for batch in batches:
        ys += batch.column("y").to_pylist()
        ws += batch.column("weight").to_pylist()
        for lo, hi, data, offsets in slabs(batch.column("text")):
            ids, heads, text, _, _ = sentence_features(data, offsets)
            tail = np.append(heads, len(ids))
            cut = np.searchsorted(text, np.arange(hi - lo + 1))
            for r in range(hi - lo):
                own = tail[cut[r] : cut[r + 1] + 1]
                bags.append((ids[own[0] : own[-1]], own[:-1] - own[0]) if len(own) > 1 else (ids[:0], heads[:0]))
    model = np.zeros((1 << BITS) + 1, np.float32)
    model[-1] = START if {0, 1} <= set(ys) else -1e9
    spread_of = np.zeros(1 << BITS, np.int32)
    for ids, _ in bags:
        spread_of[np.unique(ids)] += 1
    known = np.append(spread_of >= min(LEAST_TEXTS, max(2, len(bags) // 100)), True)
    grown = np.full(len(model), 1e-3, np.float32)
    rng = np.random.default_rng(0)
    full = np.array([i for i, b in enumerate(bags) if len(b[1])], int)
    scale = np.mean(ws) if ws else 1.0
    for epoch in range(EPOCHS if model[-1] == START else 0):
        rng.shuffle(full)
        for at in range(0, len(full), 64):
            some = full[at : at + 64]
            ids = np.concatenate([bags[i][0] for i in some])
            base = np.cumsum([0, *(len(bags[i][0]) for i in some)])[:-1]
            heads = np.concatenate([bags[i][1] + b for i, b in zip(some, base, strict=True)])
            doc = np.repeat(np.arange(len(some)), [len(bags[i][1]) for i in some])
            z = np.add.reduceat(model[ids].sum(axis=1), heads) + model[-1]
            p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
            clean = np.bincount(doc, np.logaddexp(0, z), len(some))
            whole = np.clip(-np.expm1(-clean), 1e-7, 1.0)
            y = np.array([ys[i] for i in some])
            slope = np.where(y == 1, -(1 - whole) / whole, 1.0) * np.array([ws[i] for i in some]) / scale
            g = slope[doc] * p
            spread = np.repeat(g, np.diff(np.append(heads, len(ids))))
            flat, back = np.unique(ids.ravel(), return_inverse=True)
            grad = np.bincount(back, np.repeat(spread, ids.shape[1]), len(flat)) + SPARSE
            flat, grad = np.append(flat, len(model) - 1), np.append(grad, g.sum())
            keep = known[flat]
            flat, grad = flat[keep], grad[keep]
            grown[flat] += grad * grad
            model[flat] -= RATE * grad / np.sqrt(grown[flat])
            own = flat[:-1]
            model[own] = np.maximum(model[own], 0)  # words are evidence of toxicity or none
    return model.astype(np.float32).tobytes()


def score_toxicity(docs: DataFrame, labels: DataFrame, modulus: int = 5, held: int = 0, per_class: int = PER_CLASS) -> DataFrame:
    """doc_id, held_out, score, predicted and spans (code points of offending sentences) of every row."""
    model = train_in_one_task(labelled_sample(docs, labels, "toxic", modulus, held, per_class), train)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 2**BITS + 1 numbers

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = np.frombuffer(shared.value, np.float32)
        for batch in batches:
            scores, spans = [], []
            for lo, hi, data, offsets in slabs(batch.column("text")):
                ids, heads, text, starts, ends = sentence_features(data, offsets)
                n = hi - lo
                if not len(heads):
                    scores += [0.0] * n
                    spans += [[]] * n
                    continue
                z = np.add.reduceat(own[ids].sum(axis=1, dtype=np.float64), heads) + own[-1]
                scores += (-np.expm1(-np.bincount(text, np.logaddexp(0, z), n))).tolist()
                last = ends[np.append(heads[1:], len(ids)) - 1]
                where = [[] for _ in range(n)]
                for s in np.flatnonzero(z >= 0).tolist():
                    a = offsets[text[s]]
                    points = lambda x: int(np.count_nonzero((data[a:x] & 0xC0) != 0x80))  # noqa: B023, E731
                    where[text[s]].append(f"{points(starts[heads[s]])}:{points(last[s])}")
                spans += where
            value = pa.array(scores, pa.float64())
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    batch.column("held_out"),
                    value,
                    pa.compute.greater_equal(value, 0.5).cast(pa.int32()),
                    pa.array(spans, pa.list_(pa.string())),
                ],
                names=["doc_id", "held_out", "score", "predicted", "spans"],
            )

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (remainder(F.col("doc_id"), modulus) == held).alias("held_out"), "text")
    return rows.transform(arrow_map, run, "doc_id long, held_out boolean, score double, predicted int, spans array<string>")
