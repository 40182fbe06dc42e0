"""Quality classifier: random-indexing word vectors, pooled per document, and a two-layer network.

Every token (words, the shape of each word, a mark where a word repeats the one before) has a sparse random index vector
that follows from its hash.  A token's vector adds up the index vectors of its neighbours in the training texts, besides
its own; a document is the mean of its tokens' vectors.  A network with one hidden layer scores it; its
logits are divided by a temperature fitted on rows kept back from training, so that scores are probabilities.
Labels, language, source and id are never inputs of a score.

The model is fitted on a bounded sample (``PER_CLASS`` documents of each class) in one task; every row is scored.
Defined results: null and empty texts have the zero vector; without both classes among the labels all scores are
0.5; repeated rows score alike; an empty table gives an empty table; extra columns are ignored (``keep_good`` carries them, whatever
their names); texts of any length are scored whole.
"""

from __future__ import annotations

import io
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snapdelta.llm.learning import labelled_sample, remainder, train_in_one_task
from snapdelta.llm.names import carried, named, restored
from snapdelta.llm.textscan import SPACED, mix, slabs, word_hashes, words
from snapdelta.ship import arrow_map

PER_CLASS = 2500
BITS = 15
WIDTH = 48
SPIKES = 4
REACH = 2
HIDDEN = 24
ROUNDS = 300

#: class of a byte: 1 lower case or not ASCII, 2 upper case, 4 digit, 8 end of a sentence, 16 other punctuation
SHAPE = np.full(256, 16, np.uint8)
SHAPE[97:123] = SHAPE[128:] = 1
SHAPE[65:91] = 2
SHAPE[48:58] = 4
SHAPE[[33, 44, 46, 58, 59, 63]] = 8


def token_slots(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Slot of every token and, for each text, the index of its first token (one more at the end)."""
    starts, ends, first = words(data, offsets, SPACED)
    if not len(starts):
        return np.zeros(0, np.int64), first
    own = word_hashes(data, starts, ends)
    flags = np.zeros(len(starts), np.uint64)
    for bit in (1, 2, 4, 8, 16):
        run = np.concatenate(([0], np.cumsum((SHAPE[data] == bit).astype(np.int32))))
        flags |= ((run[ends] - run[starts]) > 0).astype(np.uint64) * np.uint64(bit)
    again = np.append(False, own[1:] == own[:-1])
    inner = np.zeros(len(starts), bool)
    inner[first[:-1][first[:-1] < len(starts)]] = True
    again &= ~inner
    mark = mix(flags * np.uint64(2) + again.astype(np.uint64) + np.uint64(0x51ED270B))
    both = np.stack([own, mark], axis=1).ravel()
    return (both >> np.uint64(64 - BITS)).astype(np.int64), first * 2


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """For each slot the places and signs of its spikes."""
    h = mix(np.arange(1, (1 << BITS) * SPIKES + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)).reshape(-1, SPIKES)
    return (h % np.uint64(WIDTH)).astype(np.int64), np.where(h >> np.uint64(63), 1.0, -1.0)


def context_vectors(texts: list[np.ndarray]) -> np.ndarray:
    """Vector of every slot, of length one: neighbours' index vectors and its own."""
    place, sign = index_vectors()
    total = np.zeros((1 << BITS) * WIDTH)
    for own in texts:
        for d in range(1, REACH + 1):
            if len(own) > d:
                for a, b in ((own[d:], own[:-d]), (own[:-d], own[d:])):
                    where = (a[:, None] * WIDTH + place[b]).ravel()
                    np.add.at(total, where, sign[b].ravel())
    total = total.reshape(-1, WIDTH)
    norm = np.linalg.norm(total, axis=1, keepdims=True)
    vectors = total / np.maximum(norm, 1)
    np.add.at(vectors, (np.repeat(np.arange(1 << BITS), SPIKES), place.ravel()), sign.ravel() / np.sqrt(SPIKES))
    return (vectors / np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-9)).astype(np.float32)


def pooled(slots: np.ndarray, first: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    """Mean token vector of every text, zero for texts without tokens."""
    n = np.diff(first)
    out = np.zeros((len(n), WIDTH))
    full = np.flatnonzero(n)
    if len(full):
        # A few thousand tokens at a time keep the gathered rows small.
        for at in range(0, len(full), 64):
            some = full[at : at + 64]
            a, z = first[some[0]], first[some[-1] + 1]
            out[some] = np.add.reduceat(vectors[slots[a:z]], first[some] - a, axis=0, dtype=np.float64)
        out[full] /= n[full, None]
    return out


def network(x: np.ndarray, y: np.ndarray, w: np.ndarray, seed: int = 0) -> list[np.ndarray]:
    """Two layers fitted by Adam to the weighted cross-entropy."""
    rng = np.random.default_rng(seed)
    net = [rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, HIDDEN**-0.5, HIDDEN), np.zeros(1)]
    first, second = [np.zeros_like(p) for p in net], [np.zeros_like(p) for p in net]
    w = w / w.sum()
    for t in range(1, ROUNDS + 1):
        h = np.tanh(x @ net[0] + net[1])
        p = 1 / (1 + np.exp(-np.clip(h @ net[2] + net[3], -30, 30)))
        g = w * (p - y)
        back = np.outer(g, net[2]) * (1 - h * h)
        grads = [x.T @ back + 1e-5 * net[0], back.sum(0), h.T @ g + 1e-5 * net[2], g.sum(keepdims=True)]
        for p_, g_, m, v in zip(net, grads, first, second, strict=True):
            m += 0.1 * (g_ - m)
            v += 0.001 * (g_ * g_ - v)
            p_ -= 0.02 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return net


def logits(x: np.ndarray, net: list[np.ndarray]) -> np.ndarray:
    return np.tanh(x @ net[0] + net[1]) @ net[2] + net[3]


def temperature(z: np.ndarray, y: np.ndarray, w: np.ndarray) -> float:
    """The divisor of the logits with the least weighted cross-entropy on rows kept back."""
    grid = np.exp(np.linspace(np.log(0.25), np.log(8), 60))
    loss = [np.sum(w * (np.logaddexp(0, z / t) - y * z / t)) for t in grid]
    return float(grid[int(np.argmin(loss))])


def train(batches: Iterator[pa.RecordBatch]) -> bytes:
    texts, ys, ws = [], [], []
    for batch in batches:
        ys += batch.column("y").to_pylist()
        ws += batch.column("weight").to_pylist()
        for lo, hi, data, offsets in slabs(batch.column("text")):
            slots, first = token_slots(data, offsets)
            texts += [slots[first[r] : first[r + 1]] for r in range(hi - lo)]
    y, w = np.array(ys, float), np.array(ws, float)
    vectors = context_vectors(texts)
    first = np.concatenate(([0], np.cumsum([len(t) for t in texts]))).astype(np.int64)
    x = pooled(np.concatenate([*texts, np.zeros(0, np.int64)]).astype(np.int64), first, vectors)
    mean, spread = (x.mean(0), x.std(0) + 1e-6) if len(x) else (np.zeros(WIDTH), np.ones(WIDTH))
    x = (x - mean) / spread
    if set(ys) >= {0, 1}:
        back = np.arange(len(y)) % 5 == 4
        net = network(x[~back], y[~back], w[~back])
        heat = temperature(logits(x[back], net), y[back], w[back]) if back.any() else 1.0
    else:
        net, heat = [np.zeros((WIDTH, HIDDEN)), np.zeros(HIDDEN), np.zeros(HIDDEN), np.zeros(1)], 1.0
    out = io.BytesIO()
    np.savez(out, vectors=vectors.astype(np.float16), mean=mean, spread=spread, heat=heat, **{f"p{i}": p for i, p in enumerate(net)})
    return out.getvalue()


def quality_model(docs: DataFrame, labels: DataFrame, modulus: int = 3, held: int = 1, per_class: int = PER_CLASS) -> bytes:
    return train_in_one_task(labelled_sample(docs, labels, "quality", modulus, held, per_class), train)


def with_scores(docs: DataFrame, model: bytes, columns: list[str | Column], score: str) -> DataFrame:
    """The named columns of every row and its probability of good quality as column ``score``."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 2**BITS vectors

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.load(io.BytesIO(shared.value))
        vectors, mean, spread, heat = (held[k] for k in ("vectors", "mean", "spread", "heat"))
        vectors = vectors.astype(np.float32)
        net = [held[f"p{i}"] for i in range(4)]
        for batch in batches:
            scores = []
            for _, _, data, offsets in slabs(batch.column("__text")):
                x = (pooled(*token_slots(data, offsets), vectors) - mean) / spread
                scores += (1 / (1 + np.exp(-np.clip(logits(x, net) / heat, -40, 40)))).tolist()
            names = [n for n in batch.schema.names if n != "__text"]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(scores, pa.float64())], names=[*names, score])

    rows = docs.select(*columns, F.col("text").alias("__text"))
    schema = rows.drop("__text").schema.add(score, "double")
    return rows.transform(arrow_map, run, schema)


def score_quality(docs: DataFrame, labels: DataFrame, modulus: int = 3, held: int = 1, per_class: int = PER_CLASS) -> DataFrame:
    """doc_id, held_out, score and predicted of every row."""
    model = quality_model(docs, labels, modulus, held, per_class)
    columns = [F.col("doc_id").cast("long").alias("doc_id"), (remainder(F.col("doc_id"), modulus) == held).alias("held_out")]
    return with_scores(docs, model, columns, "score").withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the classifier does not reject, with their own columns."""
    rows = carried(docs, named("text").alias("text"))
    scored = with_scores(rows, quality_model(docs, labels), ["row"], "quality")
    return restored(scored.filter("quality >= 0.5"), docs)
