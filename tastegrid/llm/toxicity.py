"""Toxicity by a convolutional text classifier in numpy.

Words are hashed into an embedding table; filters of several widths run over a text, the maximum of each is taken over the
whole text, and a linear layer gives the score. It is trained on the driver by Adam on a bounded sample of labelled rows, with
words dropped at random; only maxima carry gradients, so a step touches few rows of the table. Scores are calibrated on a
part of the sample that training does not see, and a threshold is chosen there for each language. Language, source, labels and
ids are never inputs of a score.

Scoring folds embeddings and filters into one table of bounded size, which is broadcast; texts run through it in blocks
of words, so memory does not grow with a text.

Style: mapInArrow for scoring, numpy for training. No shuffle of documents; the labelled sample is joined as the small side.

Defined cases. Null or empty text: the score of an empty text, from the bias alone. Rows without label, with a null label or with
a null doc_id are scored and not learned from; a doc_id with both labels counts as toxic. Repeated rows get equal scores. An empty table gives an empty table; without
both classes among the labels every score is the (smoothed) share of toxic rows. Extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .pieces import Cache
from .shared import map_arrow

#: Rows learned from at most, of each class, and characters of a text to be learned from (longer ones are scored only); the share of them kept for calibration is one in CALIBRATE.
MOST_TOXIC, MOST_CLEAN, MOST_CHARS = 3000, 3000, 40_000
CALIBRATE = 5
#: Size of the model: embedding rows and width, filter widths, filters of each width.
BUCKETS, DIM, WIDTHS, FILTERS = 1 << 16, 12, (1, 2, 3), 16
#: Words must stand in so many sample texts to have an embedding of their own.
LEAST_TEXTS = 3
EPOCHS, BATCH, RATE, DROP = 12, 32, 0.02, 0.15
#: Words scored at a time, and entries of a generation of the word cache.
BLOCK, CACHED = 8192, 300_000
#: Score from which a text is called toxic, and the fold of rows that is held out.
CUT, FOLDS, HELD_OUT = 0.3, 4, 2
PUNCTUATION = "".join(chr(c) for c in range(33, 127) if not chr(c).isalnum()) + "«»“”‘’„…–—¿¡"


def buckets_of(words: list[str]) -> list[int]:
    """Bucket of each word in lower case, without punctuation at its ends."""
    return [1 + zlib.crc32(w.strip(PUNCTUATION).encode("utf-8", "surrogatepass")) % (BUCKETS - 1) for w in words]


_known = Cache(CACHED)


def ids_of(texts: list[str]) -> list[np.ndarray]:
    """Bucket ids of each text's words."""
    split = [t.lower().split() for t in texts]
    known = _known.fill(set().union(*split), buckets_of)
    return [np.fromiter(map(known.__getitem__, w), dtype=np.int32, count=len(w)) for w in split]


@dataclass
class Model:
    table: np.ndarray  # (BUCKETS, FILTERS * sum(WIDTHS)): embeddings times filters
    offset: np.ndarray  # (FILTERS * len(WIDTHS),): biases of the filters
    weight: np.ndarray
    bias: float
    slope: float = 1.0
    shift: float = 0.0
    thresholds: dict[str, float] = field(default_factory=dict)

    def pooled(self, ids: np.ndarray) -> np.ndarray:
        """Maxima of all filters over a text, block by block with the overlap that the widths need."""
        best = np.zeros(len(WIDTHS) * FILTERS, dtype=np.float32)
        over = max(WIDTHS) - 1
        for k in range(0, max(len(ids), 1), BLOCK):
            rows = self.table[ids[k : k + BLOCK + over]]
            at = 0
            for j, w in enumerate(WIDTHS):
                n = len(rows) - w + 1
                if n > 0:
                    out = rows[:n, at : at + FILTERS]
                    for s in range(1, w):
                        out = out + rows[s : s + n, at + s * FILTERS : at + (s + 1) * FILTERS]
                    own = slice(j * FILTERS, (j + 1) * FILTERS)
                    best[own] = np.maximum(best[own], out.max(axis=0) + self.offset[own])
                at += w * FILTERS
        return best

    def score(self, texts: list[str]) -> np.ndarray:
        raw = np.array([float(self.pooled(i) @ self.weight) + self.bias for i in ids_of(texts)])
        return 1 / (1 + np.exp(-np.clip(self.slope * raw + self.shift, -40, 40)))


def constant(share: float) -> Model:
    n = len(WIDTHS) * FILTERS
    return Model(np.zeros((BUCKETS, FILTERS * sum(WIDTHS)), np.float32), np.zeros(n, np.float32), np.zeros(n, np.float32), float(np.log(share / (1 - share))))


def train(texts: list[str], labels: np.ndarray, langs: list[str | None], share: float, seed: int = 11) -> Model:
    """A model from sample texts and 0/1 labels; share: of toxic rows among all that may be learned from."""
    rng = np.random.default_rng(seed)
    ids = ids_of(texts)
    seen = np.zeros(BUCKETS, dtype=np.int32)
    for i in ids:
        seen[np.unique(i)] += 1
    ids = [np.where(seen[i] >= LEAST_TEXTS, i, 0).astype(np.int32) for i in ids]
    order = rng.permutation(len(ids))
    held, fit = order[: len(ids) // CALIBRATE], order[len(ids) // CALIBRATE :]
    emb = rng.normal(0, 0.1, (BUCKETS, DIM)).astype(np.float32)
    emb[seen < LEAST_TEXTS] = 0
    filters = [rng.normal(0, 1 / np.sqrt(w * DIM), (w * DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
    n_out = len(WIDTHS) * FILTERS
    offset, weight, bias = np.zeros(n_out, np.float32), rng.normal(0, 0.3, n_out).astype(np.float32), np.zeros(1, np.float32)
    dense = [*filters, offset, weight, bias]
    first, second = [np.zeros_like(p) for p in dense], [np.zeros_like(p) for p in dense]
    emb_square = np.zeros((BUCKETS, 1), np.float32)
    step = 0
    for _ in range(EPOCHS):
        for k in range(0, len(fit), BATCH):
            step += 1
            some = fit[k : k + BATCH]
            grads, touched, moves = [np.zeros_like(p) for p in dense], [], []
            for d in some:
                x = ids[d]
                x = x[rng.random(len(x)) >= DROP]
                if len(x) < max(WIDTHS):
                    x = np.concatenate((x, np.zeros(max(WIDTHS) - len(x), np.int32)))
                e, pooled, wins = emb[x], np.zeros(n_out, np.float32), []
                for j, w in enumerate(WIDTHS):
                    n = len(x) - w + 1
                    part = e[:n] @ filters[j][:DIM]
                    for s in range(1, w):
                        part = part + e[s : s + n] @ filters[j][s * DIM : (s + 1) * DIM]
                    top = part.argmax(axis=0)
                    wins.append(top)
                    pooled[j * FILTERS : (j + 1) * FILTERS] = part[top, np.arange(FILTERS)]
                pooled = pooled + offset
                alive = pooled > 0
                active = np.where(alive, pooled, 0)
                z = float(active @ weight + bias[0])
                err = np.float32((1 / (1 + np.exp(-np.clip(z, -40, 40))) - labels[d]) / len(some))
                grads[-1][0] += err
                grads[-2] += err * active
                back = err * weight * alive
                grads[-3] += back
                for j, w in enumerate(WIDTHS):
                    g = back[j * FILTERS : (j + 1) * FILTERS]
                    for s in range(w):
                        at = x[wins[j] + s]
                        rows = filters[j][s * DIM : (s + 1) * DIM]
                        grads[j][s * DIM : (s + 1) * DIM] += emb[at].T * g
                        touched.append(at)
                        moves.append((rows * g).T)
            for p, g, a, b in zip(dense, grads, first, second):
                a += 0.1 * (g - a)
                b += 0.001 * (g * g - b)
                p -= RATE * 0.3 * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-8)
            at, inverse = np.unique(np.concatenate(touched), return_inverse=True)
            g = np.zeros((len(at), DIM), np.float32)
            np.add.at(g, inverse, np.concatenate(moves))
            emb_square[at] += (g * g).mean(axis=1, keepdims=True)
            emb[at] -= RATE * 2 * g / (np.sqrt(emb_square[at]) + 1e-6)
            emb[0] = 0
        fit = rng.permutation(fit)
    emb[seen < LEAST_TEXTS] = 0
    table = np.concatenate([emb @ filters[j][s * DIM : (s + 1) * DIM] for j, w in enumerate(WIDTHS) for s in range(w)], axis=1)
    model = Model(table.astype(np.float32), offset, weight, float(bias[0]))
    raw = np.array([float(model.pooled(ids[d]) @ weight) + model.bias for d in held])
    model.slope, model.shift = platt(raw, labels[held])
    part = float(labels.mean())
    model.shift += np.log(share / (1 - share)) - np.log(part / (1 - part))
    scores = 1 / (1 + np.exp(-np.clip(model.slope * raw + model.shift, -40, 40)))
    model.thresholds = thresholds(scores, labels[held], [langs[d] for d in held])
    return model


def platt(raw: np.ndarray, labels: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a logistic curve through raw scores, by Newton steps with a little damping."""
    a, b, y = 1.0, 0.0, labels.astype(float)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * raw + b, -40, 40)))
        w = p * (1 - p) + 1e-6
        g = np.array([((p - y) * raw).sum() + 0.5 * (a - 1), (p - y).sum()])
        h = np.array([[(w * raw * raw).sum() + 0.5, (w * raw).sum()], [(w * raw).sum(), w.sum() + 1e-3]])
        move = np.linalg.solve(h, g)
        a, b = a - np.clip(move[0], -1, 1), b - np.clip(move[1], -1, 1)
    return float(max(a, 0.1)), float(b)


def thresholds(scores: np.ndarray, labels: np.ndarray, langs: list[str | None]) -> dict[str, float]:
    """For each language with both classes, the threshold of the best F1 on calibration rows."""
    out = {}
    for lang in sorted({x for x in langs if x is not None}):
        own = np.array([x == lang for x in langs])
        s, y = scores[own], labels[own]
        if 0 < y.sum() < len(y):
            order = np.argsort(-s)
            hits = np.cumsum(y[order])
            f1 = 2 * hits / (np.arange(1, len(y) + 1) + y.sum())
            k = int(f1.argmax())
            out[lang] = float((s[order][k] + (s[order][k + 1] if k + 1 < len(y) else 0.0)) / 2)
    return out


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == HELD_OUT, F.lit(False))


def learn(docs: DataFrame, labels: DataFrame) -> Model:
    """A model from the labelled rows outside the held-out fold. The sample: of each class the rows of smallest hash."""
    usable = labels.select(F.col("doc_id").cast("long").alias("_id"), F.col("toxic").cast("int").alias("y")).filter(F.col("y").isin(0, 1) & F.col("_id").isNotNull() & ~held_out(F.col("_id"))).groupBy("_id").agg(F.max("y").alias("y"))
    counts = {r["y"]: r["n"] for r in usable.groupBy("y").agg(F.count("*").alias("n")).collect()}
    n = [counts.get(0, 0), counts.get(1, 0)]
    share = (n[1] + 0.5) / (sum(n) + 1)
    take = lambda y, most: usable.filter(F.col("y") == y).orderBy(F.xxhash64("_id"), "_id").limit(most)
    sample = take(1, MOST_TOXIC).unionByName(take(0, MOST_CLEAN))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    found = texts.join(F.broadcast(sample), F.col("doc_id") == F.col("_id")).filter(F.coalesce(F.length("text"), F.lit(0)) <= MOST_CHARS)
    one = F.min(F.struct(F.xxhash64("text").alias("h"), "text", "lang", "y")).alias("x")  # of rows that repeat a doc_id
    rows = found.groupBy("doc_id").agg(one).select("doc_id", "x.text", "x.lang", "x.y").toArrow().sort_by("doc_id")
    y = np.array(rows.column("y").to_pylist(), dtype=np.float32)
    if min(n) == 0 or not 0 < y.sum() < len(y) or len(y) < 4 * CALIBRATE:
        return constant(share)
    return train([t or "" for t in rows.column("text").to_pylist()], y, rows.column("lang").to_pylist(), share)


def toxicity(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, held_out, score, predicted, lang_threshold, lang_toxic): the last two by the language's own threshold."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                some = batch.slice(k, 512)
                scores = own.score([t or "" for t in some.column(2).to_pylist()])
                cuts = np.array([own.thresholds.get(x, CUT) for x in some.column(3).to_pylist()])
                arrays = [some.column(0), some.column(1), pa.array(scores), pa.array((scores >= CUT).astype(np.int32)), pa.array(cuts), pa.array((scores >= cuts).astype(np.int32))]
                yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "held_out", "score", "predicted", "lang_threshold", "lang_toxic"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    return map_arrow(rows, run, "doc_id long, held_out boolean, score double, predicted int, lang_threshold double, lang_toxic int")
