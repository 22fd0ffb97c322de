"""Quality classifier: a factorisation machine over hashed words, text structure and metadata.

score = sigmoid(w0 + sum w_i x_i + 1/2 sum_f ((sum v_if x_i)^2 - sum v_if^2 x_i^2)): the pairwise part of rank
RANK costs time in proportion to the features of a document.  Distinct lower-cased words share BUCKETS slots and
weigh 1/sqrt(their number); structure counts and n_chars have a slot each.  The machine is trained in NumPy by
AdaGrad on at most SAMPLE labelled rows, chosen by key hash, of at most MOST_WORDS distinct words each, so what the
driver gets has a bound of 2 * SAMPLE * MOST_WORDS bytes; every document of any length is scored whole.

Defined results: null or empty text is scored from its structure alone; a null n_chars counts as 0 and has a
slot of its own; labels with a null key or label are left out, of repeated labels of one key the smallest
counts; without labels every score is 0.5; rows and other columns are kept one for one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K

BUCKETS = 1 << 14
RANK = 8
#: Most labelled rows that the machine is trained on.
SAMPLE = 6_000
#: Most distinct words of a text that the machine is trained on.
MOST_WORDS = 16_000
EPOCHS = 12
STEP = 0.08
DECAY = 1e-4
ACCEPT = 0.3

_CLASSES = {
    "upper": [*range(65, 91)],
    "digit": [*range(48, 58)],
    "symbol": [ord(c) for c in "#*$%&|<>"],
    "stop": [ord(c) for c in ".!?"],
    "comma": [ord(c) for c in ",;:"],
    "mark": [ord(c) for c in "@/\\_=+~^`{}[]()\"'-"],
    "line": [10],
    "wide": [*range(192, 256)],
}
#: Slots of the structure features, after those of the words.
STRUCTURE = ["words", "bytes", "mean_word", "longest_word", "distinct", "twice", "windows", "lines", *_CLASSES, "n_chars", "no_n_chars"]
SLOTS = BUCKETS + len(STRUCTURE)


def features(data: np.ndarray, off: np.ndarray, n_chars: np.ndarray, no_chars: np.ndarray):
    """(word slots, their running counts, dense structure matrix) of the documents of a slab."""
    low = K.LOWER[data]
    starts, ends, first = K.word_spans(low, off, K.VISIBLE)
    words = K.Rolling(low).of(starts, ends)
    n = np.diff(first)
    doc = K.owner(first)
    order = K.by_doc(words, doc)
    w, d = words[order], doc[order]
    fresh = np.ones(len(w), bool)
    fresh[1:] = (w[1:] != w[:-1]) | (d[1:] != d[:-1])
    slots = (w[fresh] & K.U64(BUCKETS - 1)).astype(np.int64)
    before = np.searchsorted(d[fresh], np.arange(len(off))).astype(np.int64)
    distinct = np.diff(before)
    most = np.maximum(n, 1)
    size = np.maximum(np.diff(off), 1)
    length = ends - starts
    longest = np.zeros(len(n), np.int64)
    np.maximum.at(longest, doc, length)
    three, before3 = K.grams(words, first, 3)
    again = K.repeated(K.mix(three + K.owner(before3).astype(np.uint64) * K.U64(0xD6E8FEB86659FD93)))
    pair = np.zeros(len(words), bool)
    pair[1:] = (words[1:] == words[:-1]) & (doc[1:] == doc[:-1])
    count = lambda member: np.diff(np.concatenate(([0], np.cumsum(member[data])))[off])
    columns = [np.log1p(n), np.log1p(size), K.per_doc(length, first) / most, np.log1p(longest), distinct / most, K.per_doc(pair, first) / most, K.per_doc(again, before3) / most, np.log1p(count(_member([10])))]
    columns += [np.sqrt(count(_member(c)) / size) for c in _CLASSES.values()]
    columns += [np.log1p(np.maximum(n_chars, 0)), no_chars.astype(float)]
    return slots, before, np.column_stack(columns).astype(np.float32)


def _member(codes) -> np.ndarray:
    m = np.zeros(256, bool)
    m[codes] = True
    return m


def _batch_features(batch: pa.RecordBatch, text: int, chars: int):
    """Slab by slab: first and last row, word slots, running counts, structure."""
    data, off = K.utf8(batch.column(text))
    given = batch.column(chars)
    absent = given.is_null().to_numpy(zero_copy_only=False)
    n_chars = given.fill_null(0).to_numpy(zero_copy_only=False).astype(float)
    for i, j in K.slabs(off):
        yield i, j, *features(data[off[i] : off[j]], off[i : j + 1] - off[i], n_chars[i:j], absent[i:j])


class Machine:
    """Weights of the factorisation machine, with the scaling of its structure features."""

    def __init__(self):
        self.mean = np.zeros(len(STRUCTURE), np.float32)
        self.scale = np.ones(len(STRUCTURE), np.float32)
        self.bias = np.float32(0)
        self.w = np.zeros(SLOTS, np.float32)
        self.v = np.zeros((SLOTS, RANK), np.float32)

    def _dense(self, structure):
        return np.clip((structure - self.mean) / self.scale, -6, 6).astype(np.float32)

    def _sums(self, slots, before, value, dense):
        """Linear part, factor sums and sums of squared terms of each document."""
        segment = lambda a: np.diff(np.concatenate((np.zeros((1, *a.shape[1:])), np.cumsum(a, axis=0, dtype=np.float64)))[before], axis=0)
        v = self.v[slots]
        x = value[:, None]
        tail_w, tail_v = self.w[BUCKETS:], self.v[BUCKETS:]
        linear = self.bias + value * segment(self.w[slots]) + dense @ tail_w
        total = x * segment(v) + dense @ tail_v
        squares = x**2 * segment(v * v) + (dense**2) @ (tail_v**2)
        return linear, total, squares

    def score(self, slots, before, structure):
        value = 1 / np.sqrt(np.maximum(np.diff(before), 1))
        linear, total, squares = self._sums(slots, before, value, self._dense(structure))
        return 1 / (1 + np.exp(-np.clip(linear + 0.5 * (total**2 - squares).sum(axis=1), -30, 30)))

    def train(self, slots, before, structure, label, seed: int = 11):
        """AdaGrad on the logistic loss, batches of 128 rows in seeded order."""
        rng = np.random.default_rng(seed)
        self.mean, self.scale = structure.mean(axis=0), structure.std(axis=0) + 1e-3
        self.v = rng.normal(0, 0.02, self.v.shape).astype(np.float32)
        share = np.clip(label.mean(), 0.01, 0.99)
        self.bias = np.float32(np.log(share / (1 - share)))
        dense, size = self._dense(structure), np.diff(before)
        value = 1 / np.sqrt(np.maximum(size, 1))
        seen_w, seen_v = np.full(SLOTS, 1e-2, np.float32), np.full((SLOTS, RANK), 1e-2, np.float32)
        tail = np.arange(BUCKETS, SLOTS)
        for _ in range(EPOCHS):
            order = rng.permutation(len(label))
            for r in (order[i : i + 128] for i in range(0, len(order), 128)):
                run = np.concatenate(([0], np.cumsum(size[r])))
                at = np.arange(run[-1]) + np.repeat(before[r] - run[:-1], size[r])
                s, own = slots[at].astype(np.int64), np.repeat(np.arange(len(r)), size[r])
                linear, total, squares = self._sums(s, run, value[r], dense[r])
                p = 1 / (1 + np.exp(-np.clip(linear + 0.5 * (total**2 - squares).sum(axis=1), -30, 30)))
                g = (p - label[r]) / len(r)
                self.bias -= np.float32(STEP * g.sum())
                x = value[r][own]
                u, inverse = np.unique(s, return_inverse=True)
                gw, gv = np.zeros(len(u)), np.zeros((len(u), RANK))
                np.add.at(gw, inverse, g[own] * x)
                np.add.at(gv, inverse, (g[own] * x)[:, None] * (total[own] - x[:, None] * self.v[s]))
                for slot, a, b in ((u, gw, gv), (tail, dense[r].T @ g, dense[r].T @ (g[:, None] * total) - (dense[r] ** 2).T @ g[:, None] * self.v[tail])):
                    a, b = a + DECAY * self.w[slot], b + DECAY * self.v[slot]
                    seen_w[slot] += a**2
                    seen_v[slot] += b**2
                    self.w[slot] -= STEP * a / np.sqrt(seen_w[slot])
                    self.v[slot] -= STEP * b / np.sqrt(seen_v[slot])
        return self


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", n_chars: str = "n_chars", label: str = "quality", sample: int = SAMPLE) -> Machine:
    """A machine trained on at most ``sample`` rows of ``labels``; their number bounds the broadcast and what the driver gets."""
    chosen = labels.select(F.col(key).alias("_k"), F.col(label).cast("int").alias("_y")).where("_k is not null and _y is not null").groupBy("_k").agg(F.min("_y").alias("_y"))
    chosen = chosen.orderBy(F.xxhash64("_k"), "_k").limit(sample)
    rows = docs.select(F.col(key).alias("_k"), F.col(text).alias("_x"), F.col(n_chars).cast("long").alias("_n")).join(F.broadcast(chosen), "_k").select("_k", "_x", "_n", "_y")

    def run(batches):
        for batch in batches:
            for i, j, slots, before, dense in _batch_features(batch, 1, 2):
                matrix = pa.ListArray.from_arrays(pa.array(np.arange(0, dense.size + 1, dense.shape[1], dtype=np.int32)), pa.array(dense.ravel()))
                out = pa.RecordBatch.from_arrays([pa.array(np.asarray(batch.column(0).cast(pa.string()))[i:j], pa.string()), batch.column(3).slice(i, j - i), K.lists(slots.astype(np.int16), before, pa.int16()), matrix], ["k", "y", "slots", "dense"])
                yield out.filter(pa.array(np.diff(before) <= MOST_WORDS))

    table = rows.mapInArrow(K.tidy(run), "k string, y int, slots array<short>, dense array<float>").toArrow()
    machine = Machine()
    if not table.num_rows:
        return machine
    table = table.sort_by([("k", "ascending"), ("y", "ascending")]).combine_chunks()
    slots, before = [], [0]
    for chunk in table.column("slots").chunks:
        slots.append(chunk.flatten().to_numpy())
        o = chunk.offsets.to_numpy().astype(np.int64)
        before += (o[1:] - o[0] + before[-1]).tolist()
    dense = np.concatenate([c.flatten().to_numpy() for c in table.column("dense").chunks]).reshape(-1, len(STRUCTURE))
    return machine.train(np.concatenate(slots), np.array(before), dense, table.column("y").to_numpy().astype(float))


def score(docs: DataFrame, machine: Machine, key: str = "doc_id", text: str = "text", n_chars: str = "n_chars") -> DataFrame:
    """key, score and predicted of every row."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches):
        for batch in batches:
            s = [machine.score(*f[2:]) for f in _batch_features(batch, 1, 2)]
            s = np.concatenate(s) if s else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array((s >= ACCEPT).astype(np.int32))], [key, "score", "predicted"])

    return docs.select(key, text, F.col(n_chars).cast("long")).mapInArrow(K.tidy(run), f"`{key}` {kind}, score double, predicted int")


def accepted(docs: DataFrame, machine: Machine, text: str = "text", n_chars: str = "n_chars") -> DataFrame:
    """The rows of ``docs``, with all their columns, that the machine accepts."""
    names = docs.columns

    def run(batches):
        for batch in batches:
            s = [machine.score(*f[2:]) for f in _batch_features(batch, names.index(text), names.index(n_chars))]
            yield batch.filter(pa.array((np.concatenate(s) if s else np.zeros(0)) >= ACCEPT))

    return docs.mapInArrow(K.tidy(run), docs.schema)
