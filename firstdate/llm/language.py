"""Language identification by a byte convolutional network.

Bytes are embedded, filters of several widths slide over them, each filter's largest response in a window of
WINDOW bytes passes a rectifier, and a softmax gives the languages.  The network is trained in NumPy on windows
of at most SAMPLE labelled documents of each language; a text is cut into windows that overlap by the widest
filter less one, so that each place of the whole text is seen, and the windows' probabilities are averaged,
weighted by their bytes.

Defined results: null text and text without a letter give `und` with score 0; empty tables give none; with no
labelled rows every text is `und`; repeated rows and other columns do no harm.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K

WINDOW = 256
EMBED = 6
WIDTHS = (2, 3, 4)
FILTERS = 12
#: Most documents of one language, and most windows of each, that the network is trained on.
SAMPLE = 500
WINDOWS_EACH = 4
EPOCHS = 8
_WIDEST = max(WIDTHS)
_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True


def windows(data: np.ndarray, off: np.ndarray):
    """(byte matrix padded by 0, document of each window, bytes that it adds)."""
    step = WINDOW - _WIDEST + 1
    size = np.diff(off)
    per = np.where(size > 0, np.maximum(-(-(size - _WIDEST + 1) // step), 1), 0)
    doc = np.repeat(np.arange(len(size)), per)
    k = np.arange(len(doc)) - np.repeat(np.cumsum(per) - per, per)
    start = off[doc] + k * step
    fill = np.minimum(off[doc + 1] - start, WINDOW)
    at = start[:, None] + np.arange(WINDOW)
    out = np.where(np.arange(WINDOW) < fill[:, None], np.append(data, np.uint8(0))[np.minimum(at, len(data))], 0).astype(np.uint8)
    return out, doc, fill


class Network:
    """Weights and the languages in the order of the softmax."""

    def __init__(self, languages: list[str], seed: int = 5):
        rng = np.random.default_rng(seed)
        self.languages = languages
        self.embed = rng.normal(0, 0.5, (256, EMBED)).astype(np.float32)
        self.embed[0] = 0
        self.mask = np.concatenate([np.repeat((np.arange(_WIDEST) < w)[:, None], EMBED, 1).ravel()[:, None].repeat(FILTERS, 1) for w in WIDTHS], 1)
        self.filters = (rng.normal(0, 0.4, self.mask.shape) * self.mask).astype(np.float32)
        self.shift = np.zeros(self.mask.shape[1], np.float32)
        self.out = rng.normal(0, 0.2, (self.mask.shape[1], max(len(languages), 1))).astype(np.float32)
        self.out_shift = np.zeros(max(len(languages), 1), np.float32)

    def _columns(self, batch: np.ndarray) -> np.ndarray:
        """Embedded bytes of each place's widest filter, as rows."""
        e = self.embed[batch].reshape(len(batch), WINDOW * EMBED)
        view = np.lib.stride_tricks.as_strided(e, (len(batch), WINDOW - _WIDEST + 1, _WIDEST * EMBED), (e.strides[0], EMBED * 4, 4))
        return np.ascontiguousarray(view)

    def _pooled(self, columns):
        response = columns.reshape(-1, columns.shape[2]) @ self.filters
        return response.reshape(columns.shape[0], columns.shape[1], -1)

    def probabilities(self, batch: np.ndarray) -> np.ndarray:
        top = np.maximum(self._pooled(self._columns(batch)).max(axis=1) + self.shift, 0)
        z = top @ self.out + self.out_shift
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)

    def train(self, x: np.ndarray, y: np.ndarray, seed: int = 7) -> Network:
        """Adam on the cross-entropy, batches of 64 windows in seeded order."""
        rng = np.random.default_rng(seed)
        names = ["embed", "filters", "shift", "out", "out_shift"]
        first = {k: np.zeros_like(getattr(self, k)) for k in names}
        second = {k: np.zeros_like(getattr(self, k)) for k in names}
        turn = 0
        for _ in range(EPOCHS):
            order = rng.permutation(len(y))
            for r in (order[i : i + 64] for i in range(0, len(order), 64)):
                turn += 1
                batch = x[r]
                columns = self._columns(batch)
                response = self._pooled(columns)
                place = response.argmax(axis=1)
                raw = np.take_along_axis(response, place[:, None], 1)[:, 0] + self.shift
                top = np.maximum(raw, 0)
                z = top @ self.out + self.out_shift
                p = np.exp(z - z.max(axis=1, keepdims=True))
                p /= p.sum(axis=1, keepdims=True)
                p[np.arange(len(r)), y[r]] -= 1
                p /= len(r)
                back = (p @ self.out.T) * (raw > 0)
                picked = columns[np.arange(len(r))[:, None], place]  # row, filter, column
                to_bytes = np.einsum("bf,cf->bfc", back, self.filters).reshape(len(r), -1, _WIDEST, EMBED)
                embed = np.zeros_like(self.embed)
                np.add.at(embed, batch[np.arange(len(r))[:, None, None], place[:, :, None] + np.arange(_WIDEST)], to_bytes)
                embed[0] = 0
                grads = {"embed": embed, "filters": np.einsum("bf,bfc->cf", back, picked) * self.mask, "shift": back.sum(0), "out": top.T @ p, "out_shift": p.sum(0)}
                for k, g in grads.items():
                    first[k] = 0.9 * first[k] + 0.1 * g
                    second[k] = 0.999 * second[k] + 0.001 * g * g
                    step = 4e-3 * (first[k] / (1 - 0.9**turn)) / (np.sqrt(second[k] / (1 - 0.999**turn)) + 1e-7)
                    setattr(self, k, (getattr(self, k) - step).astype(np.float32))
        return self

    def documents(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Mean probabilities of each document of a slab."""
        n = len(off) - 1
        total = np.zeros((n, len(self.out_shift)))
        weight = np.zeros(n)
        x, doc, fill = windows(data, off)
        for i in range(0, len(x), 256):
            p = self.probabilities(x[i : i + 256]) * fill[i : i + 256, None]
            np.add.at(total, doc[i : i + 256], p)
            np.add.at(weight, doc[i : i + 256], fill[i : i + 256])
        return total / np.maximum(weight, 1)[:, None]


def fit(docs: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id", sample: int = SAMPLE) -> Network:
    """A network trained on at most ``sample`` documents of each language, those of smallest key hash.

    The rank is taken over keys only; the chosen keys, bounded by sample times languages, are broadcast to the texts.
    """
    from pyspark.sql import Window as W

    known = docs.where(F.col(text).isNotNull() & F.col(lang).isNotNull()).select(F.col(key).alias("_k"), F.col(lang).alias("_l"))
    order = W.partitionBy("_l").orderBy(F.xxhash64("_k"), "_k")
    # a hot language is cut down by salted ranks before the final one
    salted = known.withColumn("_s", F.pmod(F.xxhash64("_k", F.lit(1)), F.lit(64))).withColumn("_r", F.row_number().over(W.partitionBy("_l", "_s").orderBy(F.xxhash64("_k"), "_k"))).where(F.col("_r") <= sample)
    chosen = salted.withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= sample).select("_k", "_l").distinct()
    rows = docs.select(F.col(key).alias("_k"), F.col(lang).alias("_l"), F.col(text).alias("_x")).join(F.broadcast(chosen), ["_k", "_l"]).select("_k", "_l", "_x")

    def run(batches):
        for batch in batches:
            data, off = K.utf8(batch.column(2))
            for i, j in K.slabs(off):
                x, doc, fill = windows(data[off[i] : off[j]], off[i : j + 1] - off[i])
                rank = np.arange(len(doc)) - np.searchsorted(doc, doc)
                per = np.bincount(doc, minlength=j - i)
                # windows spread evenly over the text
                pick = np.flatnonzero((rank * WINDOWS_EACH) // np.maximum(per[doc], 1) != ((rank - 1) * WINDOWS_EACH) // np.maximum(per[doc], 1))
                take = pa.array(doc[pick] + i)
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.string()).take(take), batch.column(1).take(take), pa.array([w.tobytes() for w in x[pick]], pa.binary())], ["k", "l", "w"])

    table = rows.mapInArrow(K.tidy(run), "k string, l string, w binary").toArrow().sort_by([("k", "ascending"), ("w", "ascending")])
    languages = sorted(set(table.column("l").to_pylist()))
    net = Network(languages)
    if not languages:
        return net
    x = np.frombuffer(b"".join(table.column("w").to_pylist()), np.uint8).reshape(-1, WINDOW)
    y = np.searchsorted(np.array(languages), np.array(table.column("l").to_pylist()))
    return net.train(x, y)


def predict(docs: DataFrame, net: Network, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, lang_pred and score of every row."""
    kind = docs.schema[key].dataType.simpleString()
    names = np.array([*net.languages, "und"])

    def run(batches):
        for batch in batches:
            data, off = K.utf8(batch.column(1))
            p = [net.documents(data[off[i] : off[j]], off[i : j + 1] - off[i]) for i, j in K.slabs(off)]
            p = np.concatenate(p) if p else np.zeros((0, 1))
            lettered = np.diff(np.concatenate(([0], np.cumsum(_LETTER[data])))[off]) > 0
            for r in np.flatnonzero(~lettered & (np.diff(off) > 0)):
                lettered[r] = any(c.isalpha() for c in batch.column(1)[int(r)].as_py())
            best = np.where(lettered & (len(net.languages) > 0), p.argmax(axis=1), len(net.languages))
            score = np.where(best < len(net.languages), p.max(axis=1), 0.0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names[best], pa.string()), pa.array(np.clip(score, 0, 1))], [key, "lang_pred", "score"])

    return docs.select(key, text).mapInArrow(K.tidy(run), f"`{key}` {kind}, lang_pred string, score double")
