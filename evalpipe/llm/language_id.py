"""Language identification: averaged hashed subword embeddings under a linear softmax, trained by stochastic gradient
descent in numpy, with calibrated rejection.

Subwords are the byte 3-grams and 4-grams of a text whose ASCII letters are lower-cased and in which every other ASCII
byte is a blank; those with a blank inside are left out, so that each lies in one word or at its border. A document is
the mean of its subwords' embeddings. As the softmax is linear, embedding and weights fold into one table of logits a
bucket, which a scan adds up. A temperature is fitted on held-back training rows, and a text is rejected if its
calibrated confidence is below that of all but `reject_share` of the right validation answers.

Cases: null and letterless texts get `und`, score 0 and are rejected; texts without subwords score by the bias alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from evalpipe.llm.frames import append, chunks, free_of, text_buffer
from evalpipe.llm.sampling import bounded_sample

BUCKET_BITS = 15
SAMPLE_ROWS = 3000
SAMPLE_BYTES = 16 << 20
_MAP = np.array([b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256)], np.uint8)
_BLANK = _MAP == 32


def _grams(buf: np.ndarray, off: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(places, buckets) of the 3-grams, then of the 4-grams that lie in one document."""
    low = _MAP[buf].astype(np.uint32)
    blank = _BLANK[buf]
    last = np.repeat(off[1:], np.diff(off))  # the end of each byte's document
    for n in (3, 4):
        m = len(low) - n + 1
        if m <= 0:
            continue
        ok = np.arange(m) + n <= last[:m]
        for j in range(1, n - 1):
            ok &= ~blank[j : j + m]
        at = np.flatnonzero(ok)
        h = low[at] * np.uint32(0x01000193)
        for j in range(1, n):
            h = (h ^ low[at + j]) * np.uint32(0x01000193)
        yield at, (h * np.uint32(2654435761 + n)) >> np.uint32(32 - BUCKET_BITS)


@dataclass
class LanguageModel:
    langs: list[str]
    table: np.ndarray  # buckets x languages
    bias: np.ndarray
    temperature: float = 1.0
    reject_below: float = 0.0

    def __post_init__(self):
        self.table = self.table.astype(np.float32)

    def logits(self, buf: np.ndarray, off: np.ndarray) -> np.ndarray:
        total = np.zeros((len(off) - 1, len(self.langs)))
        count = np.zeros(len(off) - 1)
        for at, b in _grams(buf, off):
            cut = np.searchsorted(at, off)
            some = np.flatnonzero(cut[1:] > cut[:-1])
            if len(some):
                total[some] += np.add.reduceat(self.table[b], cut[some], axis=0)
            count += np.diff(cut)
        return total / np.maximum(count, 1)[:, None] + self.bias

    def probabilities(self, buf: np.ndarray, off: np.ndarray) -> np.ndarray:
        return _softmax(self.logits(buf, off) / self.temperature)


def _softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def fit(rows: list[tuple[object, str, str]], dims: int = 12, epochs: int = 4, rate: float = 0.5, seed: int = 7, reject_share: float = 0.01) -> LanguageModel:
    """Fits on (key, text, language); a tenth of the rows is held back for the temperature and the rejection level."""
    rng = np.random.default_rng(seed)
    langs = sorted({r[2] for r in rows})
    k = len(langs)
    emb = rng.normal(0, 0.1, (1 << BUCKET_BITS, dims)).astype(np.float64)
    w, bias = rng.normal(0, 0.1, (dims, k)), np.zeros(k)
    if k == 0:
        return LanguageModel(["und"], np.zeros((1 << BUCKET_BITS, 1)), np.zeros(1))
    data = []
    for _, text, lang in rows:
        buf, off = text_buffer(pa.array([text]))
        b = [x for _, x in _grams(buf, off)]
        u, c = np.unique(np.concatenate(b) if b else np.zeros(0, np.uint32), return_counts=True)
        data.append((u, c / max(c.sum(), 1), langs.index(lang)))
    order = rng.permutation(len(data))
    held, train = order[: len(data) // 10], order[len(data) // 10 :]
    steps, done = epochs * len(train), 0
    for _ in range(epochs):
        for i in rng.permutation(train):
            u, c, y = data[i]
            lr = rate * (1 - done / steps)
            done += 1
            e = emb[u]
            x = c @ e
            g = _softmax(x @ w + bias)
            g[y] -= 1
            gx = w @ g
            w -= lr * np.outer(x, g)
            bias -= 0.1 * lr * g
            emb[u] = e - lr * (c * min(len(u), 200))[:, None] * gx  # rows are scaled up: each has a small share
    model = LanguageModel(langs, emb @ w, bias)
    if len(held):
        z = np.array([data[i][1] @ model.table[data[i][0]] + bias for i in held])
        y = np.array([data[i][2] for i in held])
        loss = lambda t: -np.log(_softmax(z / t)[np.arange(len(y)), y] + 1e-12).mean()
        model.temperature = float(min(np.geomspace(0.25, 8, 41), key=loss))
        p = _softmax(z / model.temperature)
        right = p.max(1)[p.argmax(1) == y]
        model.reject_below = float(np.quantile(right, reject_share)) if len(right) else 0.0
    return model


def fit_from(docs: DataFrame, label: str = "lang", key: str = "doc_id", text: str = "text", rows: int = SAMPLE_ROWS, most_bytes: int = SAMPLE_BYTES) -> LanguageModel:
    return fit(bounded_sample(docs, None, label, rows, most_bytes, key, text))


def identify(docs: DataFrame, model: LanguageModel, text: str = "text") -> DataFrame:
    """The documents with lang_pred, score (calibrated) and rejected."""
    fields = [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("rejected", T.BooleanType())]
    df = free_of(docs, [f.name for f in fields])
    place = df.columns.index(text)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        for b in batches:
            buf, off = text_buffer(b.column(place))
            names: list[str] = []
            scores: list[float] = []
            for lo, hi in chunks(off, 1 << 18):
                part = buf[off[lo] : off[hi]]
                p = m.probabilities(part, off[lo : hi + 1] - off[lo])
                best = p.argmax(1)
                letters = np.concatenate([[0], np.cumsum(((part | 32) >= 97) & ((part | 32) <= 122) & (part < 128))])
                for i in range(hi - lo):
                    a, z = off[lo + i] - off[lo], off[lo + i + 1] - off[lo]
                    lettered = letters[z] > letters[a] or any(c.isalpha() for c in part[a:z].tobytes().decode("utf-8", "replace"))
                    names.append(m.langs[best[i]] if lettered else "und")
                    scores.append(float(p[i, best[i]]) if lettered else 0.0)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(names, pa.string()), pa.array(scores, pa.float64()), pa.array([s < m.reject_below or x == "und" for s, x in zip(scores, names, strict=True)], pa.bool_())], [*b.schema.names, "lang_pred", "score", "rejected"])

    return append(df, fields, scan)
