"""Quality classifier: a byte-level convolutional network in numpy over overlapping chunks of the whole document.

Filters of `WIDTH` bytes slide by `STRIDE` bytes over every document; each filter's responses are max-pooled over
chunks of two blocks of `BLOCK` positions, chunks overlapping by one block, and the chunks' rectified maxima are combined
over the document by their largest and their mean into one logistic probability. Filters and output weights are
learned together by back-propagation (Adam, log loss) from a bounded sample of labelled rows. In a scan, the filters
act through tables over byte pairs.

Cases: null and texts shorter than a filter have no responses and score by the bias; an unlabelled table gives 0.5.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evalpipe.llm.frames import append, chunks, free_of, text_buffer
from evalpipe.llm.sampling import bounded_sample

WIDTH, STRIDE, BLOCK, FILTERS = 6, 1, 64, 16
SAMPLE_ROWS = 4000
SAMPLE_BYTES = 20 << 20
ACCEPT = 0.3


def _places(off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Window starts of all documents, where each block begins among them, and the blocks of each document."""
    n = np.maximum((np.diff(off) - WIDTH) // STRIDE + 1, 0)
    first = np.concatenate([[0], np.cumsum(n)])
    at = np.repeat(off[:-1], n) + STRIDE * (np.arange(first[-1]) - np.repeat(first[:-1], n))
    blocks = -(-n // BLOCK)
    fb = np.concatenate([[0], np.cumsum(blocks)])
    starts = np.repeat(first[:-1], blocks) + BLOCK * (np.arange(fb[-1]) - np.repeat(fb[:-1], blocks))
    return at, starts, fb


@dataclass
class QualityModel:
    filters: np.ndarray  # WIDTH x 256 x FILTERS
    shift: np.ndarray  # FILTERS
    top: np.ndarray  # weights of the largest chunk response
    mean: np.ndarray  # weights of the mean chunk response
    bias: float

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "pairs"}

    @cached_property
    def pairs(self) -> list[np.ndarray]:
        f = self.filters.astype(np.float32)
        return [(f[j][:, None, :] + f[j + 1][None, :, :]).reshape(65536, -1) for j in range(0, WIDTH, 2)]

    def scores(self, buf: np.ndarray, off: np.ndarray) -> np.ndarray:
        at, starts, fb = _places(off)
        docs = len(off) - 1
        hi, avg = np.zeros((docs, len(self.shift))), np.zeros((docs, len(self.shift)))
        if len(at):
            code = (buf[:-1].astype(np.uint16) << np.uint16(8)) | buf[1:]
            resp = self.pairs[0][code[at]]
            for j, p in enumerate(self.pairs[1:], 1):
                resp += p[code[at + 2 * j]]
            block = np.maximum(np.maximum.reduceat(resp, starts, axis=0) + self.shift.astype(np.float32), 0)
            hi, avg, *_ = _combine(block, fb)
        z = hi @ self.top + avg @ self.mean + self.bias
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _combine(block: np.ndarray, fb: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Document maxima and means over the chunks of two blocks; also the chunks and which document each is of."""
    n = np.diff(fb)
    docs, f = len(n), block.shape[1]
    left = np.ones(len(block), bool)
    left[(fb[1:] - 1)[n > 1]] = False  # a document's last block starts no chunk, unless it is the only one
    li = np.flatnonzero(left)
    doc = np.searchsorted(fb, li, "right") - 1
    ri = np.minimum(li + 1, fb[doc + 1] - 1)
    chunk = np.maximum(block[li], block[ri])
    hi, avg = np.zeros((docs, f)), np.zeros((docs, f))
    some = np.flatnonzero(n)
    if len(some):
        cut = np.searchsorted(doc, some)
        hi[some] = np.maximum.reduceat(chunk, cut, axis=0)
        avg[some] = np.add.reduceat(chunk, cut, axis=0) / np.diff(np.append(cut, len(li)))[:, None]
    return hi, avg, np.stack([li, ri], 1), doc


def fit(rows: list[tuple[object, str, int]], epochs: int = 6, batch: int = 48, rate: float = 0.01, seed: int = 5) -> QualityModel:
    rng = np.random.default_rng(seed)
    p = {"filters": rng.normal(0, 0.25, (WIDTH, 256, FILTERS)), "shift": np.full(FILTERS, 0.1), "top": rng.normal(0, 0.3, FILTERS), "mean": rng.normal(0, 0.3, FILTERS), "bias": np.zeros(1)}
    good = np.array([int(r[2] == 1) for r in rows])
    if len(rows):
        share = (good.sum() + 1) / (len(good) + 2)
        p["bias"][0] = np.log(share / (1 - share))
    texts = [np.frombuffer(r[1].encode(), np.uint8) for r in rows]
    m, v, step = {k: np.zeros_like(x) for k, x in p.items()}, {k: np.zeros_like(x) for k, x in p.items()}, 0
    total = max(1, epochs * -(-len(rows) // batch))
    for _ in range(epochs):
        order = rng.permutation(len(rows))
        for lo in range(0, len(order), batch):
            pick = order[lo : lo + batch]
            buf = np.concatenate([texts[i] for i in pick])
            off = np.concatenate([[0], np.cumsum([len(texts[i]) for i in pick])])
            g = _gradient(p, buf, off, good[pick])
            step += 1
            lr = rate * (1 - (step - 1) / total)
            for k in p:
                m[k] = 0.9 * m[k] + 0.1 * g[k]
                v[k] = 0.99 * v[k] + 0.01 * g[k] ** 2
                p[k] = p[k] - lr * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)
    return QualityModel(p["filters"], p["shift"], p["top"], p["mean"], float(p["bias"][0]))


def _gradient(p: dict, buf: np.ndarray, off: np.ndarray, y: np.ndarray) -> dict:
    g = {k: np.zeros_like(x) for k, x in p.items()}
    at, starts, fb = _places(off)
    docs = len(off) - 1
    hi = avg = np.zeros((docs, FILTERS))
    if len(at):
        f32 = p["filters"].astype(np.float32)
        resp = f32[0][buf[at]]
        for j in range(1, WIDTH):
            resp += f32[j][buf[at + j]]
        size = np.diff(np.append(starts, len(at)))
        grid = starts[:, None] + np.minimum(np.arange(BLOCK), size[:, None] - 1)
        tall = resp[grid]
        arg = tall.argmax(1)
        raw = np.take_along_axis(tall, arg[:, None, :], 1)[:, 0] + p["shift"]
        block = np.maximum(raw, 0)
        hi, avg, sides, doc = _combine(block, fb)
    prob = 1 / (1 + np.exp(-np.clip(hi @ p["top"] + avg @ p["mean"] + p["bias"][0], -40, 40)))
    d = (prob - y) / docs
    g["bias"][0] = d.sum()
    g["top"], g["mean"] = d @ hi, d @ avg
    if len(at):
        chunk = np.maximum(block[sides[:, 0]], block[sides[:, 1]])
        per = np.bincount(doc, minlength=docs)
        gc = (d / np.maximum(per, 1))[doc, None] * p["mean"]
        first = np.searchsorted(doc, np.arange(docs))
        for i in np.flatnonzero(per):  # the largest response's gradient goes to the first chunk that has it
            best = first[i] + chunk[first[i] : first[i] + per[i]].argmax(0)
            gc[best, np.arange(FILTERS)] += d[i] * p["top"]
        left = block[sides[:, 0]] >= block[sides[:, 1]]
        gb = np.zeros_like(block)
        np.add.at(gb, sides[:, 0], gc * left)
        np.add.at(gb, sides[:, 1], gc * ~left)
        gb *= raw > 0
        g["shift"] = gb.sum(0)
        where = at[np.take_along_axis(grid, arg, 1)]
        cols = np.broadcast_to(np.arange(FILTERS), where.shape)
        for j in range(WIDTH):
            g["filters"][j] = np.bincount((buf[where + j].astype(np.int64) * FILTERS + cols).ravel(), gb.ravel(), 256 * FILTERS).reshape(256, FILTERS)
        g["filters"] += 1e-6 * p["filters"]
    return g


def fit_from(docs: DataFrame, labels: DataFrame, label: str = "quality", key: str = "doc_id", text: str = "text", rows: int = SAMPLE_ROWS, most_bytes: int = SAMPLE_BYTES) -> QualityModel:
    return fit(bounded_sample(docs, labels, label, rows, most_bytes, key, text))


def score(docs: DataFrame, model: QualityModel, text: str = "text") -> DataFrame:
    """The documents with score and predicted (1 where the score is at least ACCEPT)."""
    fields = [T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())]
    df = free_of(docs, ["score", "predicted"])
    place = df.columns.index(text)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        for b in batches:
            buf, off = text_buffer(b.column(place))
            parts = [m.scores(buf[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]) for lo, hi in chunks(off, 1 << 17)]
            s = np.concatenate(parts) if parts else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(s, pa.float64()), pa.array((s >= ACCEPT).astype(np.int32), pa.int32())], [*b.schema.names, "score", "predicted"])

    return append(df, fields, scan)


def drop_rejected(docs: DataFrame, model: QualityModel, text: str = "text") -> DataFrame:
    """The documents that the model accepts, with their own columns."""
    own = docs.columns
    d = docs.toDF(*[f"__{i}" for i in range(len(own))])
    t = f"__{own.index(text)}"
    return score(d, model, t).where(F.col("predicted") == 1).select(*d.columns).toDF(*own)
