"""Benchmark decontamination: a broadcast hash set of normalised test n-grams, scanned over all token windows.

Words are runs of ASCII letters and digits and of non-ASCII characters, A-Z lower-cased. A window is `n` consecutive
words of an item; an item of fewer words is one window. Documents' windows are hashed in bulk, looked up in a bitmap
and then in the sorted hash set, and each hit is verified by comparing its words. The test set is broadcast only up to
`most_bytes` of text; a larger one is dealt by hash into parts of about that size and the scan runs once per part, in
one chain without a shuffle.

Cases: null or wordless texts have no hits; null or wordless items have no windows; an item repeated under several ids
counts for each; empty tables work; input columns that clash with output columns give way.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evalpipe.llm.frames import append, chunks, free_of, text_buffer
from evalpipe.llm.words import ASCII_SEP, TO_WORDS, hashes, spans, windows

MOST_BYTES = 16 << 20
_BITS = 20


class WindowSet:
    """Windows of the items: by length a bitmap and the sorted hashes, and by words the item ids."""

    def __init__(self, items: list[tuple[object, str | None]], n: int):
        self.ids: dict[bytes, list] = defaultdict(list)
        for item, text in items:
            w = (text or "").encode().translate(TO_WORDS).split()
            k = min(n, len(w))
            for g in {b" ".join(w[i : i + k]) for i in range(len(w) - k + 1)} if k else ():
                self.ids[g].append(item)
        by: dict[int, list[bytes]] = defaultdict(list)
        for g in self.ids:
            by[g.count(b" ") + 1].append(g)
        self.sets = []
        for k, grams in sorted(by.items()):
            buf, off = text_buffer(pa.array([g.decode() for g in grams]))
            s, e, first = spans(buf, off, ASCII_SEP)
            h = np.unique(windows(hashes(buf, s, e, True), k)[first[:-1]])
            bits = np.zeros(1 << _BITS, bool)
            bits[h >> np.uint64(64 - _BITS)] = True
            self.sets.append((k, h, bits))

    def scan(self, buf: np.ndarray, off: np.ndarray) -> Iterator[tuple[int, int, dict[int, int], set]]:
        """For each document: words, hit words, hit word ranges (merged, word start to end) and item ids."""
        s, e, first = spans(buf, off, ASCII_SEP)
        h = hashes(buf, s, e, True)
        found: dict[int, tuple[list, set]] = {}
        for k, known, bits in self.sets:
            w = windows(h, k)
            at = np.flatnonzero(bits[w >> np.uint64(64 - _BITS)])
            if not len(at):
                continue
            p = np.searchsorted(known, w[at])
            at = at[known[np.minimum(p, len(known) - 1)] == w[at]]
            doc = np.searchsorted(first, at, "right") - 1
            for i, d in zip(at[at + k <= first[doc + 1]].tolist(), doc[at + k <= first[doc + 1]].tolist(), strict=True):
                gram = b" ".join(buf[s[i] : e[i + k - 1]].tobytes().translate(TO_WORDS).split())
                if ids := self.ids.get(gram):
                    r = found.setdefault(d, ([], set()))
                    r[0].append((i - int(first[d]), i - int(first[d]) + k))
                    r[1].update(ids)
        n = np.diff(first)
        for d in range(len(off) - 1):
            got = found.get(d)
            ranges: list[list[int]] = []
            for a, b in sorted(got[0]) if got else ():
                if ranges and a <= ranges[-1][1]:
                    ranges[-1][1] = max(ranges[-1][1], b)
                else:
                    ranges.append([a, b])
            base = int(first[d])
            yield int(n[d]), ranges, [(int(s[base + a] - off[d]), int(e[base + b - 1] - off[d])) for a, b in ranges], got[1] if got else set()


def _merge(spans_: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans_):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [tuple(x) for x in out]


_SPAN = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))


def contamination(docs: DataFrame, benchmark: DataFrame, n: int = 10, text: str = "text", item: str = "item_id", item_text: str = "text", most_bytes: int = MOST_BYTES) -> DataFrame:
    """The documents with n_words, n_hit, hit_items (array), hit_words (word ranges), hit_bytes (UTF-8 byte ranges) and contaminated."""
    names = ["n_words", "n_hit", "hit_items", "hit_words", "hit_bytes", "contaminated"]
    bench = benchmark.select(F.col(item).alias("i"), F.col(item_text).alias("t")).where(F.col("t").isNotNull())
    total = bench.agg(F.sum(F.octet_length("t") + 64)).first()[0] or 0
    parts = max(1, -(-total // most_bytes))
    kind = benchmark.schema[item].dataType
    out = free_of(docs, names)
    place = out.columns.index(text)
    fields = [T.StructField("n_words", T.LongType()), T.StructField("hit_items", T.ArrayType(kind)), T.StructField("hit_words", _SPAN), T.StructField("hit_bytes", _SPAN)]
    for part in range(parts):
        rows = bench.where(F.pmod(F.xxhash64("t"), F.lit(parts)) == part).collect()  # at most about most_bytes
        held = docs.sparkSession.sparkContext.broadcast(WindowSet([tuple(r) for r in rows], n))
        out = _pass(out, held, place, fields, part > 0)
    n_hit = F.aggregate("hit_words", F.lit(0).cast("long"), lambda a, x: a + x["end"] - x["start"])
    return out.withColumn("n_hit", n_hit).withColumn("contaminated", F.col("n_hit") > 0)


def _pass(df: DataFrame, held, place: int, fields: list[T.StructField], more: bool) -> DataFrame:
    """One scan; a later one merges with what the earlier ones found, which are the last four columns."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            buf, off = text_buffer(b.column(place))
            rows = []
            for lo, hi in chunks(off):
                rows += held.value.scan(buf[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
            cols, names = list(b.columns), list(b.schema.names)
            n, items, words, at = ([r[k] for r in rows] for k in (0, 3, 1, 2))
            if more:
                old = [c.to_pylist() for c in cols[-3:]]
                cols, names = cols[:-4], names[:-4]
                items = [sorted({*a, *b}) for a, b in zip(old[0], items, strict=True)]
                words, at = ([_merge([*((x["start"], x["end"]) for x in a), *map(tuple, b)]) for a, b in zip(o, new, strict=True)] for o, new in ((old[1], words), (old[2], at)))
            else:
                items = [sorted(x) for x in items]
            span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
            as_span = lambda rs: pa.array([[{"start": a, "end": z} for a, z in r] for r in rs], span)
            ids = pa.array(items, pa.list_(held_type))
            yield pa.RecordBatch.from_arrays([*cols, pa.array(n, pa.int64()), ids, as_span(words), as_span(at)], [*names, "n_words", "hit_items", "hit_words", "hit_bytes"])

    from pyspark.sql.pandas.types import to_arrow_type

    held_type = to_arrow_type(fields[1].dataType.elementType)
    return df.mapInArrow(scan, df.schema) if more else append(df, fields, scan)


def decontaminate(docs: DataFrame, benchmark: DataFrame, remove: str = "documents", n: int = 10, text: str = "text") -> DataFrame:
    """Without the contaminated documents, or with the hit spans cut out of their texts (remove='spans'). Columns stay."""
    own = docs.columns
    marked = docs.withColumn("__text", F.col(text)) if remove == "spans" else docs
    marked = contamination(marked, benchmark, n, text)
    kept = [c for c in own if c in marked.columns]
    if len(kept) != len(own):  # a clash: judge a renamed copy so that the document's own columns stay
        renamed = docs.toDF(*[f"__{i}" for i in range(len(own))])
        return decontaminate(renamed, benchmark, remove, n, f"__{own.index(text)}").toDF(*own)
    if remove == "documents":
        return marked.where(~F.col("contaminated")).select(*own)
    cut = F.aggregate(
        "hit_bytes",
        F.struct(F.lit(0).cast("long").alias("at"), F.lit("").cast("binary").alias("out")),
        lambda a, x: F.struct(x["end"].alias("at"), F.concat(a["out"], F.substring(F.col("__text").cast("binary"), (a["at"] + 1).cast("int"), (x["start"] - a["at"]).cast("int"))).alias("out")),
        lambda a: F.concat(a["out"], F.substring(F.col("__text").cast("binary"), (a["at"] + 1).cast("int"), F.lit(2**31 - 1))).cast("string"),
    )
    return marked.withColumn(text, F.when(F.col("contaminated"), cut).otherwise(F.col(text))).select(*own)
