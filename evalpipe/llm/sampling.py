"""A bounded sample of labelled rows for fitting: whole texts, chosen by a hash of the key, alike at every partitioning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_STEPS = 1 << 30


def is_training(key: str = "doc_id") -> Column:
    """Rows that may be learned from: crc32 of the key as text, modulo 5, is not 0."""
    return F.crc32(F.col(key).cast("string").cast("binary")) % 5 != 0


def bounded_sample(docs: DataFrame, labels: DataFrame | None, label: str, rows: int, most_bytes: int, key: str = "doc_id", text: str = "text") -> list[tuple[object, str, object]]:
    """(key, text, label) of about `rows` training rows and at most about `most_bytes` of text, in key order. Texts of more
    than a sixteenth of the bound are left out of the fit.

    The share is set from the counts of labelled training rows and the mean length of training texts, so that what is
    collected keeps its bound at every size.
    """
    docs = docs.where(is_training(key) & (F.octet_length(text) <= most_bytes // 16))
    tagged = (docs if labels is None else labels.where(is_training(key))).where(F.col(label).isNotNull())
    size = F.avg(F.octet_length(text)).alias("width")
    n, width = tagged.agg(F.count("*"), size).first() if labels is None else (tagged.count(), docs.agg(size).first()[0])
    width = width or 0
    share = min(1.0, rows / max(n, 1), most_bytes / max(n * width, 1))
    chosen = F.pmod(F.xxhash64(F.col(key)), F.lit(_STEPS)) < int(share * _STEPS)
    if labels is None:
        got = tagged.where(chosen & F.col(text).isNotNull()).select(key, text, label)
    else:
        got = docs.where(chosen & F.col(text).isNotNull()).select(key, text).join(tagged.where(chosen).select(key, label), key)
    return sorted((tuple(r) for r in got.collect()), key=lambda r: (str(r[0]), r[1]))
