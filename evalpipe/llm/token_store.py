"""Token-id output: raw id payloads in shards, each with a minimal perfect hash index from keys to payload offsets.

Documents are dealt by key range and sorted, so shards follow one another in key order. A shard is one row of a Parquet
dataset: the raw little-endian ids of consecutive documents, their keys, and an index. The index is a hash-and-displace
minimal perfect hash: a key's bucket names a displacement, which sends the bucket's keys to distinct slots; a slot
holds the key's fingerprint, offset and length. A look-up costs two hashes and one slot, and a key that the shard
doesn't hold is refused by its fingerprint (wrongly accepted with probability 2^-32; the stored keys settle it).

A document's start (ids of all documents before it) is its place in its shard, the shard's in its partition, and the
partition's in the dataset; only the partitions' totals, one row each, meet in one task.

Cases: null and empty texts have the end id alone; null keys come first; rows that repeat a key are kept in sequence and
found by key and occurrence; an empty table writes an empty dataset.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.llm.tokens import tokenizer, widened
from evalpipe.llm.words import mix

SHARD_IDS = 1 << 20
MOST_PARTS = 200_000
SHARD_DOCS = 1 << 14
_U = np.uint64
_BUCKET = 4  # keys a bucket, on average


def _hash(keys: np.ndarray, nth: np.ndarray, seed: int) -> np.ndarray:
    return mix(mix(keys.astype(np.int64).view(_U) + _U(0x9E3779B97F4A7C15)) + nth.astype(_U) * _U(0xC2B2AE3D27D4EB4F) + _U(seed))


class PerfectIndex:
    """Slots of (fingerprint, offset, length) under a minimal perfect hash of (key, occurrence)."""

    def __init__(self, seed: int, shift: np.ndarray, prints: np.ndarray, offsets: np.ndarray, lengths: np.ndarray):
        self.seed, self.shift, self.prints, self.offsets, self.lengths = seed, shift, prints, offsets, lengths

    @staticmethod
    def _places(h: np.ndarray, n: int, d) -> np.ndarray:
        return (mix(h + _U(1) + np.asarray(d, _U) * _U(0x9E3779B97F4A7C15)) % _U(n)).astype(np.int64)

    @classmethod
    def build(cls, keys: np.ndarray, nth: np.ndarray, offsets: np.ndarray, lengths: np.ndarray) -> PerfectIndex:
        n = len(keys)
        for seed in range(64):
            h = _hash(keys, nth, seed)
            m = max(1, -(-n // _BUCKET))
            bucket = ((h >> _U(32)) % _U(m)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            size = np.bincount(bucket, minlength=m)
            first = np.concatenate([[0], np.cumsum(size)])
            shift, taken, slot = np.zeros(m, np.uint32), np.zeros(n, bool), np.zeros(n, np.int64)
            tries = np.arange(256, dtype=_U)
            for b in np.argsort(-size, kind="stable").tolist():
                if not size[b]:
                    break
                own = order[first[b] : first[b + 1]]
                for lo in range(0, 1 << 20, 256):
                    at = cls._places(h[own][None, :], n, (tries + _U(lo))[:, None])
                    free = ~taken[at].any(1)
                    if len(own) > 1:
                        s = np.sort(at, 1)
                        free &= (s[:, 1:] != s[:, :-1]).all(1)
                    if free.any():
                        d = int(free.argmax())
                        shift[b], slot[own] = lo + d, at[d]
                        taken[at[d]] = True
                        break
                else:
                    break  # another seed
            else:
                break
            if taken.all():
                break
        else:
            raise ValueError("no perfect hash found")
        prints, offs, lens = np.zeros(n, np.uint32), np.zeros(n, np.uint64), np.zeros(n, np.uint32)
        prints[slot], offs[slot], lens[slot] = (h & _U(0xFFFFFFFF)).astype(np.uint32), offsets, lengths
        return cls(seed, shift, prints, offs, lens)

    def find(self, keys: np.ndarray, nth: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(found, offset, length) of each key, in constant time a key."""
        n = len(self.prints)
        if not n:
            return np.zeros(len(keys), bool), np.zeros(len(keys), np.uint64), np.zeros(len(keys), np.uint32)
        h = _hash(keys, nth, self.seed)
        slot = self._places(h, n, self.shift[((h >> _U(32)) % _U(len(self.shift))).astype(np.int64)].astype(_U))
        return self.prints[slot] == (h & _U(0xFFFFFFFF)).astype(np.uint32), self.offsets[slot], self.lengths[slot]

    def to_bytes(self) -> bytes:
        head = np.array([self.seed, len(self.shift), len(self.prints)], "<u8")
        return b"".join([head.tobytes(), self.shift.astype("<u4").tobytes(), self.prints.astype("<u4").tobytes(), self.offsets.astype("<u8").tobytes(), self.lengths.astype("<u4").tobytes()])

    @classmethod
    def from_bytes(cls, b: bytes) -> PerfectIndex:
        seed, m, n = (int(x) for x in np.frombuffer(b, "<u8", 3))
        at, parts = 24, []
        for kind, k in (("<u4", m), ("<u4", n), ("<u8", n), ("<u4", n)):
            parts.append(np.frombuffer(b, kind, k, at))
            at += parts[-1].nbytes
        return cls(seed, *parts)


_SHARD = "part int, seq int, start_in_part long, first_key long, last_key long, n_ids long, id_bytes int, keys array<long>, payload binary, mph binary"


def _occurrences(keys: list) -> np.ndarray:
    """Which occurrence of its key each is, from 0; those without a key count down from -1."""
    seen: dict = {}
    out = np.zeros(len(keys), np.int64)
    for i, k in enumerate(keys):
        n = seen[k] = seen.get(k, -1) + 1
        out[i] = -1 - n if k is None else n
    return out


def _null_free(keys: list) -> np.ndarray:
    return np.array([0 if k is None else k for k in keys], np.int64)


def write_tokens(docs: DataFrame, path: str, tokenizer_path: str, end_id: int | None = 2, key: str = "doc_id", text: str = "text") -> None:
    """Encodes every whole text and writes the shards in ascending key order."""
    rows = docs.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text")).repartitionByRange("key").sortWithinPartitions("key")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        tok, part, seq, total = tokenizer(tokenizer_path), TaskContext.get().partitionId(), 0, 0
        end = b"" if end_id is None else np.array([end_id], tok.dtype).tobytes()
        width = tok.dtype.itemsize
        keys, ids, held = [], [], 0

        def shard() -> pa.RecordBatch:
            lens = np.array([len(x) // width for x in ids], np.int64)
            index = PerfectIndex.build(_null_free(keys), _occurrences(keys), np.cumsum(lens) - lens, lens)
            whole = [k for k in keys if k is not None]
            vals = [part, seq, total, min(whole, default=None), max(whole, default=None), int(lens.sum()), width, list(keys), b"".join(ids), index.to_bytes()]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.binary(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(vals, kinds, strict=True)], [c.split()[0] for c in _SHARD.split(", ")])

        for b in batches:
            for k, t in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                keys.append(k)
                ids.append(tok.ids(t.as_py()) + end)
                held += len(ids[-1]) // width
                if held >= SHARD_IDS or len(keys) >= SHARD_DOCS:
                    yield shard()
                    seq, total, held, keys, ids = seq + 1, total + held, 0, [], []
        if keys:
            yield shard()

    rows.mapInArrow(encode, _SHARD).write.option("compression", "zstd").parquet(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32, ids) of every document, each found through its shard's index."""
    shards = spark.read.parquet(path)
    totals = shards.groupBy("part").agg(F.sum("n_ids").alias("n"))
    before = totals.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                start, width, keys, payload, blob = (b.column(i)[r].as_py() for i in range(5))
                kind = np.dtype(f"<u{width}")
                found, offs, lens = PerfectIndex.from_bytes(blob).find(_null_free(keys), _occurrences(keys))
                if not found.all():
                    raise ValueError("a shard's index doesn't find one of its keys")
                view = memoryview(payload)
                for lo in range(0, len(keys), 2000):
                    some = range(lo, min(lo + 2000, len(keys)))
                    raw = [widened(view[int(offs[i]) * width : (int(offs[i]) + int(lens[i])) * width], kind) for i in some]
                    yield pa.RecordBatch.from_arrays([pa.array(keys[lo : lo + 2000], pa.int64()), pa.array([start + int(offs[i]) for i in some], pa.int64()), pa.array([int(lens[i]) for i in some], pa.int64()), pa.array([zlib.crc32(x) for x in raw], pa.int64()), pa.array(raw, pa.binary())], ["doc_id", "start", "n_tokens", "ids_crc32", "ids"])

    if totals.limit(MOST_PARTS + 1).count() <= MOST_PARTS:  # one row a partition; the payloads then stay where they are
        before = F.broadcast(before)
    placed = shards.join(before, "part").select((F.col("before") + F.col("start_in_part")).alias("start"), "id_bytes", "keys", "payload", "mph")
    return placed.mapInArrow(decode, "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary")


def digests(spark: SparkSession, path: str) -> DataFrame:
    """read_tokens without the ids, which then don't leave the tasks that read them."""
    return read_tokens(spark, path).drop("ids")


def look_up(spark: SparkSession, path: str, keys: list[int]) -> DataFrame:
    """(doc_id, ids) of the given keys (first occurrences): shards are pruned by their key range, then asked by index."""
    lo, hi = min(keys, default=1), max(keys, default=0)  # no keys: no shard
    shards = spark.read.parquet(path).where((F.col("first_key") <= hi) & (F.col("last_key") >= lo)).select("id_bytes", "payload", "mph", "keys")
    want = np.array(sorted(set(keys)), np.int64)

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                width, payload, blob, keys = (b.column(i)[r].as_py() for i in range(4))
                found, offs, lens = PerfectIndex.from_bytes(blob).find(want, np.zeros(len(want), np.int64))
                own = set(keys)
                hit = [i for i in np.flatnonzero(found).tolist() if int(want[i]) in own]
                ids = [np.frombuffer(payload, f"<u{width}", int(lens[i]), int(offs[i]) * width).astype(np.int64).tolist() for i in hit]
                yield pa.RecordBatch.from_arrays([pa.array([int(want[i]) for i in hit], pa.int64()), pa.array(ids, pa.list_(pa.int64()))], ["doc_id", "ids"])

    return shards.mapInArrow(ask, "doc_id long, ids array<long>")
