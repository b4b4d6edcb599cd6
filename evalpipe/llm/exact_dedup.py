"""Exact deduplication of documents by Grace hashing over complete contents.

Every task first folds the equal texts of an Arrow batch into one record (largest doc_id, count), so that a group of
copies, however large, reaches the shuffle as at most one record a batch. Records are then dealt by content digest and
each partition is worked off by `grace_fold`: an open-addressing table that compares complete contents takes records up
to a byte budget; later records that find their content in it are folded in place, all others go to spill files by the
next bits of their digest, and each file is folded in the same way. Spill files are private to the task and go with it.

Ids find their group by the content's SHA-256; that no two contents share one is checked where contents are compared, and
an error if it ever fails. Groups of any size are joined evenly.

Cases: null text counts as empty; rows with a null doc_id join their group, and stay only if all its ids are null;
repeated rows (same id and text) are one document, of which the row whose other columns hash lowest stays; an empty table
gives an empty result; no column of the input is lost, whatever its name.
"""

from __future__ import annotations

import pickle
import shutil
import tempfile
from collections.abc import Callable, Iterable, Iterator
from typing import Any

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evalpipe.llm.frames import CHUNK_BYTES, with_groups

BUDGET_BYTES = 64 << 20
FANOUT = 16


class OpenTable:
    """Open addressing with linear probing; a slot holds a record's place, and equality compares whole contents."""

    def __init__(self, size: int = 1024):
        self.mask, self.slots, self.rows, self.bytes = size - 1, [-1] * size, [], 0

    def _slot(self, digest: bytes, text: str) -> int:
        i = int.from_bytes(digest[:8], "little") & self.mask
        while (k := self.slots[i]) >= 0:
            if self.rows[k][0] == digest:
                if self.rows[k][1] != text:
                    raise ValueError("two contents share a SHA-256")
                return i
            i = (i + 1) & self.mask
        return i

    def fold(self, digest: bytes, text: str, top: Any, n: int, room: bool, pick: Callable[[Any, Any], Any], size: int) -> bool:
        """Folds a record into its row; a new row is made only if there is room. False: not taken."""
        i = self._slot(digest, text)
        if (k := self.slots[i]) >= 0:
            r = self.rows[k]
            r[2] = pick(r[2], top)
            r[3] += n
            return True
        if not room:
            return False
        self.slots[i] = len(self.rows)
        self.rows.append([digest, text, top, n])
        self.bytes += len(text) + size + 120
        if 2 * len(self.rows) > self.mask:
            self.mask = 2 * self.mask + 1
            self.slots = [-1] * (self.mask + 1)
            for j, r in enumerate(self.rows):
                self.slots[self._free(r[0])] = j
        return True

    def _free(self, digest: bytes) -> int:
        i = int.from_bytes(digest[:8], "little") & self.mask
        while self.slots[i] >= 0:
            i = (i + 1) & self.mask
        return i


def larger(a: Any, b: Any) -> Any:
    """The larger id; null is below all."""
    return b if a is None else a if b is None else max(a, b)


def grace_fold(records: Iterable[tuple[bytes, str, Any, int]], budget: int = BUDGET_BYTES, level: int = 0, pick: Callable[[Any, Any], Any] = larger, size: Callable[[Any], int] = lambda _: 0) -> Iterator[list]:
    """Rows [digest, text, what `pick` leaves of the third values, count] of distinct contents; memory stays near the budget,
    in which a third value takes `size` bytes."""
    table, files, folder = OpenTable(), {}, None
    try:
        for digest, text, top, n in records:
            if not table.fold(digest, text, top, n, table.bytes < budget or not table.rows, pick, size(top)):
                if folder is None:
                    folder = tempfile.mkdtemp(prefix="grace-")
                b = (digest[(8 + level // 2) % len(digest)] >> (4 * (level % 2))) % FANOUT
                if b not in files:
                    files[b] = open(f"{folder}/{b}", "wb")  # noqa: SIM115
                pickle.dump((digest, text, top, n), files[b], 5)
        yield from table.rows
        table = None
        for f in files.values():
            f.close()
        for b in files:
            yield from grace_fold(_read(f"{folder}/{b}"), budget, level + 1, pick, size)
    finally:
        if folder:
            for f in files.values():
                f.close()
            shutil.rmtree(folder, ignore_errors=True)


def _read(path: str) -> Iterator[tuple]:
    with open(path, "rb") as f:
        while True:
            try:
                yield pickle.load(f)  # noqa: S301  written by this task
            except EOFError:
                return


def groups(docs: DataFrame, key: str = "doc_id", text: str = "text", budget: int = BUDGET_BYTES) -> DataFrame:
    """(text_sha256, keep_id, group_size) of each distinct content."""
    kind = docs.schema[key].dataType
    rows = docs.select(F.col(key).alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text")).withColumn("digest", F.unhex(F.sha2("text", 256)))

    def combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            seen: dict[str, list] = {}
            for i, t, d in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if r := seen.get(t):
                    r[1] = i if r[1] is None else r[1] if i is None else max(r[1], i)
                    r[2] += 1
                else:
                    seen[t] = [d, i, 1]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in seen.values()], pa.binary()), pa.array(list(seen), pa.string()), pa.array([r[1] for r in seen.values()], b.schema.field(0).type), pa.array([r[2] for r in seen.values()], pa.int64())], ["digest", "text", "id", "n"])

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        id_type = []

        def records() -> Iterator[tuple]:
            for b in batches:
                id_type.append(b.schema.field(2).type)
                yield from zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)

        out: list[tuple] = []

        def batch() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[0].hex() for r in out], pa.string()), pa.array([r[1] for r in out], id_type[0]), pa.array([r[2] for r in out], pa.int64())], ["text_sha256", "keep_id", "group_size"])

        for r in grace_fold(records(), budget):
            out.append((r[0], r[2], r[3]))
            if len(out) == 10_000:
                yield batch()
                out.clear()
        if out:
            yield batch()

    shipped = rows.mapInArrow(combine, f"digest binary, text string, id {kind.simpleString()}, n long")
    return shipped.repartition("digest").mapInArrow(fold, f"text_sha256 string, keep_id {kind.simpleString()}, group_size long")


def exact_classes(docs: DataFrame, key: str = "doc_id", text: str = "text", budget: int = BUDGET_BYTES) -> DataFrame:
    """One row per document: its id, keep_id, group_size, kept, text_sha256. The join carries no texts."""
    mine = docs.select(F.col(key), F.sha2(F.coalesce(F.col(text), F.lit("")), 256).alias("text_sha256"))
    out = with_groups(mine, groups(docs, key, text, budget), ["text_sha256"], "group_size", docs.count())
    return out.select(key, "keep_id", "group_size", F.col(key).eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def _order(row: tuple) -> tuple:
    """Of two rows of one content the one whose order is larger stays."""
    return (row[0] is not None, 0 if row[0] is None else row[0], -row[1])


def drop_exact_copies(docs: DataFrame, key: str = "doc_id", text: str = "text", budget: int = BUDGET_BYTES) -> DataFrame:
    """The documents that stay, with all their columns; of repeated rows one stays.

    The other columns travel with their text, so that all cross the network once, less the copies within a batch."""
    own = docs.columns
    d = docs.toDF(*[f"c{i}" for i in range(len(own))])
    k, t = f"c{own.index(key)}", f"c{own.index(text)}"
    names = d.columns
    others = [c for c in names if c != t]
    hashed = [F.to_json(F.struct(f.name)) if "map<" in f.dataType.simpleString() else F.col(f.name) for f in d.schema]  # maps have no hash
    full = F.coalesce(F.col(t), F.lit(""))
    rows = d.select(full.alias("text"), F.unhex(F.sha2(full, 256)).alias("digest"), F.col(k).alias("id"), F.xxhash64(*hashed).alias("tie"), F.struct(*others, F.col(t).isNull().alias("null")).alias("rest"))

    def combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            best: dict[str, tuple[tuple, int]] = {}
            for i, (content, *row) in enumerate(zip(b.column(0).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)):
                order = _order(row)
                if content not in best or order > best[content][0]:
                    best[content] = (order, i)
            yield b.take(pa.array([i for _, i in best.values()], pa.int64()))

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types: dict[str, pa.DataType] = {}

        def records() -> Iterator[tuple]:
            for b in batches:
                if not types:
                    types.update({t: b.schema.field(0).type}, **{f.name: f.type for f in b.schema.field(4).type})
                rest = (pickle.dumps(r, 5) for r in b.column(4).to_pylist())
                for content, digest, i, tie, r in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), rest, strict=True):
                    yield digest, content, (i, tie, r), 1

        def batch(out: list[dict]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[c] for r in out], types[c]) for c in names], names)

        out, held = [], 0
        for _, content, row, _ in grace_fold(records(), budget, 0, lambda a, b: max(a, b, key=_order), lambda row: len(row[2])):
            r = pickle.loads(row[2])  # noqa: S301  pickled by this task
            out.append(r | {t: None if r["null"] else content})
            held += len(content) + len(row[2])
            if held > CHUNK_BYTES:
                yield batch(out)
                out, held = [], 0
        if out:
            yield batch(out)

    kept = rows.mapInArrow(combine, rows.schema).repartition("digest").mapInArrow(fold, T.StructType([T.StructField(f.name, f.dataType) for f in d.schema]))
    return kept.toDF(*own)
