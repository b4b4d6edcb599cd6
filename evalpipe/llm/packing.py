"""Best-fit packing with exact-complement hashing.

Texts become pieces of at most `room` tokens. Packing needs only the pieces' counts by length: `plan` takes the longest
length left, asks an index of the sums of one, two and three lengths (`SumIndex`) for what fills the gap exactly, and
consumes that combination as often as the counts allow; where no combination is exact, the best fit below the gap is taken
and the rest filled in the same way. Every step uses up a length, so a plan has at most a few steps a length however many
pieces there are.
A piece then finds its sequence by its length and its rank among pieces of that length; ranks are counted over a range
partitioning by (length, id, piece), which splits a length that a third of all pieces share.

Cases: null and empty texts have the end id alone; repeated rows are pieces of their own; an empty table packs nothing.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from evalpipe.llm.frames import Scratch
from evalpipe.llm.tokens import tokenizer, widened

ROOM = 2048
#: Packing comes last in a pipeline, beside what earlier stages left in memory.
CACHE_CHUNKS = 200_000


class SumIndex:
    """Sums of one, two and three lengths, with how many of each length are left.

    The index keeps under each sum the largest length that may still begin a pair, or a triple, of that sum. Counts only
    fall, so a length that can't begin one any more never will, and an entry only moves down: all look-ups together cost
    a walk over each sum's lengths, whatever the counts are."""

    def __init__(self, counts: dict[int, int], room: int):
        self.room = room
        self.left = [0] * (room + 1)
        for k, n in counts.items():
            self.left[k] = n
        self.pair = list(range(-1, room))
        self.triple = list(range(-2, room - 1))

    def take(self, lengths: list[int], times: int = 1) -> None:
        for x in lengths:
            self.left[x] -= times

    def _begins_pair(self, a: int, total: int) -> bool:
        return self.left[a] > 0 and self.left[total - a] > (a == total - a)

    def two(self, total: int) -> list[int] | None:
        """A pair with this sum, the most unequal one."""
        a, low = self.pair[total], (total + 1) // 2
        while a >= low and a > 0 and not self._begins_pair(a, total):
            a -= 1
        self.pair[total] = a
        return [a, total - a] if a >= low and a > 0 else None

    def three(self, total: int) -> list[int] | None:
        """A triple with this sum, with the largest first length."""
        x = self.triple[total]
        while x > 0:
            if self.left[x] and (two := self.two(total - x)):
                if self.left[x] > two.count(x):
                    self.triple[total] = x
                    return [x, *two]
                # the pair would use x up: another pair of that sum may not
                rest = total - x
                for a in range(two[0] - 1, (rest + 1) // 2 - 1, -1):
                    if self._begins_pair(a, rest) and self.left[x] > [a, rest - a].count(x):
                        self.triple[total] = x
                        return [x, a, rest - a]
            x -= 1
        self.triple[total] = x
        return None

    def exact(self, total: int) -> list[int] | None:
        return [total] if self.left[total] else self.two(total) or self.three(total)

    def best(self, total: int) -> int:
        """The largest length left that goes in; 0: none."""
        while total and not self.left[total]:
            total -= 1
        return total


def plan(counts: dict[int, int], room: int = ROOM) -> list[tuple[tuple[int, ...], int]]:
    """(lengths of a sequence, how many such sequences); uses every piece once."""
    index = SumIndex(counts, room)
    out: list[tuple[tuple[int, ...], int]] = []
    for top in range(room, 0, -1):
        while index.left[top]:
            index.take([top])
            items, gap = [top], room - top
            while gap and (best := index.best(gap)):
                got = index.exact(gap) or [best]
                index.take(got)
                items += got
                gap -= sum(got)
            use = {x: items.count(x) for x in items}
            more = min(index.left[x] // n for x, n in use.items())
            index.take(items, more)
            out.append((tuple(items), more + 1))
    return out


def pieces(docs: DataFrame, tokenizer_path: str, room: int = ROOM, end_id: int = 0, key: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]): only documents longer than the room are cut."""
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = tokenizer(tokenizer_path, CACHE_CHUNKS)
        end, width = np.array([end_id], tok.dtype).tobytes(), tok.dtype.itemsize
        for b in batches:
            rows: list[tuple] = []
            for k, t in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                raw = tok.ids(t.as_py()) + end
                for i, lo in enumerate(range(0, len(raw), room * width)):
                    x = widened(raw[lo : lo + room * width], tok.dtype)
                    rows.append((k, i, lo // width, len(x) // 4, zlib.crc32(x), *([x] if with_ids else [])))
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kinds[i]) for i in range(5 + with_ids)], ["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: 5 + with_ids])

    return docs.select(F.col(key).cast("long"), F.col(text)).mapInArrow(cut, schema)


def pack(parts: DataFrame, scratch: Scratch, room: int = ROOM) -> DataFrame:
    """The pieces with sequence_id and offset. The driver sees one count a length."""
    parts = scratch.keep(parts, "cut")  # finding the ranges reads the pieces once more, which mustn't encode them again
    dealt = parts.repartitionByRange("length", "doc_id", "piece").sortWithinPartitions("length")
    names = [*parts.columns, "part", "nth"]

    def rank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, last, seen = TaskContext.get().partitionId(), None, 0
        for b in batches:
            n = b.column(names.index("length")).to_numpy()
            nth = np.arange(len(n)) - np.searchsorted(n, n)
            if len(n) and n[0] == last:
                nth[n == last] += seen
            if len(n):
                seen, last = int(nth[-1]) + 1, n[-1]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.full(len(n), part), pa.int32()), pa.array(nth, pa.int64())], names)

    held = scratch.keep(dealt.mapInArrow(rank, T.StructType([*parts.schema.fields, T.StructField("part", T.IntegerType()), T.StructField("nth", T.LongType())])), "pieces")
    each = held.groupBy("length", "part").agg(F.count("*").alias("n"))
    w = Window.partitionBy("length").orderBy("part")
    each = each.select("length", "part", "n", (F.sum("n").over(w) - F.col("n")).alias("before"))
    counts = {int(r[0]): int(r[1]) for r in each.groupBy("length").agg(F.sum("n")).collect()}  # at most `room` rows
    table: dict[int, list[tuple[int, int, int]]] = {}
    used: dict[int, int] = {}
    seq = 0
    for items, times in plan(counts, room):
        at = 0
        for x in items:
            table.setdefault(x, []).append((used.get(x, 0), seq, at))
            used[x] = used.get(x, 0) + times
            at += x
        seq += times
    slots = held.sparkSession.sparkContext.broadcast({k: np.array(v, np.int64) for k, v in table.items()})
    own = parts.columns

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n, r = b.column(len(own)).to_numpy(), b.column(len(own) + 1).to_numpy()
            seqs, offs = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64)
            for x in np.unique(n).tolist():
                me, t = n == x, slots.value[x]
                i = np.searchsorted(t[:, 0], r[me], "right") - 1
                seqs[me], offs[me] = t[i, 1] + r[me] - t[i, 0], t[i, 2]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(own)], pa.array(seqs), pa.array(offs)], [*own, "sequence_id", "offset"])

    ranked = held.join(each.select("length", "part", "before"), ["length", "part"]).select(*own, F.col("length").alias("__n"), (F.col("before") + F.col("nth")).alias("__rank"))
    return ranked.mapInArrow(place, T.StructType([*parts.schema.fields, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())]))


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, n_tokens, ids): the packed sequences themselves, of pieces with ids. A group has at most `room` ids."""
    g = packed.groupBy("sequence_id").agg(F.sum("length").alias("n_tokens"), F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("p"))
    return g.select("sequence_id", "n_tokens", F.aggregate("p", F.lit(b""), lambda a, x: F.concat(a, x["ids"])).alias("ids"))
