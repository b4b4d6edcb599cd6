"""Removal of long repeats across documents by recompression.

Words are renamed in rounds: the first round names runs of equal words and then pairs, further rounds name pairs of the
symbols so far; a pair is formed where a left-type symbol meets a right-type one, types being bits of the symbols' names.
Names are hashes of what they stand for, hence the same in every task without a lookup, and equal word sequences get equal
symbols inside, up to what their ends may lose to unknown neighbours. For every window of `span` words the rounds tell
which symbols depend on the window's words alone: its core. A window stands under one symbol of its cores (without any,
under its own name), the longest, of those the one with the smallest mixed name, so neighbouring windows mostly share it
and equal windows always do. Long symbols are rarely shared by chance.

1. Documents with the same words are one content, told by a 128-bit digest of their words; the row with the smallest id
   stands for it and all later rows of it lose everything.
2. `signatures`: each content's distinct symbols go to their name's partition, where those held by two documents or more
   are told; symbols that a batch holds twice are known at once, so a frequent one reaches the exchange once a batch.
3. `contexts`: runs of neighbouring windows under one shared symbol go to the symbol's partition with their words, a
   symbol and words once a batch. There the windows are compared word by word, and each document learns the places of those
   that also start in a document with a smaller id. Symbols only bring windows together: an accident in their names costs a
   comparison and never a word.
4. Covered words are cut. Places are those of one content of an id, so rows that share an id don't mix.

Memory: whole groups of a symbol are compared about `GROUP_BYTES` at a time; a larger group is streamed through a table of
`TABLE_WINDOWS` windows, what finds no room in it is spilled to the task's own file and read again.

Cases: null and wordless texts have no words; texts shorter than the span lose nothing; rows with a null id lose nothing;
of rows that share an id none is smaller than the other, so they don't cut each other; repeats inside one document stay; an
empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import pickle
import tempfile
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evalpipe.llm.frames import Scratch, chunks, text_buffer, with_groups
from evalpipe.llm.words import SPACE_SEP, hashes, mix, name, spans, window_codes, windows, word_codes

SPAN, ROUNDS = 13, 3
GROUP_BYTES = 4 << 20
TABLE_WINDOWS = 1 << 20
_U = np.uint64
_NONE = _U(0xFFFFFFFFFFFFFFFF)


def _type(names: np.ndarray, level: int) -> np.ndarray:
    """True: a symbol that may take its left neighbour."""
    return (mix(names + _U(level * 0x9E3779B9)) >> _U(63)).astype(bool)


def cores(h: np.ndarray, first: np.ndarray, span: int = SPAN, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """(starts, symbols): the windows of all documents by their first word, and the symbol each stands under."""
    n = len(h)
    size = np.diff(first)
    many = np.maximum(size - span + 1, 0)
    at = np.repeat(first[:-1], many) + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
    if not len(at):
        return at, np.zeros(0, _U)
    chosen = mix(windows(h, span)[at] + _U(0x77))
    least = np.full(len(at), _NONE)
    edge = np.zeros(n + 1, bool)
    edge[first] = True
    new = edge[:n].copy()
    new[1:] |= h[1:] != h[:-1]
    starts = np.flatnonzero(new)
    index = np.cumsum(new) - 1  # the symbol that holds each word
    ends = np.append(starts[1:], n)
    length = (ends - starts).astype(_U)
    names = np.where(length > 1, mix(h[starts] * _U(3) + length * _U(0xD6E8FEB86659FD93)), h[starts])
    left, right = ends[index[at]], starts[index[at + span - 1]]
    for level in range(1, rounds + 1):
        # a core that starts with a right type, or ends with a left type, may lose it to its neighbour
        takes = _type(names, level)
        ok = left < right
        j = index[np.where(ok, left, 0)]
        left = np.where(ok & takes[j], ends[j], left)
        ok &= left < right
        j = index[np.where(ok, right - 1, 0)]
        right = np.where(ok & ~takes[j], starts[j], right)
        joins = np.zeros(len(names), bool)
        joins[1:] = ~takes[:-1] & takes[1:] & ~edge[starts[1:]]
        fresh = np.flatnonzero(~joins)
        merged = np.zeros(len(names), bool)
        merged[:-1] = joins[1:]
        after = np.append(names[1:], _U(0))
        names = np.where(merged, mix(names * _U(5) + after * _U(0xC2B2AE3D27D4EB4F) + _U(level)), names)[fresh]
        starts = starts[fresh]
        ends = np.append(starts[1:], n)
        index = (np.cumsum(~joins) - 1)[index]
        ok = np.flatnonzero(left < right)
        if not len(ok):
            break
        key = (mix(names) >> _U(5)) | ((_U(31) - np.minimum(ends - starts, 31).astype(_U)) << _U(59))
        a, z = index[left[ok]], index[right[ok] - 1]
        best = key[a]
        for t in range(1, int((z - a).max()) + 1):
            best = np.minimum(best, key[np.minimum(a + t, z)])
        least[ok] = np.minimum(least[ok], best)
    return at, np.where(least == _NONE, chosen, least)


def _words(arr: pa.Array, hashed: bool = True) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, tuple]]:
    """(lo, hi, word hashes if asked for, word bounds, (buffer, starts, ends)) of each chunk of rows."""
    buf, off = text_buffer(arr)
    for lo, hi in chunks(off):
        part = buf[off[lo] : off[hi]]
        s, e, first = spans(part, off[lo : hi + 1] - off[lo], SPACE_SEP)
        yield lo, hi, hashes(part, s, e, False) if hashed else None, first, (part, s, e)


def _split(data: bytes, s: np.ndarray, e: np.ndarray, a: int, z: int) -> list[bytes]:
    """Words a to z of a chunk."""
    return data[s[a] : e[z - 1]].split() if z > a else []


def names(docs: DataFrame) -> DataFrame:
    """(doc_id, n_words, name_a, name_b): a document's words, named."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for _, _, _, first, (buf, s, e) in _words(b.column(1), False):
                data = buf.tobytes()
                rows += [(z - a, *name(_split(data, s, e, a, z))) for a, z in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array([r[i] for r in rows], pa.int64()) for i in range(3))], ["doc_id", "n_words", "name_a", "name_b"])

    return docs.select("doc_id", "text").mapInArrow(scan, "doc_id long, n_words long, name_a long, name_b long")


_TOLD = "name long, doc_id long, known boolean"


def _tell(name: np.ndarray, doc: np.ndarray) -> pa.RecordBatch:
    """Of each name the smallest document is listed for the exchange; all of a batch that holds it twice are known to share."""
    o = np.lexsort((doc, name))
    name, doc = name[o], doc[o]
    new = np.ones(len(name), bool)
    new[1:] = (name[1:] != name[:-1]) | (doc[1:] != doc[:-1])
    name, doc = name[new], doc[new]
    lead = np.ones(len(name), bool)
    lead[1:] = name[1:] != name[:-1]
    known = ~lead
    known[:-1] |= ~lead[1:]
    extra = np.flatnonzero(known & lead)
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate([name, name[extra]]).view(np.int64)), pa.array(np.concatenate([doc, doc[extra]])), pa.array(np.concatenate([~lead, np.ones(len(extra), bool)]))], ["name", "doc_id", "known"])


def _settle(told: DataFrame) -> DataFrame:
    """(doc_id, name) of known rows and of those whose name two listed documents hold."""
    dealt = told.repartition(F.when(F.col("known"), F.xxhash64("doc_id", "name")).otherwise(F.col("name"))).sortWithinPartitions("known", "name", "doc_id")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lead: tuple | None = None  # name and document that the current name starts with, and whether it was given
        given = False
        for b in batches:
            if not b.num_rows:
                continue
            name, doc, known = b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).to_numpy(zero_copy_only=False)
            new = np.ones(len(name), bool)
            new[1:] = (name[1:] != name[:-1]) | known[1:]
            goes_on = lead is not None and not known[0] and lead[0] == name[0]
            new[0] = not goes_on
            group = np.cumsum(new) - (0 if goes_on else 1)  # 0: the group carried over, if it goes on
            heads = np.flatnonzero(new)
            head_doc = np.concatenate([[lead[1]], doc[heads]]) if goes_on else doc[heads]
            later = head_doc[group] != doc  # another document than the group's first
            multi = np.zeros(len(head_doc), bool)
            multi[group[later]] = True
            if goes_on and multi[0] and not given:
                yield pa.RecordBatch.from_arrays([pa.array([lead[1]], pa.int64()), pa.array([lead[0]], pa.int64())], ["doc_id", "name"])
                given = True
            keep = known | multi[group]
            if keep.any():
                yield pa.RecordBatch.from_arrays([pa.array(doc[keep]), pa.array(name[keep])], ["doc_id", "name"])
            last = group[-1]
            if not known[-1]:
                if not (goes_on and last == 0):
                    lead = (int(name[-1]), int(head_doc[last]))
                    given = bool(multi[last])
                elif multi[0]:
                    given = True
            else:
                lead = None

    return dealt.mapInArrow(scan, "doc_id long, name long")


def signatures(docs: DataFrame, span: int = SPAN) -> DataFrame:
    """(name, doc_id, known): distinct symbols of the documents; of a batch's documents with the same words, the first alone."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column(0).to_pylist()
            seen: set[tuple] = set()
            sym, doc, held = [], [], 0
            for lo, _, h, first, (buf, s, e) in _words(b.column(1)):
                at, under = cores(h, first, span)
                cut, data = np.searchsorted(at, first), buf.tobytes()
                for d in range(len(first) - 1):
                    a, z = cut[d], cut[d + 1]
                    if a == z or ids[lo + d] is None or (me := name(_split(data, s, e, first[d], first[d + 1]))) in seen:
                        continue
                    seen.add(me)
                    u = np.unique(under[a:z])
                    sym.append(u)
                    doc.append(np.full(len(u), ids[lo + d], np.int64))
                    held += len(u)
                if held >= 1 << 20:
                    yield _tell(np.concatenate(sym), np.concatenate(doc))
                    sym, doc, held = [], [], 0
            if sym:
                yield _tell(np.concatenate(sym), np.concatenate(doc))

    return docs.select("doc_id", "text").mapInArrow(scan, _TOLD)


def _packed(docs: DataFrame) -> DataFrame:
    """(doc_id, packed) of the documents with ids: the texts as both joins shuffle them, compressed one by one."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [None if t is None else zlib.compress(t.encode(), 1) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.binary())], ["doc_id", "packed"])

    packed = docs.select("doc_id", "text").where("doc_id IS NOT NULL").mapInArrow(pack, "doc_id long, packed binary")
    return packed.where("doc_id IS NOT NULL")  # once more, as an inner join would add it to one of the two plans alone


def _unpacked(arr: pa.Array) -> pa.Array:
    return pa.array([None if t is None else zlib.decompress(t) for t in arr.to_pylist()], pa.binary())


_CONTEXT = "symbol long, doc_id long, name long, starts array<int>, size int, context binary"


def contexts(packed: DataFrame, shared: DataFrame, span: int = SPAN) -> DataFrame:
    """Runs of `size` windows under one shared symbol, with their words, by the content (doc_id, name) that starts them at
    `starts`. Of equal runs of a batch the smallest document's are listed; the others, known to repeat, have no symbol and
    no words. shared: doc_id, symbols."""
    rows = packed.join(shared, "doc_id").select("doc_id", "packed", "symbols")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, lists = b.column(0).to_pylist(), b.column(2)
            held: dict[tuple[int, bytes], list] = {}
            more: list[tuple] = []
            size = 0
            for lo, _, h, first, (buf, s, e) in _words(_unpacked(b.column(1))):
                at, under = cores(h, first, span)
                cut, data = np.searchsorted(at, first), buf.tobytes()
                for d in range(len(first) - 1):
                    a, z, base = cut[d], cut[d + 1], int(first[d])
                    if a == z:
                        continue
                    mine, doc = under[a:z], ids[lo + d]
                    known = np.sort(lists[lo + d].values.to_numpy().view(_U))
                    edge = np.ones(z - a, bool)
                    edge[1:] = mine[1:] != mine[:-1]
                    r = np.flatnonzero(edge)
                    end = np.append(r[1:], z - a)
                    ok = known[np.minimum(np.searchsorted(known, mine[r]), len(known) - 1)] == mine[r]
                    me = name(_split(data, s, e, base, int(first[d + 1])))[0]
                    for x, y, q, p, t in zip(r[ok].tolist(), end[ok].tolist(), mine[r[ok]].view(np.int64).tolist(), s[base + r[ok]].tolist(), e[base + end[ok] + span - 2].tolist(), strict=True):
                        words = data[p:t]
                        got = held.get((q, words))
                        if got is None:
                            held[(q, words)] = [doc, me, [x], y - x]
                            size += t - p
                        elif got[0] < doc:
                            more.append((None, doc, me, [x], y - x, None))
                        elif got[0] > doc:
                            more.append((None, *got, None))
                            held[(q, words)] = [doc, me, [x], y - x]
                        elif got[1] == me:
                            got[2].append(x)
                        else:  # another text of the same id
                            more.append((q, doc, me, [x], y - x, words))
                if size > 32 << 20:
                    yield _context_rows(held, more)
                    held, more, size = {}, [], 0
            if held or more:
                yield _context_rows(held, more)

    return rows.mapInArrow(scan, _CONTEXT)


def _context_rows(held: dict, more: list[tuple]) -> pa.RecordBatch:
    rows = [(q, *v, w) for (q, w), v in held.items()] + more
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.int32(), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], [c.split()[0] for c in _CONTEXT.split(", ")])


_PLACE = "doc_id long, name long, lo int, hi int"


def _places(doc: np.ndarray, name: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(name, pa.int64()), pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32))], ["doc_id", "name", "lo", "hi"])


def _spread(b: pa.RecordBatch | pa.Table, row: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> pa.RecordBatch:
    """Places of window ranges [lo, hi) of context rows, once for each of a row's starts."""
    starts = b.column("starts").combine_chunks() if isinstance(b, pa.Table) else b.column("starts")
    starts = starts.chunk(0) if isinstance(starts, pa.ChunkedArray) else starts
    off, flat = starts.offsets.to_numpy().astype(np.int64), starts.values.to_numpy()
    n = np.diff(off)[row]
    at = np.repeat(off[row], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    r = np.repeat(row, n)
    return _places(b.column("doc_id").to_numpy()[r], b.column("name").to_numpy()[r], flat[at] + np.repeat(lo, n), flat[at] + np.repeat(hi, n))


def _compare(t: pa.Table, span: int) -> pa.RecordBatch:
    """Places of the windows of whole groups that also start in a document with a smaller id."""
    buf, off = text_buffer(t.column("context"))
    s, e, first = spans(buf, off, SPACE_SEP)
    codes = word_codes(buf, s, e, hashes(buf, s, e, False))
    n = np.diff(first) - span + 1
    begin = np.cumsum(n) - n
    row = np.repeat(np.arange(len(n)), n)
    at = first[row] + np.arange(len(row)) - begin[row]
    w, doc = window_codes(codes, at, span), t.column("doc_id").to_numpy()[row]
    o = np.lexsort((doc, w))
    head = np.ones(len(o), bool)
    head[1:] = w[o[1:]] != w[o[:-1]]
    least = doc[o[head]][np.cumsum(head) - 1]
    gone = np.zeros(len(o) + 2, bool)
    gone[1 + o] = doc[o] != least
    edge = np.zeros(len(o) + 1, bool)  # a row's first window, and the end
    edge[begin] = edge[-1] = True
    lo = np.flatnonzero(gone[1:-1] & (~gone[:-2] | edge[:-1]))
    hi = np.flatnonzero(gone[1:-1] & (~gone[2:] | edge[1:])) + 1
    return _spread(t, row[lo], lo - begin[row[lo]], hi - begin[row[lo]])


def _stream_group(parts: Iterable[pa.RecordBatch], span: int, room: int) -> Iterator[pa.RecordBatch]:
    """What _compare gives, for one group too large to hold; its rows come by document. The table keeps each window's first
    document; windows that find no room go to a file in the same order, which is then worked in the same way."""

    def told() -> Iterator[tuple]:
        for b in parts:
            for doc, name, starts, context in zip(*(b.column(c).to_pylist() for c in ("doc_id", "name", "starts", "context")), strict=True):
                words = context.split()
                for i in range(len(words) - span + 1):
                    yield b" ".join(words[i : i + span]), doc, name, [x + i for x in starts]

    source: Iterator[tuple] = told()
    while True:
        first: dict[bytes, int] = {}
        out: list[tuple] = []
        spilled = 0
        with tempfile.TemporaryFile() as f:
            for words, doc, name, starts in source:
                least = first.get(words)
                if least is None:
                    if len(first) < room:
                        first[words] = doc
                    else:
                        pickle.dump((words, doc, name, starts), f, 5)
                        spilled += 1
                elif least < doc:
                    out += [(doc, name, x) for x in starts]
                    if len(out) > 1 << 18:
                        yield _ones(out)
                        out = []
            if out:
                yield _ones(out)
            if not spilled:
                return
            f.seek(0)
            again = tempfile.TemporaryFile()  # noqa: SIM115  closed when read
            while block := f.read(1 << 20):
                again.write(block)
            again.seek(0)
        source = _read(again, spilled)


def _read(f, n: int) -> Iterator[tuple]:
    with f:
        for _ in range(n):
            yield pickle.load(f)  # noqa: S301  written by this task


def _ones(out: list[tuple]) -> pa.RecordBatch:
    doc, name, x = (np.array(c, np.int64) for c in zip(*out, strict=True))
    return _places(doc, name, x, x + 1)


def repeated(told: DataFrame, span: int = SPAN, group_bytes: int = GROUP_BYTES, room: int = TABLE_WINDOWS) -> DataFrame:
    """(doc_id, name, lo, hi): ranges of windows of a content that also start in a document with a smaller id."""
    dealt = told.repartition(F.coalesce("symbol", F.xxhash64("doc_id", "starts"))).sortWithinPartitions("symbol", "doc_id")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []  # whole groups and the one that may go on
        size = 0
        source = iter(batches)
        b = next(source, None)
        while b is not None:
            known = b.column("symbol").null_count  # sorted before all others
            if known:
                k = b.slice(0, known)
                n = k.column("size").to_numpy().astype(np.int64)
                yield _spread(pa.Table.from_batches([k]), np.arange(known), np.zeros(known, np.int64), n)
                b = b.slice(known)
            if not b.num_rows:
                b = next(source, None)
                continue
            held.append(b)
            size += b.column("context").nbytes
            if size < group_bytes:
                b = next(source, None)
                continue
            sym = b.column("symbol").to_numpy()
            cut = int(np.searchsorted(sym, sym[-1]))
            whole, rest = [*held[:-1], b.slice(0, cut)], b.slice(cut)
            if cut == 0 and held[0].column("symbol")[0].as_py() == sym[-1]:  # one group fills all that is held
                ahead: list[pa.RecordBatch] = []

                def one(first=tuple(held), last=sym[-1], ahead=ahead) -> Iterator[pa.RecordBatch]:
                    yield from first
                    for x in source:
                        y = x.column("symbol").to_numpy()
                        z = int(np.searchsorted(y, last, "right"))
                        yield x.slice(0, z)
                        if z < len(y):
                            ahead.append(x.slice(z))
                            return

                yield from _stream_group(one(), span, room)
                held, size = [], 0
                b = ahead[0] if ahead else None
                continue
            if cut == 0:  # the last group began in an earlier batch
                t = pa.Table.from_batches(held)
                every = t.column("symbol").to_numpy()
                at = int(np.searchsorted(every, sym[-1]))
                yield _compare(t.slice(0, at).combine_chunks(), span)
                held = t.slice(at).combine_chunks().to_batches()
            else:
                yield _compare(pa.Table.from_batches(whole).combine_chunks(), span)
                held = [rest]
            size = sum(x.column("context").nbytes for x in held)
            b = next(source, None)
        if held:
            yield _compare(pa.Table.from_batches(held).combine_chunks(), span)

    return dealt.mapInArrow(scan, _PLACE)


def remove_repeats(docs: DataFrame, scratch: Scratch, span: int = SPAN, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_words, n_removed, kept_sha256, kept (the words that stay, joined by one space)."""
    docs = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    own = scratch.keep(names(docs).where((F.col("n_words") >= span) & F.col("doc_id").isNotNull()), "names")
    total = own.count()
    packed = _packed(docs)  # both joins read this one plan, so that texts are shuffled once and the exchange is reused
    first = own.groupBy("name_a", "name_b", "n_words").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"))
    classed = with_groups(own, first, ["name_a", "name_b", "n_words"], "copies", total)
    rep_of = classed.select("doc_id", "rep").distinct()  # a batch lists its first document of equal ones, the smallest stands for all
    held = _settle(signatures(docs, span)).groupBy("doc_id").agg(F.collect_set("name").alias("names"))
    shared = held.join(rep_of, "doc_id").groupBy(F.col("rep").alias("doc_id")).agg(F.flatten(F.collect_list("names")).alias("symbols"))
    copies = classed.where("rep < doc_id").select("doc_id", F.col("name_a").alias("name"), F.lit(0).alias("lo"), (F.col("n_words") - span + 1).cast("int").alias("hi")).distinct()
    marks = repeated(contexts(packed, shared, span), span).union(copies).groupBy("doc_id").agg(F.collect_list(F.struct("name", "lo", "hi")).alias("marks"))
    rows = packed.join(marks, "doc_id", "left").select("doc_id", "packed", "marks")
    unnamed = docs.where("doc_id IS NULL").select("doc_id", F.col("text").cast("binary").alias("packed"), F.lit(None).cast(marks.schema["marks"].dataType).alias("marks"))
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_sha256", T.StringType()), T.StructField("kept", T.StringType())])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column(2)
            out: list[tuple] = []
            plain = b.column(0).null_count  # rows without an id come unpacked
            for lo, _, _, bounds, (buf, s, e) in _words(b.column(1) if plain else _unpacked(b.column(1)), False):
                data = buf.tobytes()
                for d in range(len(bounds) - 1):
                    a, z = int(bounds[d]), int(bounds[d + 1])
                    words, removed = _split(data, s, e, a, z), 0
                    if lists[lo + d].is_valid and z - a >= span:
                        m = lists[lo + d].values
                        mine = m.field("name").to_numpy() == name(words)[0]
                        step = np.zeros(z - a + 1, np.int64)
                        np.add.at(step, m.field("lo").to_numpy()[mine], 1)
                        np.add.at(step, m.field("hi").to_numpy()[mine] + (span - 1), -1)
                        gone = np.cumsum(step)[:-1] > 0
                        removed = int(gone.sum())
                        words = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
                    k = b" ".join(words)
                    out.append((z - a, removed, hashlib.sha256(k).hexdigest(), k.decode()))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array([r[i] for r in out], t) for i, t in enumerate(kinds))], schema.names)

    return rows.mapInArrow(scan, schema).union(unnamed.mapInArrow(scan, schema))
