"""Exact n-gram Jaccard join of documents by set relations: block-skipping over position-ordered index lists, and answers
that follow from a similar set's answers.

A document's set holds its distinct k-word shingles (A-Z lower-cased); with fewer words, the whole sequence. Documents
link when the sets' Jaccard similarity reaches the threshold. Steps, all over whole tables:

1. `profile`: one row a document (set size, 128-bit digest of its words, 512-bit parity sketch) and the shingles that a
   batch holds twice or more, whose summed counts order shingles from rare to frequent. Any order gives right answers; the
   counted one keeps frequent passages out of prefixes. Documents with the same words are one node from here on.
2. `postings`: each set's prefix in that order, (shingle, document, size, position); lists of one entry go.
3. Lists are sorted by (size, position) and read in blocks. Pairs of blocks are skipped by their size and position
   bounds; inside, pairs pass the size, position and sketch bounds, all exact (the sketches' distance is at most the
   sets' symmetric difference). First every entry takes the best partner of the first block that has one; after those
   pairs are verified on the texts, answers are derived: entries already connected need no comparison, and the second
   reading of the lists compares only entries of different components, all of them.
   Joins whose sides grow with the input are sort-merge at every size.
4. Components of the verified links give each document its class.

No cap is set on lists, partners or components, and a group of n near copies is connected by about n verified pairs.
Hashes of shingles bring pairs together; a pair links by its texts' words (`overlaps`).

Cases: null, empty and wordless texts have size 0, link with nothing and are their own component; a row with a null id has
no component and links nothing; rows that repeat an id share its component, which then joins what any of them links with;
an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evalpipe.llm.components import components
from evalpipe.llm.frames import Scratch, chunks, text_buffer, with_groups
from evalpipe.llm.words import LOWER, SPACE_SEP, TO_LOWER, hashes, name, spans, whole, window_codes, windows, word_codes

WORDS, PERCENT = 5, 80
SKETCH_WORDS = 8  # of 64 bits
HOT_SHINGLES = 1 << 18
BLOCK = 512
_U = np.uint64


def shingle_sets(arr: pa.Array, k: int = WORDS) -> Iterator[tuple[np.ndarray, tuple[int, int]]]:
    """The sorted distinct shingle hashes of each text, and the digest of its words."""
    buf, off = text_buffer(arr)
    for lo, hi in chunks(off):
        part = buf[off[lo] : off[hi]]
        s, e, first = spans(part, off[lo : hi + 1] - off[lo], SPACE_SEP)
        h = hashes(part, s, e, True)
        w, data = windows(h, k), part.tobytes().translate(TO_LOWER)
        for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
            me = name(data[s[a] : e[b - 1]].split()) if b > a else (0, 0)
            if b - a >= k:
                x = np.sort(w[a : b - k + 1])
                yield x[np.concatenate([[True], x[1:] != x[:-1]])], me
            else:
                yield np.array([whole(h[a:b])], _U) if b > a else np.zeros(0, _U), me


def overlaps(left: pa.Array, right: pa.Array, k: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Sizes of intersection and union of the sets of each pair of texts, by their words."""
    sides = [text_buffer(left), text_buffer(right)]
    inter, union = np.zeros(len(left), np.int64), np.zeros(len(left), np.int64)
    for lo, hi in chunks(sides[0][1] + sides[1][1]):
        parts = [buf[off[lo] : off[hi]] for buf, off in sides]
        ends = [off[lo + 1 : hi + 1] - off[lo] for _, off in sides]
        buf, m = LOWER[np.concatenate(parts)], hi - lo
        s, e, first = spans(buf, np.concatenate([[0], ends[0], ends[1] + len(parts[0])]), SPACE_SEP)
        codes = word_codes(buf, s, e, hashes(buf, s, e, False))
        n = np.diff(first)
        many = np.maximum(n - k + 1, 0)
        doc = np.repeat(np.arange(2 * m), many)
        at = first[doc] + np.arange(len(doc)) - (np.cumsum(many) - many)[doc]
        w, pair, side = window_codes(codes, at, k), doc % m, doc // m
        o = np.lexsort((side, w, pair))
        w, pair, side = w[o], pair[o], side[o]
        both = (w[1:] == w[:-1]) & (pair[1:] == pair[:-1])
        new = np.ones(len(w), bool)
        new[1:] = ~both | (side[1:] != side[:-1])
        i = np.bincount(pair[1:][both & (side[1:] != side[:-1])], minlength=m)
        u = np.bincount(pair[new], minlength=m) - i
        short = (n > 0) & (n < k)  # the whole sequence is the only shingle
        for p in np.flatnonzero(short[:m] | short[m:]).tolist():
            same = n[p] == n[m + p] and np.array_equal(codes[first[p] : first[p + 1]], codes[first[m + p] : first[m + p + 1]])
            i[p], u[p] = int(same), u[p] + int(short[p]) + int(short[m + p]) - int(same)
        inter[lo:hi], union[lo:hi] = i, u
    return inter, union


def prefix_size(n: int, percent: int = PERCENT) -> int:
    return n - -(-percent * n // 100) + 1


def least_overlap(n: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    """The smallest intersection of linked sets whose sizes sum to n: 100 i >= p (n - i)."""
    return -(-percent * n // (100 + percent))


def sketch(x: np.ndarray) -> bytes:
    """Parities of the numbers of shingles that fall on each bit."""
    bits = np.bincount((x >> _U(17)).astype(np.int64) % (64 * SKETCH_WORDS), minlength=64 * SKETCH_WORDS) & 1
    return np.packbits(bits.astype(np.uint8)).tobytes()


_PROFILE = "kind int, doc_id long, n long, set_a long, set_b long, sketch binary"


def profile(docs: DataFrame, k: int = WORDS) -> DataFrame:
    """kind 0: a document; kind 1: shingle set_a, held by n documents of a batch."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column(0).to_pylist()
            rows, pending, held = [], [], 0
            for i, (x, me) in zip(ids, shingle_sets(b.column(1), k), strict=True):
                rows.append((0, i, len(x), *me, sketch(x) if len(x) else None))
                pending.append(x)
                held += len(x)
                if held >= 1 << 20 or len(rows) == len(ids):
                    every = np.sort(np.concatenate(pending))
                    first = np.flatnonzero(np.concatenate([[True], every[1:] != every[:-1]])) if len(every) else np.zeros(0, np.int64)
                    times = np.diff(np.append(first, len(every)))
                    for v, c in zip(every[first[times > 1]].view(np.int64).tolist(), times[times > 1].tolist(), strict=True):
                        rows.append((1, None, c, v, 0, None))
                    yield _rows(rows)
                    ids, rows, pending, held = ids[sum(r[0] == 0 for r in rows) :], [], [], 0

    def _rows(rows: list[tuple]) -> pa.RecordBatch:
        kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], [c.split()[0] for c in _PROFILE.split(", ")])

    return docs.select("doc_id", "text").mapInArrow(scan, _PROFILE)


class HotOrder:
    """Ranks of the most frequent shingles; all others have rank 0."""

    def __init__(self, shingles: np.ndarray, counts: np.ndarray):
        o = np.argsort(shingles)
        self.known = shingles[o]
        self.rank = np.minimum(15, np.log2(np.maximum(counts[o], 2)).astype(np.int64) + 0).astype(_U)
        self.bits = np.zeros(1 << 20, bool)
        self.bits[self.known >> _U(44)] = True

    def keys(self, x: np.ndarray) -> np.ndarray:
        """What shingles are sorted by: rank first, then value."""
        key = x >> _U(4)
        at = np.flatnonzero(self.bits[x >> _U(44)])
        if len(at):
            p = np.minimum(np.searchsorted(self.known, x[at]), len(self.known) - 1)
            hit = self.known[p] == x[at]
            key[at[hit]] |= self.rank[p[hit]] << _U(60)
        return key


def hot_order(prof: DataFrame) -> HotOrder:
    """From the at most HOT_SHINGLES most frequent; fewer or more of them change the speed alone."""
    hot = prof.where("kind = 1").groupBy("set_a").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "set_a").limit(HOT_SHINGLES).toArrow()
    return HotOrder(hot.column(0).combine_chunks().to_numpy(zero_copy_only=False).astype(np.int64).view(_U) if len(hot) else np.zeros(0, _U), hot.column(1).combine_chunks().to_numpy(zero_copy_only=False) if len(hot) else np.zeros(0, np.int64))


def postings(docs: DataFrame, order: Broadcast, k: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(token, doc_id, n, pos) of prefixes; equal sets of a batch are listed once, under the first one's id."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            seen: set[tuple] = set()
            out: list[tuple] = []
            held = 0
            for i, (x, me) in zip(b.column(0).to_pylist(), shingle_sets(b.column(1), k), strict=True):
                if i is None or not len(x) or me in seen:
                    continue
                seen.add(me)
                p = prefix_size(len(x), percent)
                key = order.value.keys(x)
                pick = np.argsort(key, kind="stable")[:p]
                out.append((x[pick], i, len(x), p))
                held += p
                if held >= 1 << 18:
                    yield _lists(out)
                    out, held = [], 0
            if out:
                yield _lists(out)

    def _lists(out: list[tuple]) -> pa.RecordBatch:
        p = np.array([o[3] for o in out])
        return pa.RecordBatch.from_arrays(
            [pa.array(np.concatenate([o[0] for o in out]).view(np.int64)), pa.array(np.repeat(np.array([o[1] for o in out], np.int64), p)), pa.array(np.repeat(np.array([o[2] for o in out], np.int32), p)), pa.array(np.concatenate([np.arange(o[3], dtype=np.int32) for o in out]))],
            ["token", "doc_id", "n", "pos"],
        )

    return docs.select("doc_id", "text").mapInArrow(scan, "token long, doc_id long, n int, pos int")


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[dict[str, np.ndarray]]:
    """Whole runs of equal tokens of a sorted partition, many at a time; a run longer than a batch is gathered."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        t = b.column(0).to_numpy()
        cut = int(np.searchsorted(t, t[-1]))  # the last token may go on
        if cut or (held and held[-1].column(0)[-1].as_py() != t[0]):
            if held and held[-1].column(0)[-1].as_py() == t[0]:
                end = int(np.searchsorted(t, t[0], "right")) if cut else 0
                yield _table([*held, b.slice(0, max(end, cut))])
            else:
                if held:
                    yield _table(held)
                if cut:
                    yield _table([b.slice(0, cut)])
            held = [b.slice(cut)]
        else:
            held.append(b)
    if held:
        yield _table(held)


def _table(parts: list[pa.RecordBatch]) -> pa.Table:
    return pa.Table.from_batches(parts).combine_chunks()


def lists_of_many(posts: DataFrame) -> DataFrame:
    """Postings whose token has two entries or more. Streams a sorted partition; holds one row."""
    names = posts.columns

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: pa.RecordBatch | None = None  # the last row, not yet decided, or already given
        given = False
        for b in batches:
            if not b.num_rows:
                continue
            t = b.column(0).to_numpy()
            same = t[1:] == t[:-1]
            keep = np.zeros(len(t), bool)
            keep[1:] |= same
            keep[:-1] |= same
            if last is not None and last.column(0)[0].as_py() == t[0]:
                if not given:
                    yield last
                keep[0] = True
            given = bool(keep[-1])
            if keep.any():
                yield b.filter(pa.array(keep))
            last = b.slice(len(t) - 1)

    return posts.repartition("token").sortWithinPartitions("token").select(*names).mapInArrow(scan, posts.schema)


def _candidates(g: dict[str, np.ndarray], percent: int, every: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs (i, j) of one list that pass all bounds. every: all that lie in different components; else for each entry
    the best of the first block that has one."""
    n, rest, sk, comp = g["n"], g["n"] - g["pos"] - 1, g["sketch"], g["comp"]
    m = len(n)
    done = np.zeros(m, bool)
    blocks = [(lo, min(lo + BLOCK, m)) for lo in range(0, m, BLOCK)]
    reach = [(int(n[a]), int(n[z - 1]), int(rest[a:z].max()), comp[a] if (comp[a:z] == comp[a]).all() else None) for a, z in blocks]
    for q, (a, z) in enumerate(blocks):
        for r in range(q, -1, -1):
            c, d = blocks[r]
            if 100 * reach[r][1] < percent * reach[q][0]:
                break  # lists are sorted by size: no earlier block reaches this one
            if min(reach[q][2], reach[r][2]) + 1 < least_overlap(reach[q][0] + reach[r][0], percent):
                continue  # too little is left behind the common token in either block
            if every and reach[q][3] is not None and reach[q][3] == reach[r][3]:
                continue
            if not every and done[a:z].all() and done[c:d].all():
                continue
            both = n[a:z, None] + n[None, c:d]
            need = least_overlap(both, percent)
            ok = (100 * n[None, c:d] >= percent * n[a:z, None]) & (1 + np.minimum(rest[a:z, None], rest[None, c:d]) >= need)
            if q == r:
                ok &= np.arange(a, z)[:, None] > np.arange(c, d)[None, :]
            ok &= comp[a:z, None] != comp[None, c:d]
            i, j = np.nonzero(ok)
            if not len(i):
                continue
            apart = np.bitwise_count(sk[a + i] ^ sk[c + j]).sum(1, dtype=np.int64)
            fits = apart <= (both - 2 * need)[i, j]
            i, j, apart = i[fits] + a, j[fits] + c, apart[fits]
            if not len(i):
                continue
            if every:
                yield i, j
                continue
            for mine, other in ((i, j), (j, i)):
                o = np.lexsort((apart, mine))
                first = o[np.concatenate([[True], mine[o][1:] != mine[o][:-1]])]
                new = first[~done[mine[first]]]
                done[mine[new]] = True
                yield mine[new], other[new]


#: Lists of at most so many entries are compared all together, by their distance in the sorted rows.
SHORT = 16


def _short(tok, n, rest, sk, comp, short, percent: int, every: bool) -> tuple[np.ndarray, np.ndarray]:
    """What _candidates gives, for all short lists at once."""
    found_i, found_j, found_d = [], [], []
    for d in range(1, SHORT):
        i = np.flatnonzero((tok[d:] == tok[:-d]) & short[d:] & (comp[d:] != comp[:-d]))
        if not len(i):
            continue
        j = i + d
        both = n[i] + n[j]
        need = least_overlap(both, percent)
        ok = (100 * n[i] >= percent * n[j]) & (1 + np.minimum(rest[i], rest[j]) >= need)
        i, j, most = i[ok], j[ok], (both - 2 * need)[ok]
        apart = np.bitwise_count(sk[i] ^ sk[j]).sum(1, dtype=np.int64)
        fits = apart <= most
        found_i.append(i[fits])
        found_j.append(j[fits])
        found_d.append(apart[fits])
    if not found_i:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    i, j, d = np.concatenate(found_i), np.concatenate(found_j), np.concatenate(found_d)
    if every:
        return i, j
    mine, other, d = np.concatenate([i, j]), np.concatenate([j, i]), np.concatenate([d, d])
    o = np.lexsort((other, d, mine))
    first = o[np.concatenate([[True], mine[o][1:] != mine[o][:-1]])] if len(o) else o
    return mine[first], other[first]


def candidate_pairs(lists: DataFrame, percent: int, every: bool) -> DataFrame:
    """Distinct (a, b), a < b. lists: token, doc_id, n, pos, comp, sketch; an entry may come twice."""
    dealt = lists.repartition("token").sortWithinPartitions("token", "n", "pos", "doc_id").select("token", "doc_id", "n", "pos", "comp", "sketch")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _grouped(batches):
            tok, doc, n, pos, comp = (t[c].to_numpy() for c in ("token", "doc_id", "n", "pos", "comp"))
            raw = t["sketch"].combine_chunks()
            raw = raw.chunk(0) if isinstance(raw, pa.ChunkedArray) else raw
            sk = np.frombuffer(b"".join(raw.to_pylist()), _U).reshape(len(tok), SKETCH_WORDS)
            one = np.ones(len(tok), bool)
            one[1:] = (tok[1:] != tok[:-1]) | (doc[1:] != doc[:-1])
            tok, doc, n, pos, comp, sk = tok[one], doc[one], n[one].astype(np.int64), pos[one].astype(np.int64), comp[one], sk[one]
            cut = np.flatnonzero(np.concatenate([[True], tok[1:] != tok[:-1], [True]]))
            size = np.diff(cut)
            i, j = _short(tok, n, n - pos - 1, sk, comp, np.repeat(size <= SHORT, size), percent, every)
            a, b = [doc[i]], [doc[j]]
            for lo, hi in zip(cut[:-1][size > SHORT].tolist(), cut[1:][size > SHORT].tolist(), strict=True):
                if (comp[lo:hi] == comp[lo]).all():
                    continue
                g = {"n": n[lo:hi], "pos": pos[lo:hi], "sketch": sk[lo:hi], "comp": comp[lo:hi]}
                for i, j in _candidates(g, percent, every):
                    a.append(doc[lo + i])
                    b.append(doc[lo + j])
                    if sum(map(len, a)) > 1 << 20:
                        yield _pairs(a, b)
                        a, b = [], []
            if a and sum(map(len, a)):
                yield _pairs(a, b)

    def _pairs(a: list, b: list) -> pa.RecordBatch:
        x, y = np.concatenate(a), np.concatenate(b)
        u = np.unique(np.stack([np.minimum(x, y), np.maximum(x, y)], 1), axis=0)
        return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(u[:, 0])), pa.array(np.ascontiguousarray(u[:, 1]))], ["a", "b"])

    return dealt.mapInArrow(scan, "a long, b long").distinct()


def verify(pairs: DataFrame, texts: DataFrame, k: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(a, b, overlap, joined) of the pairs that link, by their texts' sets."""
    ta, tb = texts.select(F.col("rep").alias("a"), F.col("text").alias("ta")), texts.select(F.col("rep").alias("b"), F.col("text").alias("tb"))
    full = pairs.hint("merge").join(ta, "a").hint("merge").join(tb, "b").select("a", "b", "ta", "tb")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for big in batches:
            for lo in range(0, big.num_rows, 512):
                b = big.slice(lo, 512)
                i, u = overlaps(b.column(2), b.column(3), k)
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(i), pa.array(u)], ["a", "b", "overlap", "joined"]).filter(pa.array(100 * i >= percent * u))

    return full.mapInArrow(scan, "a long, b long, overlap long, joined long")


def classes(docs: DataFrame, scratch: Scratch, k: int = WORDS, percent: int = PERCENT, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (smallest id reachable by links)."""
    docs = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    prof = scratch.keep(profile(docs, k), "profile")
    me = F.struct("set_a", "set_b")
    if prof.where("kind = 0 AND n > 0 AND doc_id IS NOT NULL").groupBy("doc_id").agg((F.min(me) != F.max(me)).alias("x")).where("x").limit(1).count():
        return _by_row(docs, scratch, k, percent)
    return _classes(docs, prof, scratch, k, percent)


def _by_row(docs: DataFrame, scratch: Scratch, k: int, percent: int) -> DataFrame:
    """classes where an id has several texts: rows are joined under numbers of their own, then rows of an id are brought together."""
    rows = scratch.keep(docs.withColumn("row", F.when(F.col("doc_id").isNotNull(), F.monotonically_increasing_id())), "rows")
    named = rows.select(F.col("row").alias("doc_id"), "text")
    got = _classes(named, scratch.keep(profile(named, k), "profile"), scratch, k, percent)
    mine = scratch.keep(got.where("doc_id IS NOT NULL").join(rows.select("row", F.col("doc_id").alias("id")), F.col("doc_id") == F.col("row")).select("id", "n_shingles", "component_id"), "row-classes")
    worded = mine.where("n_shingles > 0")
    one = worded.groupBy(F.col("id").alias("of")).agg(F.min("component_id").alias("b"))
    joined = components(worded.join(one, worded["id"] == one["of"]).select(F.col("component_id").alias("a"), "b").distinct(), scratch)
    x = worded.join(joined, worded["component_id"] == joined["node"], "left").withColumn("c", F.coalesce("label", "component_id"))
    least = x.groupBy(F.col("c").alias("g")).agg(F.min("id").alias("least"))
    out = x.join(least, x["c"] == least["g"]).select(F.col("id").alias("doc_id"), "n_shingles", F.col("least").alias("component_id"))
    blank = mine.where("n_shingles = 0").select(F.col("id").alias("doc_id"), "n_shingles", F.col("id").alias("component_id"))
    return scratch.keep(out.union(blank).union(got.where("doc_id IS NULL")), "classes")


def _classes(docs: DataFrame, prof: DataFrame, scratch: Scratch, k: int, percent: int) -> DataFrame:
    """classes of documents whose ids have one text each. prof: their kept profile."""
    spark = docs.sparkSession
    own = prof.where("kind = 0")
    order = spark.sparkContext.broadcast(hot_order(prof))
    named = own.where("n > 0 AND doc_id IS NOT NULL").select("doc_id", "n", "set_a", "set_b", "sketch")
    same = named.groupBy("set_a", "set_b").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"))
    node = scratch.keep(with_groups(named, same, ["set_a", "set_b"], "copies", own.count()).select("doc_id", "n", "rep", "sketch"), "nodes")
    posts = scratch.keep(lists_of_many(postings(docs, order, k, percent)), "lists")
    by_id = node.select("doc_id", "rep", "sketch").dropDuplicates(["doc_id", "rep"])
    lists = posts.join(by_id, "doc_id").select("token", F.col("rep").alias("doc_id"), "n", "pos", "sketch")
    found = scratch.keep(candidate_pairs(lists.withColumn("comp", F.col("doc_id")), percent, every=False), "pairs")
    wanted = found.select(F.col("a").alias("rep")).union(found.select("b")).distinct()
    texts = scratch.keep(docs.join(wanted.hint("merge"), docs["doc_id"] == wanted["rep"], "left_semi").select(F.col("doc_id").alias("rep"), "text").dropDuplicates(["rep"]), "texts")
    links = scratch.keep(verify(found, texts, k, percent).select("a", "b"), "verified")
    comp = components(links, scratch)
    # only sets with a candidate, in lists that still hold two components, are read again, and only then get their sketches
    partners = by_id.join(wanted.hint("merge"), "rep", "left_semi")  # a set without any candidate above has none here
    classed = partners.join(comp.hint("merge"), partners["rep"] == comp["node"], "left").select("doc_id", "rep", F.coalesce("label", "rep").alias("comp"))
    slim = posts.join(classed.hint("merge"), "doc_id").select("token", F.col("rep").alias("doc_id"), "n", "pos", "comp").repartition("token")
    open_ = slim.groupBy("token").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("token")
    after = slim.join(open_.hint("merge"), "token", "left_semi")
    sketches = by_id.select(F.col("rep").alias("doc_id"), "sketch").dropDuplicates(["doc_id"])
    more = scratch.keep(candidate_pairs(after.join(sketches.hint("merge"), "doc_id"), percent, every=True).join(found, ["a", "b"], "left_anti"), "more")
    scratch.drop(posts, found)
    all_links = links.union(verify(more, texts, k, percent).select("a", "b"))
    final = components(all_links, scratch)
    out = node.join(final, node["rep"] == final["node"], "left")
    blank = own.where("n = 0 OR doc_id IS NULL").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    done = scratch.keep(out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("label", "rep").alias("component_id")).union(blank), "classes")
    scratch.drop(prof, node, texts, links, more)
    return done


def one_of_each(docs: DataFrame, scratch: Scratch, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents whose id is their component's smallest, and all that have no id; columns stay."""
    c = classes(docs, scratch, key=key, text=text).where("doc_id = component_id").select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(c, docs[key].cast("long") == c["__id"], "left_semi").union(docs.where(F.col(key).isNull()))
