"""License scan: an Aho-Corasick automaton over normalised words finds notice phrases and identifier tags; a
shunting-yard parser evaluates the tags' and/or/with expressions.

Texts become words (runs of ASCII letters and digits and of non-ASCII characters, A-Z lower-cased) joined by single
spaces, so a phrase matches exactly where its words stand consecutively. A hit of the tag `spdx license identifier`
is parsed from the text itself.

Cases: null is empty; a text without words has no places; malformed expressions count as tags with no labels; all
places count, overlapping ones too.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from evalpipe.llm.frames import append, free_of
from evalpipe.llm.words import TO_WORDS

#: The base phrases and their labels.
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
#: Further notice phrases, their labels and how much one says.
MORE = {
    "gnu general public license": "gpl", "gnu general public license version 2": "gpl-2", "gnu general public license version 3": "gpl-3", "gnu lesser general public license": "lgpl", "gnu affero general public license": "agpl",
    "mozilla public license": "mpl", "mozilla public license version 2": "mpl-2", "eclipse public license": "epl", "bsd license": "bsd", "isc license": "isc", "creative commons attribution": "cc-by", "creative commons zero": "cc0", "public domain dedication": "cc0",
    "permission is hereby granted free of charge to any person obtaining a copy": "mit", "redistribution and use in source and binary forms": "bsd", "all rights reserved": "all-rights-reserved",
}
TAG = "spdx license identifier"
EVIDENCE = {"base": 0.6, "more": 0.5, "tag": 0.9}
_TAG = re.compile(r"spdx-license-identifier\s*:[ \t]*([^\n\r*#<>\"']*)", re.I)
_TOKEN = re.compile(r"\s*(\(|\)|[A-Za-z0-9.+:_-]+)")
_RANK = {"or": 1, "and": 2, "with": 3}


def parse(expression: str) -> list[str] | None:
    """The expression in postfix order by the shunting yard: with binds before and, and before or. None: malformed."""
    out, stack, operand, at = [], [], True, 0
    text = expression.rstrip()
    while at < len(text):
        if not (m := _TOKEN.match(text, at)):
            return None
        tok, at = m[1], m.end()
        low = tok.lower()
        if tok == "(":
            if not operand:
                return None
            stack.append(tok)
        elif tok == ")":
            if operand:
                return None
            while stack and stack[-1] != "(":
                out.append(stack.pop())
            if not stack:
                return None
            stack.pop()
        elif low in _RANK:
            if operand:
                return None
            while stack and stack[-1] != "(" and _RANK[stack[-1]] >= _RANK[low]:
                out.append(stack.pop())
            stack.append(low)
            operand = True
        elif operand:
            out.append(tok)
            operand = False
        else:
            return None
    if operand or "(" in stack:
        return None
    return out + stack[::-1]


def leading(text: str) -> tuple[str, list[str] | None]:
    """The longest expression that a tag's line begins with, and its postfix; what follows it, a final full stop and comment
    dashes are left out. The whole line and None if there is none or an operator or parenthesis in it stays open."""
    operand, depth, at, whole = True, 0, 0, 0
    while m := _TOKEN.match(text, at):
        tok = m[1].lower()
        if (tok == "(" or tok not in _RANK and tok != ")") != operand or tok == ")" and not depth:
            break
        depth += (tok == "(") - (tok == ")")
        operand = tok == "(" or tok in _RANK
        at = m.end()
        if not operand and not depth:
            whole = at
    head = re.sub(r"[.-]*-{2,}$|\.+$", "", text[:whole]).strip()
    rpn = parse(head) if whole == at else None
    return (head, rpn) if rpn else (text.strip(), None)


def identifiers(postfix: list[str]) -> list[str]:
    """Licences named, without exceptions, lower-cased; versions with .0 are shortened as in the base labels."""
    vals: list[list[str]] = []
    for t in postfix:
        if t in _RANK:
            b, a = vals.pop(), vals.pop()
            vals.append(a if t == "with" else a + b)
        else:
            vals.append([re.sub(r"\.0(?=$|-)", "", t.lower())])
    return sorted(set(vals[0])) if vals else []


def allowed(expression: str, permitted: set[str]) -> bool:
    """Whether the permitted licences satisfy the expression; `a with x` needs a. Malformed: False."""
    if not (rpn := parse(expression)):
        return False
    vals: list[bool] = []
    for t in rpn:
        if t in _RANK:
            b, a = vals.pop(), vals.pop()
            vals.append(a if t == "with" else (a and b) if t == "and" else (a or b))
        else:
            vals.append(re.sub(r"\.0(?=$|-)", "", t.lower()) in permitted)
    return vals[0]


@lru_cache(1)
def automaton() -> ahocorasick.Automaton:
    a = ahocorasick.Automaton()
    for kind, phrases in (("more", MORE), ("base", BASE), ("tag", {TAG: ""})):
        for p, label in phrases.items():
            a.add_word(f" {p} ", (kind, label, len(p) + 1))
    a.make_automaton()
    return a


def scan_text(text: str | None) -> dict:
    words = (text or "").encode("utf-8", "surrogatepass").translate(TO_WORDS).split()
    flat = f" {b' '.join(words).decode('utf-8', 'surrogatepass')} "
    base: list[tuple[int, str]] = []
    labels: set[str] = set()
    notices: set[str] = set()
    tag, doubt, seen, at = False, 1.0, 0, 0
    for end, (kind, label, back) in automaton().iter(flat):
        if kind == "base":
            start = end - back
            seen += flat.count(" ", at, start) if start >= at else -flat.count(" ", start, at)
            at = start
            base.append((seen, label))
        if kind == "tag":
            tag = True
        else:
            notices.add(label)
            doubt *= 1 - EVIDENCE[kind]
    expressions = []
    labels |= notices
    if tag:
        for m in _TAG.finditer(text):
            head, rpn = leading(m[1])
            expressions.append(head)
            if rpn:
                labels.update(identifiers(rpn))
                doubt *= 1 - EVIDENCE["tag"]
    places = [p for p, _ in base]
    return {
        "n_words": len(words), "n_base": len(base), "first_word": min(places, default=None), "last_word": max(places, default=None),
        "base_labels": ",".join(sorted({x for _, x in base})), "labels": ",".join(sorted(labels)), "license_tags": expressions, "score": 1 - doubt, "notices": notices,
    }


FIELDS = [
    T.StructField("n_words", T.LongType()), T.StructField("n_base", T.LongType()), T.StructField("first_word", T.LongType()), T.StructField("last_word", T.LongType()),
    T.StructField("base_labels", T.StringType()), T.StructField("labels", T.StringType()), T.StructField("license_tags", T.ArrayType(T.StringType())), T.StructField("score", T.DoubleType()),
]


def license_scan(docs: DataFrame, text: str = "text") -> DataFrame:
    """The documents with the columns of scan_text: places, labels, tag expressions and a score of 0 to 1."""
    df = free_of(docs, [f.name for f in FIELDS])
    place = df.columns.index(text)
    kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.list_(pa.string()), pa.float64()]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [scan_text(x.as_py()) for x in b.column(place)]
            yield pa.RecordBatch.from_arrays([*b.columns, *(pa.array([r[f.name] for r in rows], k) for f, k in zip(FIELDS, kinds, strict=True))], [*b.schema.names, *(f.name for f in FIELDS)])

    return append(df, FIELDS, scan)


def permitted_only(docs: DataFrame, permitted: set[str], text: str = "text") -> DataFrame:
    """Documents without labels outside the permitted ones; tag expressions are evaluated (a or b needs one of both)."""
    place = docs.columns.index(text)

    def fits(t: str | None) -> bool:
        x = scan_text(t)
        return x["notices"] <= permitted and all(allowed(e, permitted) for e in x["license_tags"])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array([fits(t.as_py()) for t in b.column(place)], pa.bool_()))

    return docs.mapInArrow(scan, docs.schema)
