"""Licence scans: an Aho-Corasick automaton finds notice phrases and identifier tags; a shunting-yard parser reads the
expression after a tag.

A text's A-Z are lower-cased and its words are the runs of 0-9, a-z and everything beyond ASCII. A phrase is found
where its words stand one after the other. After each tag `spdx license identifier` the text up to the next tag or
the end of the line is parsed as licence identifiers joined by and, or, with and brackets (with binds closest, then and, then or); its identifiers
become labels. An expression that does not parse gives the identifiers that the list knows.

An expression is evaluated too. Each term is a burden (0 permissive, 1 weak or excepted copyleft, 2 any other); or offers
the lighter side, and binds to the heavier, with lightens a copyleft by one. The number of choices that an expression
offers follows from sums and products; none is listed but the lightest. A text's choices multiply over its expressions
(it must obey all), its burden is the heaviest of them.

The score is the chance that at least one finding is right, 1 - product of (1 - weight of a label's best evidence).

Cases: a null text is empty; no finding gives empty labels, null places and score 0; no
expression gives null choices, burden and lightest; texts are scanned whole; rows that
repeat are scanned alike; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from lexdep.llm.arrow_text import as_bytes, blocks, column, map_arrow

#: Fixed base phrases and their labels.
BASE_PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
#: Notice phrases of common licences: phrase, label, weight.
NOTICE_PHRASES = (
    ("gnu general public license version 3", "gpl-3", 0.95), ("gnu general public license version 2", "gpl-2", 0.95),
    ("gnu general public license", "gpl", 0.9), ("gnu lesser general public license", "lgpl", 0.9),
    ("gnu affero general public license", "agpl", 0.9), ("mozilla public license version 2", "mpl-2", 0.95),
    ("eclipse public license", "epl", 0.9), ("permission is hereby granted free of charge", "mit", 0.8),
    ("redistribution and use in source and binary forms", "bsd", 0.8), ("bsd 3 clause", "bsd-3-clause", 0.9),
    ("bsd 2 clause", "bsd-2-clause", 0.9), ("isc license", "isc", 0.8), ("boost software license", "bsl", 0.9),
    ("cc by sa", "cc-by-sa", 0.9), ("cc by nd", "cc-by-nd", 0.9), ("cc by 4 0", "cc-by", 0.9), ("cc0 1 0", "cc0", 0.9),
    ("creative commons attribution noncommercial", "cc-by-nc", 0.9), ("creative commons attribution sharealike", "cc-by-sa", 0.9),
    ("all rights reserved", "proprietary", 0.5), ("released into the public domain", "public-domain", 0.8),
)
TAG = "spdx license identifier"
BASE_WEIGHT, TAG_WEIGHT = 0.95, 0.99
#: The greatest number of choices that a long can tell.
MOST_TOLD = 2**63 - 1

_WORD_BYTES = bytes(b | 0x20 if 0x41 <= b <= 0x5A else b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else 0x20 for b in range(256))
_LINE_END = re.compile(rb"[\r\n]")
_TOKEN = re.compile(r"\(|\)|[A-Za-z0-9.+:\-]+")
_LABEL = re.compile(r"[a-z][a-z0-9]*(?:[.\-][a-z0-9]+)*\+?")
_RANK = {"or": 1, "and": 2, "with": 3}
_PERMISSIVE = re.compile(r"(mit|apache|bsd|isc|zlib|unlicense|cc0|bsl|boost|0bsd|ncsa|psf|python|cc-by)(-[0-9a-z.\-]*)?")
_WEAK = re.compile(r"(lgpl|mpl|epl|cddl|ofl)(-[0-9a-z.\-]*)?\+?")
_COPYLEFT = re.compile(r"(a?gpl|lgpl|mpl|epl|cddl)(-[0-9a-z.\-]*)?\+?")
#: Families by which an identifier is known without an expression that parses.
_KNOWN = re.compile(r"(mit|apache|gpl|lgpl|agpl|bsd|mpl|epl|isc|cc|cc0|bsl|unlicense|zlib|artistic|ofl|ncsa|psf|python)(?:[.\-].*)?\+?$")


@lru_cache(1)
def automaton() -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    entries: dict[str, list[tuple[str, float, bool]]] = {}
    for phrase, label in BASE_PHRASES.items():
        entries.setdefault(phrase, []).append((label, BASE_WEIGHT, True))
    for phrase, label, weight in NOTICE_PHRASES:
        entries.setdefault(phrase, []).append((label, weight, False))
    entries.setdefault(TAG, []).append(("", 0.0, False))
    for phrase, meant in entries.items():
        found.add_word(f" {phrase} ", (len(phrase) + 2, meant))
    found.make_automaton()
    return found


def postfix(tokens: list[str]) -> list[str] | None:
    """Shunting-yard: identifiers and operators in evaluation order; None if they do not make an expression."""
    out: list[str] = []
    held: list[str] = []
    operand_next = True
    for token in tokens:
        rank = _RANK.get(token)
        if token == "(":
            if not operand_next:
                return None
            held.append(token)
        elif token == ")":
            if operand_next:
                return None
            while held and held[-1] != "(":
                out.append(held.pop())
            if not held:
                return None
            held.pop()
        elif rank:
            if operand_next:
                return None
            while held and _RANK.get(held[-1], 0) >= rank:
                out.append(held.pop())
            held.append(token)
            operand_next = True
        else:
            if not operand_next:
                return None
            out.append(token)
            operand_next = False
    if operand_next or "(" in held:
        return None
    return out + held[::-1]


@dataclass(frozen=True)
class Terms:
    """What an expression says: its labels, how many choices it offers, the burden and the terms of the lightest one."""

    labels: frozenset[str]
    choices: int
    burden: int
    lightest: tuple[str, ...]


def burden_of(term: str) -> int:
    """Of one identifier, perhaps with an exception."""
    name, _, exception = term.partition(" with ")
    heavy = 0 if _PERMISSIVE.fullmatch(name) else 1 if _WEAK.fullmatch(name) else 2
    return max(heavy - 1, 0) if exception and _COPYLEFT.fullmatch(name) else heavy


def evaluate(expression: str) -> Terms | None:
    """An expression's value; None if it is none."""
    order = postfix([t.lower() for t in _TOKEN.findall(expression)])
    if order is None:
        return None
    stack: list[tuple[int, int, tuple[str, ...], str | None]] = []  # choices, burden, lightest, the identifier if it is just one
    for token in order:
        if token not in _RANK:
            stack.append((1, burden_of(token), (token,), token))
            continue
        right, left = stack.pop(), stack.pop()
        if token == "or":
            best = min(left, right, key=lambda s: (s[1], len(s[2]), s[2]))
            stack.append((left[0] + right[0], best[1], best[2], None))
        elif token == "and":
            stack.append((left[0] * right[0], max(left[1], right[1]), tuple(sorted({*left[2], *right[2]})), None))
        else:
            if left[3] is None or right[3] is None:
                return None
            term = f"{left[3]} with {right[3]}"
            stack.append((1, burden_of(term), (term,), None))
    exceptions = {i - 1 for i, t in enumerate(order) if t == "with"}  # an exception is no licence
    labels = {t for i, t in enumerate(order) if t not in _RANK and i not in exceptions and _LABEL.fullmatch(t)}
    choices, burden, lightest, _ = stack.pop()
    return Terms(frozenset(labels), choices, burden, lightest)


def choices_of(expression: str) -> Iterator[frozenset[str]]:
    """All choices of an expression, one after the other, each a set of terms that hold together (some may be equal)."""
    order = postfix([t.lower() for t in _TOKEN.findall(expression)])
    if order is None or evaluate(expression) is None:
        return
    stack: list = []
    for token in order:
        if token in _RANK:
            right, left = stack.pop(), stack.pop()
            stack.append((token, left, right))
        else:
            stack.append(token)

    def walk(tree) -> Iterator[frozenset[str]]:
        if isinstance(tree, str):
            yield frozenset([tree])
        elif tree[0] == "or":
            yield from walk(tree[1])
            yield from walk(tree[2])
        elif tree[0] == "with":
            yield frozenset([f"{tree[1]} with {tree[2]}"])
        else:
            for a in walk(tree[1]):
                for b in walk(tree[2]):
                    yield a | b

    yield from walk(stack[0])


def longest_expression(text: str) -> Terms:
    """The value of the longest run of tokens in front of the text that parses; else the identifiers that are known, as if
    joined by and."""
    tokens = (t for m in _TOKEN.finditer(text) if (t := m[0].lower().rstrip(".:")))
    read: list[str] = []
    whole: list[int] = []  # lengths of the runs that make an expression
    depth, operand_next = 0, True
    for token in tokens:
        read.append(token)
        if token == "(":
            if not operand_next:
                break
            depth += 1
        elif token in _RANK or token == ")":
            depth -= token == ")"
            if operand_next or depth < 0:
                break
            operand_next = token in _RANK
        elif not operand_next:
            break
        else:
            operand_next = False
        if not operand_next and not depth:
            whole.append(len(read))
    # A `with` of anything but single identifiers spoils every longer run too, so the longest good one is found by halving.
    good, bad, found = -1, len(whole), None
    while bad - good > 1:
        middle = bad - 1 if bad == len(whole) and good < 0 else (good + bad) // 2
        if made := evaluate(" ".join(read[: whole[middle]])):
            good, found = middle, made
        else:
            bad = middle
    if found:
        return found
    known = sorted({t for t in [*read, *tokens] if _KNOWN.fullmatch(t)})
    return Terms(frozenset(known), int(bool(known)), max(map(burden_of, known), default=0), tuple(known))


def tag_expressions(text: bytes, line: bytes, tags: list[int]) -> list[Terms]:
    """The expressions behind the tags, whose first words' numbers are given, each up to the next tag or the end of its
    line. line: the text with a blank for every byte outside words."""
    inside = np.frombuffer(line, np.uint8) != 0x20
    edge = np.flatnonzero(np.diff(np.concatenate(([False], inside, [False])).view(np.int8)))
    begins, ends = edge[::2], edge[1::2]
    spans = [(int(begins[w]), int(ends[w + TAG.count(" ")])) for w in tags]
    found = []
    for (_, start), (following, _) in zip(spans, [*spans[1:], (len(text), 0)], strict=True):
        line_end = _LINE_END.search(text, start, following)
        behind = text[start : line_end.start() if line_end else following].decode("utf-8", "replace")
        found.append(longest_expression(behind.lstrip(" \t").removeprefix(":")))
    return [t for t in found if t.choices]


def scan(text: bytes) -> tuple:
    """n_words, n_base, first_word, last_word, base_labels, labels, score, choices, burden and lightest of one text."""
    spaced = text.translate(_WORD_BYTES)
    words = spaced.split()
    line = (b" " + b" ".join(words) + b" ").decode("latin-1")
    places: list[int] = []
    tags: list[int] = []
    evidence: dict[str, float] = {}
    base: set[str] = set()
    at, n = 0, 0
    for end, (length, meant) in automaton().iter(line):
        for label, weight, is_base in meant:
            if label and not is_base:
                evidence[label] = max(evidence.get(label, 0), weight)
                continue
            start = end - length + 1
            # A match may begin before the last one counted, if phrases of other lengths overlap.
            n, at = (n + line.count(" ", at, start), start) if start >= at else (line.count(" ", 0, start), start)
            if label:
                evidence[label] = max(evidence.get(label, 0), weight)
                places.append(n)
                base.add(label)
            else:
                tags.append(n)
    terms = tag_expressions(text, spaced, tags) if tags else []
    for label in {x for t in terms for x in t.labels}:
        evidence[label] = max(evidence.get(label, 0), TAG_WEIGHT)
    doubt = 1.0
    for label in sorted(evidence):
        doubt *= 1 - evidence[label]
    choices = min(math.prod(t.choices for t in terms), MOST_TOLD) if terms else None
    lightest = ",".join(sorted({x for t in terms for x in t.lightest})) if terms else None
    return (
        len(words), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(base)), ",".join(sorted(evidence)), 1 - doubt,
        choices, max((t.burden for t in terms), default=None), lightest,
    )


def scan_licenses(docs: DataFrame) -> DataFrame:
    """doc_id and findings of every row of docs."""
    kinds = {"n_words": "long", "n_base": "long", "first_word": "long", "last_word": "long", "base_labels": "string", "labels": "string", "score": "double", "choices": "long", "burden": "int", "lightest": "string"}
    arrow = {"long": pa.int64(), "string": pa.string(), "double": pa.float64(), "int": pa.int32()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text"):
            rows = list(zip(*map(scan, as_bytes(column(batch, "text"))), strict=True))
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), *(pa.array(values, arrow[kind]) for values, kind in zip(rows, kinds.values(), strict=True))], ["doc_id", *kinds])

    rows = docs.select("doc_id", "text")
    return map_arrow(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, " + ", ".join(f"{k} {v}" for k, v in kinds.items()))
