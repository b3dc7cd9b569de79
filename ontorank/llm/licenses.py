"""License scans (operator 10): an Aho-Corasick automaton over words, and licence expressions by shunting-yard.

Words are joined by single blanks and one automaton finds every notice phrase and every identifier tag, wherever their words
stand consecutively. A tag (`SPDX-License-Identifier: ...`, `License: ...`) is one if a colon follows in the text; the
expression behind it is read to its end. A shunting-yard parser turns `MIT OR (Apache-2.0 AND BSD-3-Clause)` into postfix,
which is evaluated to the labels it names and to whether the terms can be met with permissive licences alone.

A text is read in time in proportion to its length: hits come in order, so one running count gives their words' numbers.

Defined cases: null and empty texts have no words, no labels and score 0; a malformed expression gives the labels that it
names and no verdict; repeated rows give repeated rows; texts of any length are scanned whole.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ontorank.llm.common import map_arrow, table

# The phrases and labels of the contract.
BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
# Notices beyond them.
NOTICES = {
    "gnu lesser general public license": "lgpl", "gnu affero general public license": "agpl", "mozilla public license": "mpl", "eclipse public license": "epl", "bsd license": "bsd",
    "redistribution and use in source and binary forms": "bsd", "permission is hereby granted free of charge": "mit", "isc license": "isc", "boost software license": "bsl",
    "creative commons attribution": "cc-by", "creative commons zero": "cc0", "public domain": "public-domain", "cc by nc": "cc-by-nc", "cc by sa": "cc-by-sa", "cc by nd": "cc-by-nd", "cc by nc sa": "cc-by-nc-sa",
    "cc by nc nd": "cc-by-nc-nd", "all rights reserved": "proprietary", "unlicense": "unlicense",
}
# Identifier prefixes (lower case) and their labels.
IDENTIFIERS = {
    "mit": "mit", "apache": "apache", "agpl": "agpl", "lgpl": "lgpl", "gpl": "gpl", "bsd": "bsd", "mpl": "mpl", "epl": "epl", "isc": "isc", "bsl": "bsl", "cc0": "cc0", "cc-by-nc-sa": "cc-by-nc-sa", "cc-by-nc-nd": "cc-by-nc-nd",
    "cc-by-nc": "cc-by-nc", "cc-by-sa": "cc-by-sa", "cc-by-nd": "cc-by-nd", "cc-by": "cc-by", "unlicense": "unlicense", "0bsd": "bsd", "zlib": "zlib",
}
PERMISSIVE = frozenset("mit apache bsd isc bsl cc0 cc-by unlicense zlib public-domain".split())
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
# Identifier tags as they stand in texts (lower case).
TAGS = ("spdx-license-identifier", "license-expression", "license")
EXPRESSION = re.compile(r"[ \t]*:[ \t]*([(]?[a-z0-9][a-z0-9.+\-() \t]*)")
LOWER = {c: c + 32 for c in range(65, 91)}


def label_of(identifier: str) -> str | None:
    """The longest known prefix that ends at a hyphen, a digit or the end."""
    found = [p for p in IDENTIFIERS if identifier == p or identifier.startswith(p) and not identifier[len(p)].isalpha()]
    return IDENTIFIERS[max(found, key=len)] if found else None


def postfix(expression: str) -> list[str] | None:
    """Operands and operators in postfix order (with over and over or); None if the expression is malformed."""
    power, out, ops, operand = {"or": 1, "and": 2, "with": 3}, [], [], False
    for t in re.findall(r"[()]|[^\s()]+", expression.lower()):
        if t == "(":
            if operand:
                return None
            ops.append(t)
        elif t == ")":
            while ops and ops[-1] != "(":
                out.append(ops.pop())
            if not ops or not operand:
                return None
            ops.pop()
        elif t in power:
            if not operand:
                return None
            while ops and ops[-1] != "(" and power[ops[-1]] >= power[t]:
                out.append(ops.pop())
            ops.append(t)
            operand = False
        else:
            if operand:
                return None
            out.append(t)
            operand = True
    if not operand or "(" in ops:
        return None
    return out + ops[::-1]


def evaluate(expression: str) -> tuple[set[str], bool | None]:
    """Labels named, and whether permissive licences alone meet the terms (None: unknown or malformed)."""
    named = {x for t in re.findall(r"[^\s()]+", expression.lower()) if (x := label_of(t))}
    order = postfix(expression)
    if order is None:
        return named, None
    stack: list[bool | None] = []
    for t in order:
        if t not in ("and", "or", "with"):
            stack.append(None if label_of(t) is None else label_of(t) in PERMISSIVE)
            continue
        b, a = stack.pop(), stack.pop()
        if t == "with":
            stack.append(a)
        elif t == "or":
            stack.append(True if a or b else None if None in (a, b) else False)
        else:
            stack.append(False if a is False or b is False else None if None in (a, b) else True)
    return named, stack[0]


def leading_expression(raw: str) -> str:
    """The longest run from the start that reads as an expression: prose after an identifier isn't part of it."""
    kept, operand, depth = [], False, 0
    for t in re.findall(r"[()]|[^\s()]+", raw):
        low = t.lower()
        if t == "(" and not operand:
            depth += 1
        elif t == ")" and operand and depth:
            depth -= 1
        elif low in ("and", "or", "with") and operand:
            operand = False
        elif t not in "()" and low not in ("and", "or", "with") and not operand:
            operand = True
        else:
            break
        kept.append(t)
    while kept and kept[-1].lower() in ("and", "or", "with", "("):
        kept.pop()
    return " ".join(kept)


class Scanner:
    def __init__(self, base: dict[str, str] = BASE, notices: dict[str, str] = NOTICES, tags: tuple[str, ...] = TAGS):
        import ahocorasick

        # of each phrase: its words, the labels of notices and of base phrases, and the tag that it is, if any
        found: dict[str, list] = {}
        for phrases, at in ((notices, 1), (base, 2)):
            for phrase, label in phrases.items():
                found.setdefault(phrase, [phrase.count(" ") + 1, None, None, None])[at] = label
        for tag in tags:
            phrase = tag.replace("-", " ")
            found.setdefault(phrase, [phrase.count(" ") + 1, None, None, None])[3] = tag
        self.automaton = ahocorasick.Automaton()
        for phrase, what in found.items():
            self.automaton.add_word(f" {phrase} ", tuple(what))
        self.automaton.make_automaton()
        self.words = re.compile(WORD)

    def scan(self, text: str | None) -> dict:
        low = (text or "").translate(LOWER) if not (text or "").isascii() else (text or "").lower()
        words = self.words.findall(low)
        row = {"n_words": len(words), "n_base": 0, "first_word": None, "last_word": None, "base_labels": "", "labels": "", "score": 0.0, "expressions": [], "permissive": None}
        joined = f" {' '.join(words)} "
        base, labels, verdicts = set(), set(), []
        n_base, first, last = 0, None, None
        word, upto, places = -1, 0, None  # the word before `upto`, and where words stand in the text
        colon = ":" in low
        for end, (length, notice, own, tag) in self.automaton.iter(joined):
            word += joined.count(" ", upto, end)
            upto = end
            start = word - length + 1
            labels.update(x for x in (notice, own) if x)
            if own:
                base.add(own)
                n_base += 1
                first, last = start if first is None else min(first, start), start if last is None else max(last, start)
            if tag and colon:
                if places is None:
                    places = [m.span() for m in self.words.finditer(low)]
                if low[places[start][0] : places[word][1]] == tag and (m := EXPRESSION.match(low, places[word][1])) and (expression := leading_expression(m[1].strip().rstrip("."))):
                    named, permissive = evaluate(expression)
                    if named:
                        labels |= named
                        row["expressions"].append(expression)
                        verdicts.append(permissive)
        if verdicts:
            row["permissive"] = False if False in verdicts else None if None in verdicts else True
        # each independent mark halves what doubt is left; a tag counts as two
        marks = n_base + len(labels - base) + 2 * len(verdicts)
        return row | {"n_base": n_base, "first_word": first, "last_word": last, "base_labels": ",".join(sorted(base)), "labels": ",".join(sorted(base | labels)), "score": 1 - 0.5 ** min(marks, 50)}


def scan_licenses(docs: DataFrame, base: dict[str, str] = BASE, notices: dict[str, str] = NOTICES) -> DataFrame:
    """One row for each row of docs (doc_id, text): counts, places, labels, score, expressions and their verdict."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    fields = [("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("expressions", pa.list_(pa.string())), ("permissive", pa.bool_())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(base, notices)
        for b in batches:
            rows = [scanner.scan(t.as_py()) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array([r[n] for r in rows], t) for n, t in fields)], ["doc_id", *(n for n, _ in fields)])

    return map_arrow(docs.select("doc_id", "text"), run, f"doc_id {kind}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, expressions array<string>, permissive boolean")


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents", "doc_id", "text"))
