"""Licence scans: one Aho-Corasick automaton for notice phrases, one for identifier tags, and a
shunting-yard evaluation of licence expressions.

Texts lose their upper case (A to Z only); every byte outside letters, digits and non-ASCII turns
into a blank. Phrases are searched in the words so joined, tags (``SPDX-License-Identifier:`` and
its kin) in the lower-case text, where the rest of the line is the expression. A null text is empty;
null ids and repeated rows are scanned like others; an empty table gives an empty one. A very long text
is scanned as a whole, in time and memory in proportion to its length.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from .common import map_documents

# Base phrases and their labels, then those that the method adds.
BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
NOTICES = {
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license": "mpl",
    "eclipse public license": "epl",
    "bsd license": "bsd",
    "redistribution and use in source and binary forms": "bsd",
    "isc license": "isc",
    "boost software license": "bsl",
    "permission is hereby granted free of charge": "mit",
    "creative commons attribution": "cc-by",
    "cc by nc": "cc-by-nc",
    "cc by sa": "cc-by-sa",
    "cc by nd": "cc-by-nd",
    "creative commons zero": "cc0",
    "cc0 1 0": "cc0",
    "public domain": "public-domain",
    "all rights reserved": "proprietary",
    "this is free and unencumbered software": "unlicense",
}
TAGS = ("spdx-license-identifier:", "license-expression:", "license:")
# Families of identifiers that a tag may add as labels; other words after a tag are prose.
FAMILIES = set(BASE.values()) | set(NOTICES.values()) | {"zlib", "artistic", "wtfpl", "python", "psf", "ofl", "cddl", "postgresql", "ncsa", "mpl", "epl", "eupl", "unlicense", "0bsd", "openssl"}
RESTRICTED = {"gpl", "lgpl", "agpl", "cc-by-nc", "cc-by-nd", "proprietary"}
KEEP = bytes(c if c >= 128 or chr(c) in "0123456789abcdefghijklmnopqrstuvwxyz" else c + 32 if 65 <= c <= 90 else 32 for c in range(256))
LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
TOKEN = re.compile(r"\(|\)|[a-z0-9.+:-]+")
POWER = {"with": 3, "and": 2, "or": 1}

_BUILT: dict = {}


def automata():
    """The two automata, built once a worker: (phrases between blanks, tags)."""
    if not _BUILT:
        import ahocorasick

        phrases = ahocorasick.Automaton()
        merged: dict[str, list[tuple[bool, str]]] = {}
        for base, table in ((True, BASE), (False, NOTICES)):
            for phrase, label in table.items():
                merged.setdefault(phrase, []).append((base, label))
        for phrase, labels in merged.items():
            phrases.add_word(f" {phrase} ", (phrase, labels))
        phrases.make_automaton()
        tags = ahocorasick.Automaton()
        for tag in TAGS:
            tags.add_word(tag, tag)
        tags.make_automaton()
        _BUILT["both"] = phrases, tags
    return _BUILT["both"]


def family(identifier: str) -> str:
    """The family of a licence identifier: without version, 'only', 'or later', exception."""
    name = re.sub(r"(-only|-or-later|\+)$", "", identifier)
    return re.sub(r"-v?\d+(\.\d+)*(-clause)?$", "", name)


def to_postfix(expression: str) -> list[str] | None:
    """Shunting-yard: operands and operators in postfix order; None if the expression isn't well formed.
    ``with`` stands between an identifier and the name of one exception, never beside a bracket. What
    follows a whole expression outside brackets is prose and ends it."""
    out: list[str] = []
    stack: list[str] = []
    last = ""  # what came before: nothing or an operator, "name", "exception", "with" or ")"
    for token in TOKEN.findall(expression):
        done = last in ("name", "exception", ")")
        if last == "with":
            if token in POWER or token in "()":
                return None
            out += [token, "with"]
            last = "exception"
        elif token == "with":
            if last != "name":
                return None
            last = "with"
        elif token in POWER:
            if not done:
                return None
            while stack and stack[-1] != "(" and POWER[stack[-1]] >= POWER[token]:
                out.append(stack.pop())
            stack.append(token)
            last = ""
        elif token == ")":
            if not done:
                return None
            while stack and stack[-1] != "(":
                out.append(stack.pop())
            if not stack:
                return None
            stack.pop()
            last = ")"
        elif done:
            break  # prose after the expression
        elif token == "(":
            stack.append(token)
        else:
            out.append(token)
            last = "name"
    if last not in ("name", "exception", ")"):
        return None
    while stack:
        top = stack.pop()
        if top == "(":
            return None
        out.append(top)
    return out


def evaluate(expression: str, allowed=lambda name: name not in RESTRICTED) -> tuple[bool, list[str]] | None:
    """Whether a use that ``allowed`` accepts satisfies the expression, and its licence families; None
    for every malformed expression. A licence with an exception counts as that licence."""
    postfix = to_postfix(expression)
    if postfix is None:
        return None
    stack: list[tuple[bool, frozenset[str]]] = []
    for token in postfix:
        if token in POWER:
            right, left = stack.pop(), stack.pop()
            if token == "with":
                stack.append(left)
            else:
                stack.append((left[0] and right[0] if token == "and" else left[0] or right[0], left[1] | right[1]))
        else:
            stack.append((allowed(family(token)), frozenset([family(token)])))
    return stack[0][0], sorted(stack[0][1])


def scan_text(text: str | None) -> tuple:
    """(n_words, n_base, first_word, last_word, base_labels, labels, score, permissive)"""
    raw = (text or "").encode()
    words = raw.translate(KEEP).split()
    phrases, tags = automata()
    base, labels, starts, score, permissive = set(), set(), [], 0.0, None
    if words:
        joined = (b" " + b" ".join(words) + b" ").decode()
        for end, (phrase, kinds) in phrases.iter(joined):
            start = end - len(phrase) - 1
            for is_base, label in kinds:
                labels.add(label)
                if is_base:
                    base.add(label)
                    starts.append(start)
            score = 1 - (1 - score) * 0.2
        if starts:  # places to word numbers, in one sweep
            starts.sort()
            first, last = (joined.count(" ", 0, p + 1) - 1 for p in (starts[0], starts[-1]))
        if labels or ":" in joined or b":" in raw:
            lower = raw.translate(LOWER).decode()
            for end, tag in tags.iter(lower) if "license" in lower else ():
                line = lower[end + 1 : lower.find("\n", end) if lower.find("\n", end) >= 0 else len(lower)]
                if tag == "license:" and lower[max(0, end - len(tag)) : end - len(tag) + 1] in ("-", "_"):
                    continue
                if (got := evaluate(line.strip(" */#-\t"))) is not None and set(got[1]) <= FAMILIES:
                    permissive = got[0] if permissive is None else permissive and got[0]
                    labels.update(got[1])
                    score = 1 - (1 - score) * 0.05
    return len(words), len(starts), first if starts else None, last if starts else None, ",".join(sorted(base)), ",".join(sorted(labels)), score, permissive


def scan(docs: DataFrame, **columns: str) -> DataFrame:
    """One narrow pass; a row for each document."""
    names = ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "permissive")

    def rows(texts: list) -> dict[str, list]:
        return dict(zip(names, map(list, zip(*map(scan_text, texts), strict=True)), strict=True)) if texts else {k: [] for k in names}

    return map_documents(docs, rows, "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, permissive boolean", **columns)
