"""Licence scan: one Aho-Corasick pass finds notice phrases and identifier tags; the expression behind a
tag is parsed with a shunting-yard parser and evaluated over and / or / with.

Semantics. Null text is the empty text; an empty or wordless text has n_words 0, no labels, null word
places and score 0. Whole texts are scanned, whatever their length. Repeated rows give repeated rows.
Columns other than the id and text are not read, so clashing names in the input do no harm.
"""

from __future__ import annotations

import re

import ahocorasick
from pyspark.sql import DataFrame

from .common import arrow_map, per_task

# Phrase (words, lower case), label, weight of evidence, counted as base phrase.
PHRASES = [
    ("cc by", "cc-by", 0.6, True),
    ("general public license", "gpl", 0.8, True),
    ("all rights reserved", "reserved", 0.7, True),
    ("cc by nc", "cc-by-nc", 0.8, False),
    ("cc by sa", "cc-by-sa", 0.8, False),
    ("cc by nd", "cc-by-nd", 0.8, False),
    ("creative commons", "creative-commons", 0.6, False),
    ("apache license", "apache", 0.8, False),
    ("mit license", "mit", 0.8, False),
    ("bsd license", "bsd", 0.8, False),
    ("mozilla public license", "mpl", 0.8, False),
    ("lesser general public license", "lgpl", 0.8, False),
    ("affero general public license", "agpl", 0.8, False),
    ("eclipse public license", "epl", 0.8, False),
    ("public domain", "public-domain", 0.4, False),
    ("proprietary and confidential", "proprietary", 0.7, False),
]
TAG = "spdx license identifier"
TAG_WEIGHT = 0.95
# How far an identifier restricts reuse (0 none, 1 permissive, 2 weak, 3 strong, 4 closed).
RESTRICTION = {
    "cc0-1.0": 0, "unlicense": 0, "0bsd": 0, "mit": 1, "isc": 1, "zlib": 1, "apache-2.0": 1, "bsd-2-clause": 1,
    "bsd-3-clause": 1, "cc-by-4.0": 1, "mpl-2.0": 2, "lgpl-2.1": 2, "lgpl-3.0": 2, "epl-2.0": 2, "cc-by-sa-4.0": 2,
    "gpl-2.0": 3, "gpl-3.0": 3, "agpl-3.0": 3, "cc-by-nc-4.0": 4, "cc-by-nd-4.0": 4,
}
UNKNOWN = 4
SCHEMA = "{id} {type}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, expressions array<string>, restriction int"

_FOLD = bytes((b + 32 if 65 <= b <= 90 else b) if b >= 128 or 48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122 else 32 for b in range(256))
_TOKEN = re.compile(r"\s*(\(|\)|[A-Za-z0-9.+:-]+)")
_TAG_LINE = re.compile(r"spdx-license-identifier:[ \t]*([^\r\n]*)", re.I)
_PRECEDENCE = {"or": 1, "and": 2, "with": 3}


def to_postfix(expression: str) -> list[str]:
    """Shunting-yard: licence expression to postfix order. Raises ValueError when it is malformed."""
    out: list[str] = []
    held: list[str] = []
    operand_next, at = True, 0
    expression = expression.strip().rstrip("*/->").strip()
    while at < len(expression):
        if not (m := _TOKEN.match(expression, at)):
            raise ValueError(f"unexpected character at {at}")
        token, at = m[1], m.end()
        word = token.lower()
        if token == "(":
            if not operand_next:
                raise ValueError("operator expected before (")
            held.append(token)
        elif token == ")":
            while held and held[-1] != "(":
                out.append(held.pop())
            if not held or operand_next:
                raise ValueError("unbalanced )")
            held.pop()
        elif word in _PRECEDENCE:
            if operand_next:
                raise ValueError(f"operand expected before {token}")
            while held and held[-1] != "(" and _PRECEDENCE[held[-1]] >= _PRECEDENCE[word]:
                out.append(held.pop())
            held.append(word)
            operand_next = True
        else:
            if not operand_next:
                raise ValueError(f"operator expected before {token}")
            out.append(token)
            operand_next = False
    if operand_next or "(" in held:
        raise ValueError("incomplete expression")
    return out + held[::-1]


def evaluate(expression: str) -> tuple[set[str], int]:
    """(identifiers, restriction): ``or`` lets the reader pick the freer side, ``and`` binds to both, and an
    exception named by ``with`` loosens its licence by one step (never below permissive)."""
    stack: list[tuple[set[str], int]] = []
    for token in to_postfix(expression):
        if token in _PRECEDENCE:
            (ids_b, b), (ids_a, a) = stack.pop(), stack.pop()
            if token == "with":
                stack.append((ids_a, min(a, max(1, a - 1))))
            else:
                stack.append((ids_a | ids_b, min(a, b) if token == "or" else max(a, b)))
        else:
            name = token.lower().rstrip("+")
            for suffix in ("-only", "-or-later"):
                name = name.removesuffix(suffix)
            stack.append(({name}, RESTRICTION.get(name, UNKNOWN)))
    return stack[0]


def automaton() -> ahocorasick.Automaton:
    a = ahocorasick.Automaton()
    for phrase, label, weight, base in [*PHRASES, (TAG, "", 0.0, False)]:
        a.add_word(f" {phrase} ", (len(phrase) + 1, label, weight, base))
    a.make_automaton()
    return a


def scan_text(text: str | None, machine: ahocorasick.Automaton) -> tuple:
    data = (text or "").encode("utf-8", "surrogatepass")
    words = data.translate(_FOLD).split()
    if not words:
        return 0, 0, None, None, "", "", 0.0, [], None
    plain = (b" " + b" ".join(words) + b" ").decode("latin-1")
    base_at: list[int] = []
    base_labels: set[str] = set()
    evidence: dict[str, float] = {}
    tagged = False
    for end, (length, label, weight, base) in machine.iter(plain):
        if not label:
            tagged = True
            continue
        evidence[label] = max(weight, evidence.get(label, 0.0))
        if base:
            base_at.append(end - length)
            base_labels.add(label)
    first = last = None
    if base_at:
        first, last = plain.count(" ", 0, min(base_at)), plain.count(" ", 0, max(base_at))
    expressions, restriction = [], None
    if tagged:
        for line in _TAG_LINE.findall(text):
            try:
                ids, level = evaluate(line)
            except ValueError:
                evidence["expression-invalid"] = 0.3
                continue
            expressions.append(line.strip())
            restriction = level if restriction is None else max(restriction, level)
            evidence.update(dict.fromkeys(ids, TAG_WEIGHT))
    doubt = 1.0
    for weight in evidence.values():
        doubt *= 1.0 - weight
    return len(words), len(base_at), first, last, ",".join(sorted(base_labels)), ",".join(sorted(evidence)), 1.0 - doubt, expressions, restriction


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: the id and the licence evidence in its text (see the module's docstring)."""
    schema = SCHEMA.format(id=id_col, type=docs.schema[id_col].dataType.simpleString())
    names = [x.split()[0] for x in schema.split(", ")]

    @per_task
    def factory():
        machine = automaton()
        return lambda ids, texts: dict(zip(names, [ids, *map(list, zip(*(scan_text(t, machine) for t in texts), strict=True))], strict=True))

    return arrow_map(docs, [id_col, text_col], schema, factory)
