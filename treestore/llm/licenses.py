"""Licence scan: Aho-Corasick over words finds notice phrases and identifier tags, a shunting-yard parser evaluates expressions.

A text becomes its words (ASCII letters lower-cased; runs of ASCII letters, digits and any other non-ASCII characters),
joined by single spaces, and one automaton with space-bounded phrases and tags passes over it. Where a colon or an equals sign follows
a tag in the raw text, the rest of that line is read as an expression, as far as it is one: names of known licences,
`and`, `or` (or a slash), `with` and parentheses, in the longest prefix that is complete; the first token that cannot go on ends it.
A name that is not known is an operand only if it looks like an identifier (it has a digit or a hyphen); it gives no
label and the value 0. An expression without a known licence is none. `with` binds closest, then `and`, then `or`.

The value of an expression is how freely it lets the text be reused, 0 to 1: `or` takes the freer side, `and` the
stricter one, `with` (an exception) raises its licence half-way to 1. The score is the least of the phrases' and expressions' values.

Defined results: null is the empty text; without any licence the labels are empty and the score is 0; overlapping places all
count; texts of any length are scanned whole; repeated rows and rows with equal ids each give a row; an empty table
gives an empty result; other columns are not read.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator

import ahocorasick
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.llm.common import by_text

# The phrases and labels that the query's contract names.
BASE_PHRASES = {
    "gnu general public license": "gpl",
    "apache license": "apache",
    "cc by": "cc-by",
    "mit license": "mit",
}
# Further notice phrases.
MORE_PHRASES = {
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license": "mpl",
    "bsd license": "bsd",
    "isc license": "isc",
    "eclipse public license": "epl",
    "cc by nc": "cc-by-nc",
    "cc by sa": "cc-by-sa",
    "cc by nd": "cc-by-nd",
    "cc0": "cc0",
    "creative commons attribution": "cc-by",
    "creative commons zero": "cc0",
    "permission is hereby granted free of charge": "mit",
    "redistribution and use in source and binary forms": "bsd",
    "the unlicense": "unlicense",
    "public domain": "public-domain",
    "all rights reserved": "proprietary",
}
# How freely a text under the label may be reused.
FREEDOM = {
    "cc0": 1.0,
    "unlicense": 1.0,
    "public-domain": 1.0,
    "mit": 0.95,
    "isc": 0.95,
    "bsd": 0.95,
    "apache": 0.9,
    "cc-by": 0.85,
    "mpl": 0.6,
    "epl": 0.6,
    "lgpl": 0.5,
    "cc-by-sa": 0.5,
    "gpl": 0.4,
    "agpl": 0.3,
    "cc-by-nd": 0.2,
    "cc-by-nc": 0.1,
    "proprietary": 0.0,
}
# Words after which an expression may stand.
TAGS = ("spdx license identifier", "license", "licence", "license expression")
#: Identifier prefixes, longest first, to labels.
FAMILIES = sorted(["cc-by-nc", "cc-by-sa", "cc-by-nd", "cc-by", "cc0", "mit", "isc", "bsd", "apache", "mpl", "epl", "lgpl", "agpl", "gpl", "unlicense"], key=len, reverse=True)

LOWER = {c: c + 32 for c in range(65, 91)}
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
#: From a tag's last word to its expression.
OPENS = re.compile(r"[\"']?[ \t]*[:=][ \t]*[\"']?")
TOKEN = re.compile(r"[ \t]*(\(|\)|/|[a-z0-9](?:[a-z0-9.+\-]*[a-z0-9+])?)")
IDENTIFIER = re.compile(r"[0-9\-]")
FAMILY = re.compile(rf"({'|'.join(FAMILIES)})(?:[-v]?[0-9].*|-.*|s)?\+?")
BINDS = {"or": 1, "and": 2, "with": 3}


def _automaton() -> ahocorasick.Automaton:
    machine = ahocorasick.Automaton()
    for phrase, label in (BASE_PHRASES | MORE_PHRASES).items():
        machine.add_word(f" {phrase} ", (len(phrase) + 2, label, phrase in BASE_PHRASES))
    for tag in TAGS:
        machine.add_word(f" {tag} ", (len(tag) + 2, None, tag.count(" ")))
    machine.make_automaton()
    return machine


MACHINE = _automaton()


def label_of(identifier: str) -> str | None:
    """The known licence that an identifier names."""
    found = FAMILY.fullmatch(identifier)
    return found[1] if found else None


def tokens(text: str, at: int = 0) -> Iterator[str]:
    """Tokens that stand one after another from a position on."""
    while found := TOKEN.match(text, at):
        yield "or" if found[1] == "/" else found[1]
        at = found.end()


def to_postfix(found: Iterable[str]) -> list[str]:
    """Shunting-yard: identifiers and operators of the longest complete expression that begins the tokens, in postfix order."""
    out: list[str] = []
    held: list[str] = []
    best: list[str] = []
    operand, exception = True, False
    for token in found:
        if token == "(":
            if not operand or exception:
                break
            held.append(token)
        elif token == ")":
            if operand or "(" not in held:
                break
            while held[-1] != "(":
                out.append(held.pop())
            held.pop()
        elif token in BINDS:
            if operand:
                break
            while held and BINDS.get(held[-1], 0) >= BINDS[token]:
                out.append(held.pop())
            held.append(token)
            operand, exception = True, token == "with"
        else:
            if not operand or not (exception or label_of(token) or IDENTIFIER.search(token)):
                break
            out.append(token)
            operand = exception = False
        if not operand and "(" not in held:
            best = out + held[::-1]
    return best


def evaluate(postfix: list[str]) -> tuple[set[str], float]:
    """Labels and freedom of an expression in postfix order; none without a known licence."""
    stack: list[tuple[set[str], float]] = []
    for token in postfix:
        if token not in BINDS:
            name = label_of(token)
            stack.append(({name} if name else set(), FREEDOM.get(name, 0.0)))
            continue
        (b, right), (a, left) = stack.pop(), stack.pop()
        if token == "with":
            stack.append((a, (1 + left) / 2 if a else 0.0))
        else:
            stack.append((a | b, max(left, right) if token == "or" else min(left, right)))
    return stack[0] if stack else (set(), 0.0)


def scan(text: str | None) -> dict:
    lowered = (text or "").translate(LOWER)
    words = WORD.findall(lowered)
    joined = f" {' '.join(words)} "
    base, labels, n_base, first, last, tagged = set(), set(), 0, None, None, []
    at = index = 0
    for end, (length, label, kind) in MACHINE.iter(joined):
        if label is not None and not kind:
            labels.add(label)
            continue
        start = end - length + 1
        index += joined.count(" ", at, start) if start >= at else -joined.count(" ", start, at)
        at = start
        if label is None:
            tagged.append(index + kind)
            continue
        labels.add(label)
        base.add(label)
        n_base += 1
        first = index if first is None else min(first, index)
        last = index if last is None else max(last, index)
    values = [FREEDOM.get(x, 0.0) for x in labels]
    expressions = []
    if tagged:
        ends = [m.end() for m in WORD.finditer(lowered)]
        for k in sorted(set(tagged)):
            if opens := OPENS.match(lowered, ends[k]):
                postfix = to_postfix(tokens(lowered, opens.end()))
                names, value = evaluate(postfix)
                if names:
                    labels |= names
                    values.append(value)
                    expressions.append(" ".join(postfix))
    return {
        "n_words": len(words),
        "n_base": n_base,
        "first_word": first,
        "last_word": last,
        "base_labels": ",".join(sorted(base)),
        "labels": ",".join(sorted(labels)),
        "score": min(values, default=0.0),
        "expressions": expressions,
    }


SCHEMA = "n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels string, labels string, score double, expressions array<string>"


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    kind = docs.schema[id_col].dataType.simpleString()

    def work(texts: list) -> dict:
        made = [scan(t) for t in texts]
        return {k: [m[k] for m in made] for k in ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "expressions")}

    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), f"doc_id {kind}, {SCHEMA}", work)


def query(spark, sf_dir: str) -> DataFrame:
    return scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
