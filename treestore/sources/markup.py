"""Markup text to events and to record trees, strict or lenient."""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Elements that never have content, and those whose content is raw text.
VOID = frozenset({"br", "meta", "img", "link", "input", "hr"})
PIECE = re.compile(r"<!--.*?-->|<!\[CDATA\[(?P<cdata>.*?)\]\]>|<[!?][^>]*>|</(?P<end>[^\s>]+)\s*>|<(?P<start>[^\s/>]+)(?P<rest>(?:[^>\"']|\"[^\"]*\"|'[^']*')*?)(?P<empty>/?)>|(?P<text>[^<]+)", re.S)
ATTRIBUTE = re.compile(r"([^\s=]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)')")

Event = tuple[str, str, str | None]


class MarkupError(ValueError):
    """Text that strict mode does not accept."""


def strict_events(text: str) -> Iterator[Event]:
    """(kind, name, value) with kinds start, end and text; an attribute is a start with its value and an end."""
    stack, at = [], 0
    for m in PIECE.finditer(text):
        if m.start() != at:
            raise MarkupError(f"unreadable markup at {at}")
        at = m.end()
        if (name := m["start"]) is not None:
            stack.append(name)
            yield "start", name, None
            for key, a, b in ATTRIBUTE.findall(m["rest"]):
                yield "start", f"@{key}", unescape(a or b)
                yield "end", f"@{key}", None
            if m["empty"]:
                yield "end", stack.pop(), None
        elif (name := m["end"]) is not None:
            if not stack or stack.pop() != name:
                raise MarkupError(f"unexpected end of {name} at {m.start()}")
            yield "end", name, None
        elif (value := m["text"]) is not None or m["cdata"] is not None:
            value = unescape(value) if value is not None else m["cdata"]
            if value.strip():
                if not stack:
                    raise MarkupError("text outside the root")
                yield "text", "", value
    if at != len(text) or stack:
        raise MarkupError("unclosed markup")


class _Lenient(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.out: list[Event] = []
        self.open: list[str] = []

    def handle_starttag(self, tag, attrs):
        self.out.append(("start", tag, None))
        for key, value in attrs:
            self.out += [("start", f"@{key}", value or ""), ("end", f"@{key}", None)]
        if tag in VOID:
            self.out.append(("end", tag, None))
        else:
            self.open.append(tag)

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID:
            self.handle_endtag(tag)

    def handle_endtag(self, tag):
        if tag in self.open:
            while True:
                last = self.open.pop()
                self.out.append(("end", last, None))
                if last == tag:
                    return

    def handle_data(self, data):
        if data.strip():
            self.out.append(("text", "", data))


def lenient_events(text: str) -> list[Event]:
    """Void elements close at once, an end tag closes up to its nearest open match, other end tags are ignored."""
    parser = _Lenient()
    parser.feed(text)
    parser.close()
    return parser.out + [("end", tag, None) for tag in reversed(parser.open)]


def events_of(text: str | None, mode: str = "strict", presentation_tags=()) -> list[Event]:
    events = list((strict_events if mode == "strict" else lenient_events)(text or ""))
    if not presentation_tags:
        return events
    out, last = [], ""  # attributes follow the start of their element
    for kind, name, value in events:
        if kind == "start" and not name.startswith("@"):
            last = name
        if name in presentation_tags or (name.startswith("@") and last in presentation_tags):
            continue
        out.append((kind, name, value))
    return out


def tree_of(events: list[Event], depth: int = 0) -> list[tuple[int, str, str | None]]:
    """(depth, name, own text) in document order; text pieces of an element are joined."""
    out: list[list] = []
    stack: list[int] = []
    for kind, name, value in events:
        if kind == "start":
            out.append([depth + len(stack), name, value])
            stack.append(len(out) - 1)
        elif kind == "end":
            stack.pop()
        elif stack:
            node = out[stack[-1]]
            node[2] = value if node[2] is None else node[2] + value
    return [tuple(x) for x in out]


def xml_events(df: DataFrame, text_col: str = "xml", id_col: str = "doc_id", mode: str = "strict", presentation_tags=()) -> DataFrame:
    """doc_id, seq, kind, name, value of every event."""
    tags = frozenset(presentation_tags)

    def run(batches):
        for batch in batches:
            rows = [(i, k, *e) for i, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for k, e in enumerate(events_of(text, mode, tags))]
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 5
            types = (batch.schema.field(0).type, pa.int32(), pa.string(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], ["doc_id", "seq", "kind", "name", "value"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(F.col(id_col), F.col(text_col)).mapInArrow(run, f"doc_id {kind}, seq int, kind string, name string, value string")


TREE = "array<struct<d:int,name:string,v:string>>"


def markup_trees(df: DataFrame, text_col: str, mode: str = "lenient", presentation_tags=(), under: str | None = None) -> DataFrame:
    """df without its text, with `tree`: the elements of the text in document order, under an element of their own if named."""
    keys = [c for c in df.columns if c != text_col]
    tags = frozenset(presentation_tags)
    tree_type = pa.list_(pa.struct([("d", pa.int32()), ("name", pa.string()), ("v", pa.string())]))

    def run(batches):
        for batch in batches:
            trees = []
            for text in batch.column(len(keys)).to_pylist():
                nodes = tree_of(events_of(text, mode, tags), 1 if under else 0)
                trees.append([{"d": d, "name": n, "v": v} for d, n, v in ([(0, under, None)] if under else []) + nodes])
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(len(keys))), pa.array(trees, tree_type)], [*keys, "tree"])

    schema = ", ".join([*(f"{c} {df.schema[c].dataType.simpleString()}" for c in keys), f"tree {TREE}"])
    return df.select(*keys, text_col).mapInArrow(run, schema)


def ingest_stats(df: DataFrame, text_col: str = "xml") -> DataFrame:
    """One row: comments, processing instructions and name-space declarations, which the model leaves out."""
    count = lambda pattern: F.sum(F.regexp_count(F.col(text_col), F.lit(pattern))).cast("long")
    return df.agg(count(r"<!--").alias("comments"), count(r"<\?").alias("instructions"), count(r"xmlns(:\w+)?=").alias("namespaces"))
