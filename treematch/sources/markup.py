"""HTML and XML to postings: one document a row, parsed in Arrow batches without a shuffle.

HTML rule (forgiving and reproducible in SQL): comments, declarations and the bodies of script and style are dropped; void
elements close at once; an end tag closes the nearest open element of its name with everything inside it and is otherwise
ignored; the end of the text closes all. Words are ASCII letter runs of the text between tags, lower-cased, entities not
decoded. Numbering: an opening and a closing take a number each, an attribute or a word one, attributes right after their element opens.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Collection, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.runtime import ship
from treematch.sources.tables import POSTING

SCHEMA = "token string, kind string, doc_id long, segment long, begin long, end long, level int, parent_begin long, node_key string"
#: What is dropped before tags are read, what a tag is, and which elements are void.
DROPPED = r"(?is)<!--.*?-->|<!.*?>|<\?.*?>|(<script\b[^>]*>).*?(</script\s*>|$)|(<style\b[^>]*>).*?(</style\s*>|$)"
TAG = r"</?[A-Za-z][^<>]*>"
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr")
_DROPPED, _TAG, _NAME = re.compile(DROPPED), re.compile(TAG), re.compile(r"</?([A-Za-z][A-Za-z0-9]*)")
_ATTR, _WORD = re.compile(r"""([A-Za-z_:][-\w:.]*)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))"""), re.compile("[A-Za-z]+")


class Numbering:
    """Collects the nodes of one document while it is walked; emits a posting for every token once it closes."""

    def __init__(self) -> None:
        self.at, self.stack, self.out = 0, [], []

    def open(self, tag: str, attributes: list[tuple[str, str]]) -> None:
        self.at += 1
        self.stack.append((tag, self.at, len(self.stack) + 1, self.stack[-1][1] if self.stack else 0))
        for name, value in attributes:
            self.leaf(f"attr:{name}", f"pair:@{name}={value}")

    def leaf(self, *tokens: str) -> None:
        self.at += 1
        parent = self.stack[-1][1] if self.stack else 0
        self.out += [(t, self.at, self.at, len(self.stack) + 1, parent) for t in tokens]

    def close(self) -> None:
        self.at += 1
        tag, begin, level, parent = self.stack.pop()
        self.out.append((f"elem:{tag}", begin, self.at, level, parent))

    def close_to(self, tag: str) -> None:
        if any(t == tag for t, *_ in self.stack):
            while True:
                found = self.stack[-1][0] == tag
                self.close()
                if found:
                    return

    def finish(self) -> list[tuple]:
        while self.stack:
            self.close()
        return sorted(self.out, key=lambda n: n[1])


def parse_html(text: str) -> list[tuple]:
    """(token, begin, end, level, parent_begin) in document order."""
    text = _DROPPED.sub(lambda m: "".join(g for g in m.groups() if g), text)
    n, at = Numbering(), 0
    for m in _TAG.finditer(text):
        for w in _WORD.findall(text, at, m.start()):
            n.leaf(f"word:{w.lower()}")
        at, tag = m.end(), _NAME.match(m[0])[1].lower()
        if m[0][1] == "/":
            n.close_to(tag)
            continue
        n.open(tag, [(a[0].lower(), a[1] or a[2] or a[3]) for a in _ATTR.findall(m[0])])
        if tag in VOID or m[0].endswith("/>"):
            n.close()
    for w in _WORD.findall(text, at):
        n.leaf(f"word:{w.lower()}")
    return n.finish()


def parse_xml(text: str) -> list[tuple]:
    """As parse_html, for well-formed XML; a parse error raises. An element whose only content is text also gets a name=text pair."""
    from xml.parsers import expat

    n, texts = Numbering(), []
    p = expat.ParserCreate()
    p.buffer_text = True

    def start(name: str, attributes: dict) -> None:
        n.open(name, list(attributes.items()))
        texts.append("")

    def data(s: str) -> None:
        texts[-1] += s
        for w in _WORD.findall(s):
            n.leaf(f"word:{w.lower()}")

    def end(name: str) -> None:
        value, (_, begin, level, parent) = texts.pop().strip(), n.stack[-1]
        n.close()
        if value:
            n.out.append((f"pair:{name}={value}", begin, n.at, level, parent))

    p.StartElementHandler, p.EndElementHandler, p.CharacterDataHandler = start, end, data
    if text:
        p.Parse(text, True)
    return n.finish()


def parse_json(text: str) -> list[tuple]:
    """Objects and arrays as nested elements named by their keys, scalars as leaves with a key=value pair."""
    import json

    n = Numbering()

    def walk(name: str, value: object) -> None:
        if isinstance(value, dict | list):
            n.open(name, [])
            for k, v in value.items() if isinstance(value, dict) else ((name, v) for v in value):
                walk(k, v)
            n.close()
        else:
            n.leaf(f"elem:{name}", f"pair:{name}={json.dumps(value) if not isinstance(value, str) else value}")

    if text:
        walk("root", json.loads(text))
    return n.finish()


def _nodes(df: DataFrame, id_col: str, text_col: str, parse: Callable[[str], list[tuple]], only: Collection[str] | None = None) -> DataFrame:
    ship(df.sparkSession)
    only = None if only is None else frozenset(only)
    base = df.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))

    def run(batches) -> Iterator:
        import pyarrow as pa

        types = [pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.string()]
        held: list[list] = [[] for _ in POSTING]

        def flush():
            batch = pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(held, types, strict=True)], names=POSTING)
            for c in held:
                c.clear()
            return batch

        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                for token, begin, end, level, parent in parse(text.as_py()):
                    if only is not None and token not in only:
                        continue
                    for c, v in zip(held, (token, token.partition(":")[0], doc, 0, begin, end, level, parent, str(begin)), strict=True):
                        c.append(v)
                if len(held[0]) >= 20000:
                    yield flush()
        yield flush()

    return base.mapInArrow(run, SCHEMA)


def nodes_from_html(df: DataFrame, id_col: str, html_col: str, only: Collection[str] | None = None) -> DataFrame:
    """With `only`, these tokens' lists."""
    return _nodes(df, id_col, html_col, parse_html, only)


def nodes_from_xml(df: DataFrame, id_col: str, xml_col: str) -> DataFrame:
    return _nodes(df, id_col, xml_col, parse_xml)


def nodes_from_json(df: DataFrame, id_col: str, json_col: str) -> DataFrame:
    return _nodes(df, id_col, json_col, parse_json)
