"""Shredding markup: a stack parser for each document, labels made while it walks.

Modes: `repair` (html: void elements, implied ends, unclosed elements end with their parent), `naive` (an element stays open
until its own end tag comes, so unclosed tags nest all that follows), `xml` (well-formed input).

A document that can't be read (ill-formed in xml mode, or deeper than `max_depth`) becomes one row of type 0 that says why; the others are not touched by it.
"""

from __future__ import annotations

import xml.sax
import xml.sax.handler
from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .trees import ATTRIBUTE, COMMENT, DOCTYPE, ELEMENT, INSTRUCTION, TEXT

# Elements without content, and elements whose start ends an open paragraph.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
BLOCK = frozenset("address article aside blockquote div dl fieldset footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
# Elements that end an open one of the same group.
IMPLIED = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
UNREADABLE = 0
SCHEMA = "doc_id bigint, ords array<bigint>, tag string, node_type int, value string, level int"


class Unreadable(ValueError):
    """A document that no tree can be made of."""


class _Builder:
    """Rows of one document as its parts come in."""

    def __init__(self, fold_text: bool = True, trim: bool = True, comments: bool = True, max_depth: int = 10_000):
        self.fold_text, self.trim, self.comments, self.max_depth = fold_text, trim, comments, max_depth
        self.rows: list[list] = []
        self.open: list[tuple[str, list[int], int, int]] = []  # tag, ordinals, row, pending text
        self.next = [1]
        self.text: list[str] = []

    def _own(self) -> list[int]:
        ords = [*(self.open[-1][1] if self.open else []), self.next[-1]]
        self.next[-1] += 2
        return ords

    def add(self, kind: int, tag: str | None, value: str | None) -> list[int]:
        ords = self._own()
        self.rows.append([ords, tag, kind, value, len(ords)])
        return ords

    def flush(self) -> None:
        text = "".join(self.text)
        self.text = []
        if text.strip():
            self.add(TEXT, None, text.strip() if self.trim else text)

    def start(self, tag: str, attributes: list[tuple[str, str | None]]) -> None:
        self.flush()
        if len(self.open) >= self.max_depth:
            raise Unreadable(f"more than {self.max_depth} open elements")
        row = len(self.rows)
        ords = self.add(ELEMENT, tag, None)
        self.open.append((tag, ords, row, 0))
        self.next.append(1)
        for name, value in attributes:
            self.add(ATTRIBUTE, name, value or "")

    def end(self) -> None:
        self.flush()
        _, ords, row, _ = self.open.pop()
        self.next.pop()
        if not self.fold_text:
            return
        own = [r for r in self.rows[row + 1 :] if r[2] != ATTRIBUTE]
        if len(own) == 1 and own[0][2] == TEXT:  # only text inside: it becomes the element's value
            self.rows[row][3] = own[0][3]
            self.rows.remove(own[0])


class _Html(HTMLParser):
    def __init__(self, mode: str, builder: _Builder):
        super().__init__(convert_charrefs=True)
        self.mode, self.b = mode, builder

    def _close(self, tags: set[str] | frozenset[str], barrier: frozenset[str] = frozenset()) -> None:
        for depth in range(len(self.b.open) - 1, -1, -1):
            tag = self.b.open[depth][0]
            if tag in tags:
                while len(self.b.open) > depth:
                    self.b.end()
                return
            if tag in barrier:
                return

    def handle_starttag(self, tag, attrs):
        if self.mode == "repair":
            if tag in BLOCK:
                self._close({"p"}, frozenset({"table", "article", "section", "body", "div"}))
            if tag in IMPLIED:
                self._close(IMPLIED[tag], frozenset({"ul", "ol", "dl", "table", "select"}))
        self.b.start(tag, attrs)
        if tag in VOID:
            self.b.end()

    def handle_startendtag(self, tag, attrs):
        self.b.start(tag, attrs)
        self.b.end()

    def handle_endtag(self, tag):
        if tag in VOID:
            return
        if self.mode == "repair":
            self._close({tag})
        elif self.b.open and self.b.open[-1][0] == tag:
            self.b.end()

    def handle_data(self, data):
        self.b.text.append(data)

    def handle_comment(self, data):
        if self.b.comments:
            self.b.flush()
            self.b.add(COMMENT, None, data.strip())

    def handle_decl(self, decl):
        self.b.flush()
        self.b.add(DOCTYPE, None, decl)

    def handle_pi(self, data):
        self.b.flush()
        self.b.add(INSTRUCTION, None, data)


class _Xml(xml.sax.handler.ContentHandler):
    def __init__(self, builder: _Builder):
        super().__init__()
        self.b = builder

    def startElement(self, name, attrs):
        self.b.start(name, list(attrs.items()))

    def endElement(self, name):
        self.b.end()

    def characters(self, content):
        self.b.text.append(content)

    def processingInstruction(self, target, data):
        self.b.flush()
        self.b.add(INSTRUCTION, None, f"{target} {data}")


def shred(text: str | None, mode: str = "repair", **options) -> list[list]:
    """Rows (ords, tag, node_type, value, level) of one document; none for null, one of type 0 where it can't be read."""
    try:
        return _shred(text, mode, **options)
    except (Unreadable, xml.sax.SAXException) as error:
        return [[[1], None, UNREADABLE, str(error), 1]]


def _shred(text: str | None, mode: str, **options) -> list[list]:
    if text is None or (mode == "xml" and not text.strip()):
        return []
    builder = _Builder(**options)
    if mode == "xml":
        handler = _Xml(builder)
        xml.sax.parseString(text.encode(), handler)
    else:
        parser = _Html(mode, builder)
        parser.feed(text)
        parser.close()
        builder.flush()
        while builder.open:
            builder.end()
    return builder.rows


def shred_markup(docs: DataFrame, doc: str, text: str, mode: str = "repair", **options) -> DataFrame:
    """Node rows of every document; each is parsed where its row is, without a shuffle."""

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([
            ("doc_id", pa.int64()),
            ("ords", pa.list_(pa.int64())),
            ("tag", pa.string()),
            ("node_type", pa.int32()),
            ("value", pa.string()),
            ("level", pa.int32()),
        ])
        for batch in batches:
            for name, value in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                rows = shred(value.as_py(), mode, **options)
                if rows:
                    o, t, k, v, n = zip(*rows, strict=True)
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array([name] * len(rows), pa.int64()),
                            pa.array(o, pa.list_(pa.int64())),
                            pa.array(t, pa.string()),
                            pa.array(k, pa.int32()),
                            pa.array(v, pa.string()),
                            pa.array(n, pa.int32()),
                        ],
                        schema=schema,
                    )

    return docs.select(F.col(doc).cast("bigint"), F.col(text)).mapInArrow(parse, SCHEMA)


def serialize(nodes: DataFrame) -> DataFrame:
    """Markup text of each document from its rows: (doc_id, markup). Text and values are escaped; folded text comes first."""

    def build(group: pa.Table) -> pa.Table:
        from xml.sax.saxutils import escape, quoteattr

        doc = group.column("doc_id")[0].as_py()
        rows = sorted(zip(*(group.column(c).to_pylist() for c in ("ords", "tag", "node_type", "value", "level")), strict=True))
        out: list[str] = []
        open_: list[tuple[str, int]] = []
        attributes_end = True

        def finish() -> None:
            nonlocal attributes_end
            if not attributes_end:
                out.append(">")
                attributes_end = True

        raw = lambda text: text if open_ and open_[-1][0] in ("script", "style") else escape(text)
        pending: str | None = None
        for ords, tag, kind, value, lvl in rows:
            if kind == ATTRIBUTE:
                out.append(f" {tag}={quoteattr(value or '')}")
                continue
            finish()
            if pending:
                out.append(raw(pending))
                pending = None
            while open_ and open_[-1][1] >= lvl:
                out.append(f"</{open_.pop()[0]}>")
            if kind == ELEMENT:
                out.append(f"<{tag}")
                attributes_end, pending = False, value
                open_.append((tag, lvl))
            elif kind == COMMENT:
                out.append(f"<!--{value}-->")
            elif kind == DOCTYPE:
                out.append(f"<!{value}>")
            elif kind == INSTRUCTION:
                out.append(f"<?{value}?>")
            else:
                out.append(raw(value or ""))
        finish()
        if pending:
            out.append(raw(pending))
        out += [f"</{t}>" for t, _ in reversed(open_)]
        return pa.table({"doc_id": pa.array([doc], pa.int64()), "markup": ["".join(out)]})

    return nodes.groupBy("doc_id").applyInArrow(build, "doc_id bigint, markup string")
