"""HTML pages and XML texts as region-coded nodes.

Comments, the doctype and the content of script and style go; tokens are tags and runs of other characters, and each token
takes a position. A void tag has s = e. An end tag closes all up to the nearest open element of its name, each implied close
taking a position of its own before it; an end tag without a partner takes a position; what is open at the end is closed
innermost first. repair="autoclose": a new p closes an open p first.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# HTML's void elements.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
_DROP = re.compile(r"<!--.*?-->|<!doctype[^>]*>|<\?[^>]*>", re.I | re.S)
_RAW = re.compile(r"(<(script|style)\b[^>]*>).*?(</\2\s*>)", re.I | re.S)
_TOKEN = re.compile(r"<(/?)([A-Za-z][\w:.-]*)([^<>]*)>|[^\s<>]+")
_ATTR = re.compile(r"""([\w:.-]+)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""")


def parse(markup: str, html: bool = True, autoclose: bool = False, words: bool = False) -> list[tuple]:
    """(s, e, level, kind, tag, text, attrs, parent_start) of every node, in order of s."""
    text = _DROP.sub("", markup)
    if html:
        text = _RAW.sub(r"\1\3", text)
    nodes: list[list] = []
    open_: list[int] = []
    pos = 0

    def close() -> None:
        nonlocal pos
        pos += 1
        nodes[open_.pop()][1] = pos

    for m in _TOKEN.finditer(text):
        tag = m[2]
        if tag is None:
            pos += 1
            if words:
                nodes.append([pos, pos, len(open_) + 1, "text", None, unescape(m[0]), {}, nodes[open_[-1]][0] if open_ else None])
            continue
        tag = tag.lower() if html else tag
        if m[1]:
            at = next((k for k in range(len(open_) - 1, -1, -1) if nodes[open_[k]][4] == tag), None)
            if at is None:
                pos += 1
                continue
            while len(open_) > at:
                close()
            continue
        if autoclose and tag == "p" and open_:
            at = next((k for k in range(len(open_) - 1, -1, -1) if nodes[open_[k]][4] == "p"), None)
            while at is not None and len(open_) > at:
                close()
        pos += 1
        attrs = {k: unescape(v.strip("\"'")) for k, v in _ATTR.findall(m[3])}
        nodes.append([pos, pos, len(open_) + 1, "elem", tag, None, attrs, nodes[open_[-1]][0] if open_ else None])
        if not (tag in VOID if html else m[3].rstrip().endswith("/")):
            open_.append(len(nodes) - 1)
    while open_:
        close()
    return [tuple(n) for n in nodes]


NODE_DDL = "doc bigint, s bigint, e bigint, level int, kind string, tag string, text string, attrs map<string,string>, parent_start bigint"


def encode_markup(df: DataFrame, doc: str, markup: str, html: bool = True, autoclose: bool = False, words: bool = False) -> DataFrame:
    """NODE rows of every document; a document never crosses a task, null markup has no node."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.strip().split(" ")[0] for x in NODE_DDL.split(", ")]
        types = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string(), pa.string(), pa.map_(pa.string(), pa.string()), pa.int64()]
        for batch in batches:
            rows: list[tuple] = []
            for i, m in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows += [(i, *n[:6], list(n[6].items()), n[7]) for n in parse(m or "", html, autoclose, words)]
                if len(rows) > 50_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)
                    rows = []
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

    return df.select(F.col(doc).cast("long").alias("doc"), F.col(markup).alias("markup")).mapInArrow(run, NODE_DDL)


def encode_html(pages: DataFrame, doc: str = "page_id", html: str = "html", repair: str = "stack", words: bool = False) -> DataFrame:
    return encode_markup(pages, doc, html, True, repair == "autoclose", words)


def encode_xml(df: DataFrame, doc: str, xml: str, words: bool = True) -> DataFrame:
    return encode_markup(df, doc, xml, False, False, words)
