"""Documents as text and back: XML in and out, and pages of HTML as trees. Calls are written as elements ``call`` with their function."""

from __future__ import annotations

import html
import html.parser
import xml.etree.ElementTree as ET
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import NODES

CALL = "call"
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())


def _row(doc, node, parent, anc, path, order, kind, label, key=None):
    return (doc, node, parent, anc, path, len(path), order, kind, label, label if kind == "elem" else (path[-1] if path else ""), key, "lazy", "data", None, [], 0, f"{doc}/{node}")


def _xml_rows(doc: str, text: str) -> list[tuple]:
    out: list[tuple] = []
    try:
        top = ET.fromstring(text)
    except ET.ParseError:
        return []

    todo = [(top, None, [], [], [], "r")]
    while todo:
        e, parent, anc, path, order, node = todo.pop()
        if e.tag == CALL:
            out.append(_row(doc, node, parent, anc, path, order, "call", e.get("fn", ""), e.get("key")))
            continue
        out.append(_row(doc, node, parent, anc, path, order, "elem", e.tag))
        inside, names = [*anc, node], [*path, e.tag]
        if e.text and e.text.strip():
            out.append(_row(doc, node + ".t", node, inside, names, [*order, -1], "text", e.text.strip()))
        for n, k in enumerate(e):
            todo.append((k, node, inside, names, [*order, 2 * n], f"{node}.{n}"))
            if k.tail and k.tail.strip():
                out.append(_row(doc, f"{node}.{n}t", node, inside, names, [*order, 2 * n + 1], "text", k.tail.strip()))
    return out


class _Pages(html.parser.HTMLParser):
    def __init__(self, doc: str):
        super().__init__(convert_charrefs=True)
        self.doc, self.out, self.open = doc, [], []  # open: (tag, node, children so far, order)
        self.roots = 0

    def _place(self):
        if not self.open:
            self.roots += 1
            return None, [], [], [self.roots - 1], f"r{self.roots - 1}"
        top = self.open[-1]
        top[2] += 1
        return top[1], [x[1] for x in self.open], [x[0] for x in self.open], [*top[3], top[2]], f"{top[1]}.{top[2]}"

    def handle_starttag(self, tag, attrs):
        parent, anc, path, order, node = self._place()
        self.out.append(_row(self.doc, node, parent, anc, path, order, "elem", tag))
        if tag not in _VOID:
            self.open.append([tag, node, -1, order])

    def handle_startendtag(self, tag, attrs):
        parent, anc, path, order, node = self._place()
        self.out.append(_row(self.doc, node, parent, anc, path, order, "elem", tag))

    def handle_endtag(self, tag):
        if any(x[0] == tag for x in self.open):
            while self.open.pop()[0] != tag:
                pass

    def handle_data(self, data):
        if data.strip() and self.open:
            parent, anc, path, order, node = self._place()
            self.out.append(_row(self.doc, node, parent, anc, path, order, "text", " ".join(data.split())))


def _html_rows(doc: str, text: str) -> list[tuple]:
    page = _Pages(doc)
    page.feed(text)
    page.close()
    return page.out


def _parsed(rows: DataFrame, reader) -> DataFrame:
    names = [c.split()[0] for c in NODES.split(", ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for doc, text in zip(batch["doc_id"], batch["body"], strict=True):  # a document at a time is held
                yield pd.DataFrame(reader(str(doc), text or ""), columns=names)

    return rows.mapInPandas(run, NODES)


def from_xml(rows: DataFrame) -> DataFrame:
    """``rows(doc_id, body)`` of XML text -> node table. A text that can't be read, empty or null gives no node."""
    return _parsed(rows, _xml_rows)


def from_html(rows: DataFrame) -> DataFrame:
    """``rows(doc_id, body)`` of pages -> node table, as far as mark-up nests; unclosed elements end with their parent."""
    return _parsed(rows, _html_rows)


def to_xml(nodes: DataFrame) -> DataFrame:
    """Node table -> ``doc_id, body``: each document as XML in its order, calls as elements. A document is written by one task, as its
    text is one value."""
    row = F.struct("ord", "kind", "label", "depth", "key")
    whole = nodes.groupBy("doc_id").agg(F.array_sort(F.collect_list(row)).alias("rows"))

    @F.pandas_udf("string")
    def written(rows: pd.Series) -> pd.Series:
        return rows.map(_written)

    return whole.select("doc_id", written("rows").alias("body"))


def _written(rows) -> str:
    out: list[str] = []
    open_tags: list[tuple[int, str]] = []
    for r in rows:
        while open_tags and open_tags[-1][0] >= r["depth"]:
            out.append(f"</{open_tags.pop()[1]}>")
        if r["kind"] == "text":
            out.append(html.escape(r["label"], False))
        elif r["kind"] == "call":
            key = f' key="{html.escape(r["key"])}"' if r["key"] is not None else ""
            out.append(f'<{CALL} fn="{html.escape(r["label"])}"{key}/>')
        else:
            out.append(f"<{r['label']}>")
            open_tags.append((r["depth"], r["label"]))
    out += [f"</{tag}>" for _, tag in reversed(open_tags)]
    return "".join(out)


def save(nodes: DataFrame, folder: str, buckets: int = 64) -> None:
    """The node table as Parquet, by kind (calls are a small partition of their own) and bucket of documents."""
    nodes.withColumn("bucket", F.pmod(F.xxhash64("doc_id"), F.lit(buckets))).write.mode("overwrite").partitionBy("kind", "bucket").parquet(folder)


def load(spark, folder: str) -> DataFrame:
    return spark.read.parquet(folder).drop("bucket").select(*[c.split()[0] for c in NODES.split(", ")])
