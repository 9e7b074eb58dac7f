"""Trees from HTML, XML and bracket text, parsed in Arrow batches; and bracket text from trees."""

from __future__ import annotations

import xml.etree.ElementTree as Xml
from collections.abc import Callable, Iterator
from html.parser import HTMLParser

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.encode import ARROW_TREE, TREE, TREE_DDL, shape
from .tables import table

#: Fixed values of the HTML standard: elements without content, and elements that end an open paragraph.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
STOPS = frozenset("article div body li nav footer html #doc".split())


class _Tags(HTMLParser):
    def __init__(self, text: bool):
        super().__init__(convert_charrefs=True)
        self.text, self.labels, self.depths, self.open = text, ["#doc"], [0], ["#doc"]

    def _close(self, tag: str, stops: frozenset[str]) -> None:
        for i in range(len(self.open) - 1, 0, -1):
            if self.open[i] == tag:
                del self.open[i:]
                return
            if self.open[i] in stops:
                return

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in CLOSES_P:
            self._close("p", STOPS)
        if tag == "li":
            self._close("li", frozenset(("ul", "ol", "menu", "#doc")))
        self.labels.append(tag)
        self.depths.append(len(self.open))
        if tag not in VOID:
            self.open.append(tag)

    def handle_startendtag(self, tag: str, attrs: list) -> None:
        self.handle_starttag(tag, attrs)

    def handle_endtag(self, tag: str) -> None:
        self._close(tag, frozenset(("#doc",)))

    def handle_data(self, data: str) -> None:
        if self.text and data.strip() and self.open[-1] not in ("script", "style"):
            self.labels.append(f"#text{min(len(data.strip()) // 40, 9)}")
            self.depths.append(len(self.open))


def parse_html(html: str | None, text: bool = False) -> tuple[list[str], list[int]]:
    """Labels and depths in preorder; malformed input gives whatever tags it has."""
    parser = _Tags(text)
    parser.feed(html or "")
    parser.close()
    return parser.labels, parser.depths


def parse_xml(xml: str | None) -> tuple[list[str], list[int]]:
    """Labels and depths; text that isn't XML gives a single #error."""
    try:
        root = Xml.fromstring(xml or "")
    except Xml.ParseError:
        return ["#error"], [0]
    labels, depths, todo = [], [], [(root, 0)]
    while todo:
        node, d = todo.pop()
        labels.append(node.tag)
        depths.append(d)
        todo += [(c, d + 1) for c in reversed(node)]
    return labels, depths


def parse_brackets(text: str | None) -> tuple[list[str], list[int]]:
    """``a(b,c(d))``; a backslash takes the next character as it is."""
    labels, depths, word, depth, ended = [], [], [], 0, False
    chars = iter(text or "")

    def put() -> None:
        nonlocal word
        labels.append("".join(word) or "∅")
        depths.append(depth)
        word = []

    for c in chars:
        if c == "\\":
            word.append(next(chars, ""))
        elif c == "(":
            put()
            depth, ended = depth + 1, False
        elif c in ",)":
            if not ended:
                put()
            ended = c == ")"
            depth -= c == ")"
        else:
            word.append(c)
    if not ended and (word or not labels):
        put()
    return labels, depths


def to_brackets(labels: list[str], depths: list[int]) -> str:
    out, before = [], -1
    for x, d in zip(labels, depths, strict=True):
        if out:
            out.append("(" if d > before else ")" * (before - d) + ",")
        out.append("".join(f"\\{c}" if c in "\\(,)" else c for c in x))
        before = d
    return "".join(out) + ")" * max(before, 0)


def parsed(df: DataFrame, id_col: str, text_col: str, parse: Callable[[str | None], tuple[list[str], list[int]]]) -> DataFrame:
    """Compact trees from a text column."""
    import pyarrow as pa

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            rows = [shape(i, *parse(t)) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)]
            cols = zip(*rows, strict=True) if rows else [[]] * len(TREE)
            yield pa.RecordBatch.from_pydict(dict(zip(TREE.fieldNames(), map(list, cols), strict=True)), schema=ARROW_TREE())

    return df.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(run, TREE_DDL)


def page_trees(spark: SparkSession, sf_dir: str, text: bool = False) -> DataFrame:
    """The element trees of pages."""
    return parsed(table(spark, sf_dir, "pages"), "page_id", "html", lambda h: parse_html(h, text))


def xml_trees(df: DataFrame, id_col: str, xml_col: str) -> DataFrame:
    return parsed(df, id_col, xml_col, parse_xml)


def bracket_trees(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return parsed(df, id_col, text_col, parse_brackets)


def read_brackets(spark: SparkSession, path: str) -> DataFrame:
    """Trees from text files with a line ``id<TAB>tree`` each."""
    lines = spark.read.text(path)
    return bracket_trees(lines.select(F.substring_index("value", "\t", 1).cast("long").alias("id"), F.expr("substring(value, instr(value, '\t') + 1)").alias("t")), "id", "t")


def write_brackets(trees: DataFrame, path: str) -> None:
    """The sink for ``read_brackets``."""
    import pyarrow as pa

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            ids, labels, depths = (c.to_pylist() for c in batch.columns)
            yield pa.RecordBatch.from_pydict({"value": [f"{i}\t{to_brackets(x, d)}" for i, x, d in zip(ids, labels, depths, strict=True)]}, schema=pa.schema([("value", pa.string())]))

    trees.select("tree_id", "label", "depth").mapInArrow(run, "value string").write.mode("overwrite").text(path)
