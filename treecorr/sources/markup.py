"""XML and HTML into leaves, and back.  HTML goes through a tolerant parser in a Python table function; XML stays in Spark."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Elements without content, and elements that a new sibling of their kind closes.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
CLOSES_ITSELF = {"p", "li", "dt", "dd", "tr", "td", "th", "option"}


class LeafParser(HTMLParser):
    """Collects (ordinals, labels, text); scripts and styles are skipped, unclosed elements end with their parent."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.stack: list[tuple[str, list[int]]] = [("html", [0])]
        self.out: list[tuple[list[int], list[str], str]] = []
        self.skip = 0

    def handle_starttag(self, tag: str, attrs: list) -> None:
        if tag in ("script", "style"):
            self.skip += 1
            return
        if tag == "html":
            return
        if tag in CLOSES_ITSELF and self.stack[-1][0] == tag:
            self.stack.pop()
        self.stack[-1][1][0] += 1
        if tag not in VOID:
            self.stack.append((tag, [0, self.stack[-1][1][0]]))

    def handle_endtag(self, tag: str) -> None:
        if tag in ("script", "style"):
            self.skip = max(0, self.skip - 1)
        elif any(t == tag for t, _ in self.stack[1:]):
            while self.stack[-1][0] != tag:
                self.stack.pop()
            self.stack.pop()

    def handle_data(self, data: str) -> None:
        if not self.skip and data.strip():
            self.stack[-1][1][0] += 1
            here = [n[1] for _, n in self.stack[1:]]
            self.out.append(([*here, self.stack[-1][1][0]], [t for t, _ in self.stack] + ["#text"], " ".join(data.split())))


def parse_html(html: str | None) -> list[tuple[list[int], list[str], str]]:
    p = LeafParser()
    p.feed(html or "")
    p.close()
    return p.out


def page_leaves(pages: DataFrame) -> DataFrame:
    """Leaves of pages: the URL's host and path segments, and the texts of the mark-up, mixed content wrapped."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for i, html in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                for where, labels, text in parse_html(html):
                    rows.append((i, [0, i, 1, *where], "db/page/" + "/".join(labels), text))
            cols = list(zip(*rows, strict=True)) if rows else [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.list_(pa.int64()), pa.string(), pa.string()), strict=True)], names=["entity", "dewey", "path", "value"])

    body = pages.select("page_id", "html").mapInArrow(run, "entity long, dewey array<long>, path string, value string")
    rest = F.split(F.regexp_extract("url", r"://(.*)", 1), "[/?#]")
    url = pages.select("page_id", F.posexplode(rest).alias("n", "value")).filter(F.length("value") > 0)
    site = url.select(F.col("page_id").alias("entity"), F.concat(F.array(F.lit(0).cast("bigint"), F.col("page_id"), F.lit(2).cast("bigint")), F.array((F.col("n") + 1).cast("bigint"))).alias("dewey"), F.when(F.col("n") == 0, "db/page/url/host").otherwise("db/page/url/segment").alias("path"), "value")
    return body.unionByName(site)


def to_xml(rows: DataFrame, tag: str) -> DataFrame:
    """Each row as one XML element in column ``xml``."""
    return rows.select(F.to_xml(F.struct(*rows.columns), {"rowTag": tag, "indent": ""}).alias("xml"))


def from_xml(texts: DataFrame, schema: T.StructType) -> DataFrame:
    return texts.select(F.from_xml("xml", schema).alias("x")).select("x.*")


def read_xml(spark, path: str, tag: str, schema: T.StructType) -> DataFrame:
    return spark.read.format("xml").option("rowTag", tag).schema(schema).load(path)


def write_and_read_xml(rows: DataFrame, tag: str, schema: T.StructType) -> DataFrame:
    """Rows through XML files in the shared folder and back."""
    import uuid

    from treecorr.functions.store import shared_dir

    spark = rows.sparkSession
    path = f"{shared_dir(spark)}/xml-{uuid.uuid4().hex}"
    rows.write.format("xml").option("rowTag", tag).option("rootTag", "db").save(path)
    return read_xml(spark, path, tag, schema)


class ShredHtml:
    """Table function over one page: dewey, path, value of each text."""

    def eval(self, html: str):
        for where, labels, text in parse_html(html):
            yield where, "db/page/" + "/".join(labels), text


def register_udtf(spark) -> None:
    spark.udtf.register("shred_html", F.udtf(ShredHtml, returnType="dewey array<bigint>, path string, value string"))
