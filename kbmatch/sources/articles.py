"""Articles of four formats as one canonical form: article_id, title, body, table_rows (JSON)."""

from __future__ import annotations

import json
from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def parse_text(df: DataFrame, text: str, key: str) -> DataFrame:
    """M1: the first line that holds something is the title; the whole text is the body."""
    title = F.trim(F.regexp_extract(F.coalesce(text, F.lit("")), r"([^\n]+)", 1))
    return df.select(F.col(key).alias("article_id"), title.alias("title"), F.coalesce(text, F.lit("")).alias("body"), F.array().cast("array<string>").alias("table_rows"))


def csv_rows(text: Column) -> Column:
    """M2: every body line as JSON with the header's cells as keys."""
    lines = F.filter(F.split(text, r"\r?\n"), lambda s: s != "")
    header = F.split(F.get(lines, 0), ",")
    return F.transform(F.slice(lines, 2, F.greatest(F.size(lines) - 1, F.lit(0))), lambda s: F.to_json(F.map_from_arrays(header, F.slice(F.concat(F.split(s, ","), F.array_repeat(F.lit(""), F.size(header))), 1, F.size(header)))))


def parse_csv_tables(df: DataFrame, text: str, key: str) -> DataFrame:
    """M2: a CSV article; its body is its rows with the header repeated in each."""
    rows = csv_rows(F.col(text))
    return df.select(F.col(key).alias("article_id"), F.lit("").alias("title"), F.array_join(rows, "\n").alias("body"), rows.alias("table_rows"))


def parse_xml(df: DataFrame, text: str, key: str, row_tag: str = "article") -> DataFrame:
    """M3: title and body elements of each document."""
    first = lambda tag: F.element_at(F.concat(F.xpath(F.col(text), F.lit(f"/{row_tag}/{tag}/text()")), F.array(F.lit(""))), 1)
    return df.select(F.col(key).alias("article_id"), first("title").alias("title"), first("body").alias("body"), F.array().cast("array<string>").alias("table_rows"))


def strip_tags(text: Column) -> Column:
    """Markup taken out by pattern; table cells lose their header."""
    return F.trim(F.regexp_replace(F.regexp_replace(text, r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), r"<[^>]*>", " "))


class _Walker(HTMLParser):
    """Blocks of text and tables of cells, in page order; nested tables come after the one that holds them."""

    SKIP, BLOCK = {"script", "style", "nav", "footer", "head"}, {"p", "h1", "h2", "h3", "li", "br", "div", "article", "section", "ul", "table", "tr"}

    def __init__(self, no_header: str):
        super().__init__()
        self.blocks: list[str] = [""]
        self.title, self.skip, self.in_title = "", 0, False
        self.open: list[list[list[tuple[str, bool, int]]]] = []
        self.rows: list[str] = []
        self.no_header = no_header

    def handle_starttag(self, tag, attrs):
        if tag == "title":
            self.in_title = True
        if tag in self.SKIP:
            self.skip += 1
        if tag in self.BLOCK:
            self.blocks.append("")
        if tag == "table":
            self.open.append([])
        elif tag == "tr" and self.open:
            self.open[-1].append([])
        elif tag in ("td", "th") and self.open:
            if not self.open[-1]:
                self.open[-1].append([])
            span = dict(attrs).get("colspan") or "1"
            self.open[-1][-1].append(("", tag == "th", int(span) if span.isdigit() else 1))

    def handle_endtag(self, tag):
        if tag == "title":
            self.in_title = False
        if tag in self.SKIP and self.skip:
            self.skip -= 1
        if tag in self.BLOCK:
            self.blocks.append("")
        if tag == "table" and self.open:
            table = [[t.strip() for t, _, n in row for _ in range(n)] for row in self.open.pop() if row]
            if table:
                header, body = (table[0], table[1:]) if len(table) > 1 else ([f"c{i}" for i in range(len(table[0]))], table)
                self.rows += [json.dumps({(header[i] if i < len(header) and header[i] else f"c{i}"): v for i, v in enumerate(r)}, ensure_ascii=False) for r in body]

    def handle_data(self, data):
        if self.in_title:
            self.title += data
        if self.skip:
            return
        if self.open and self.open[-1] and self.open[-1][-1]:
            text, head, span = self.open[-1][-1][-1]
            self.open[-1][-1][-1] = (text + data, head, span)
        else:
            self.blocks[-1] += data


def _walk(page: str | None) -> tuple[str, list[str], list[str]]:
    walker = _Walker("c")
    walker.feed(page or "")
    walker.close()
    return walker.title.strip(), [" ".join(b.split()) for b in walker.blocks if b.strip()], walker.rows


def parse_html(df: DataFrame, html: str, key: str) -> DataFrame:
    """M4, M5: paragraph text as it is, tables as one JSON object a body row with the header's cells as keys."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [_walk(x) for x in b.column(1).to_pylist()]
            blocks = pa.array([g[1] for g in got], pa.list_(pa.string()))
            rows = pa.array([g[2] for g in got], pa.list_(pa.string()))
            bodies = pa.array(["\n".join(g[1] + g[2]) for g in got], pa.string())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([g[0] for g in got], pa.string()), bodies, blocks, rows], ["article_id", "title", "body", "blocks", "table_rows"])

    return df.select(F.col(key).cast("long").alias("article_id"), html).mapInArrow(run, "article_id long, title string, body string, blocks array<string>, table_rows array<string>")
