"""XML, HTML and JSON texts as elements.

XML that is well-formed is cut into tags by one regular expression and numbered by windows. HTML needs a stack: void and
raw-text elements, paragraphs closed by the next paragraph, end tags that close what is open above their match, unmatched
end tags ignored, and everything still open closed at the end.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arbordex.operators.numbering import number_tags

#: Fixed values of the HTML rules.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset(("script", "style"))
_TOKEN = re.compile(r"<!--.*?-->|<!\w[^>]*>|</\s*([A-Za-z][\w:.-]*)[^>]*>|<([A-Za-z][\w:.-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|[^<]+|<", re.S)
_ATTR = re.compile(r"([\w:.-]+)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")


def html_elements(html: str | None, attributes: bool = True) -> list[tuple[int, int, int, str, str | None]]:
    """(start, end, lev, label, text) of one page."""
    out: list[list] = []
    stack: list[int] = []
    tag, at = 0, 0
    html = html or ""

    def close(upto: int) -> None:
        nonlocal tag
        while len(stack) > upto:
            tag += 1
            out[stack.pop()][1] = tag

    while at < len(html):
        m = _TOKEN.match(html, at)
        at = m.end()
        if m[1]:
            name = m[1].lower()
            match = next((k for k in range(len(stack) - 1, -1, -1) if out[stack[k]][3] == name), None)
            if match is not None:
                close(match)
        elif m[2]:
            name = m[2].lower()
            if name == "p":
                match = next((k for k in range(len(stack) - 1, -1, -1) if out[stack[k]][3] == "p"), None)
                if match is not None:
                    close(match)
            tag += 1
            stack.append(len(out))
            out.append([tag, 0, len(stack), name, None])
            if attributes:
                for a in _ATTR.finditer(m[3].rstrip("/")):
                    tag += 2
                    out.append([tag - 1, tag, len(stack) + 1, f"@{a[1].lower()}", a[2] or a[3] or a[4] or ""])
            if name in VOID or m[3].endswith("/"):
                close(len(stack) - 1)
            elif name in RAW:
                end = re.compile(rf"</\s*{name}\s*>", re.I).search(html, at)
                out[stack[-1]][4] = html[at : end.start()] if end else html[at:]
                at = end.end() if end else len(html)
                close(len(stack) - 1)
        elif not m[0].startswith("<") and stack and m[0].strip():
            out[stack[-1]][4] = (out[stack[-1]][4] or "") + m[0]
    close(0)
    return [tuple(x) for x in out]


def from_html(df: DataFrame, col: str, attributes: bool = True) -> DataFrame:
    """Elements of the pages in ``col``; the frame also has ``p, d``."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(a, 64) for b in batches for a in range(0, b.num_rows, 64)):
            who, rows = [], []
            for k, html in enumerate(batch.column(2).to_pylist()):
                got = html_elements(html, attributes)
                who += [k] * len(got)
                rows += got
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 5
            kinds = [pa.int32(), pa.int32(), pa.int32(), pa.string(), pa.string()]
            take = pa.array(who, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), *(pa.array(c, t) for c, t in zip(columns, kinds, strict=True))], names=["p", "d", "start_tag", "end_tag", "lev", "label", "text"])

    return df.select(F.col("p").cast("int").alias("p"), F.col("d").cast("long").alias("d"), col).mapInArrow(scan, "p int, d long, start_tag int, end_tag int, lev int, label string, text string")


def from_xml_text(df: DataFrame, col: str) -> DataFrame:
    """Elements of well-formed XML without attributes in ``col``: tags and text runs by one expression, numbers by windows."""
    unescape = lambda c: F.replace(F.replace(F.replace(c, F.lit("&lt;"), F.lit("<")), F.lit("&gt;"), F.lit(">")), F.lit("&amp;"), F.lit("&"))
    tags = df.select("p", "d", F.posexplode(F.regexp_extract_all(col, F.lit("<[^>]*>[^<]*"), F.lit(0))).alias("pos", "tag"))
    name = F.regexp_extract("tag", "^</?([^>]*)>", 1)
    text = unescape(F.regexp_extract("tag", "^<[^>]*>(.*)$", 1))
    return number_tags(tags.select("p", "d", "pos", name.alias("label"), F.when(F.startswith("tag", F.lit("</")), -1).otherwise(1).alias("step"), F.when(text != "", text).alias("text")))


def from_json(df: DataFrame, col: str, schema: str = "map<string,string>") -> DataFrame:
    """Flat JSON objects as ``object{ key* }``, keys in order."""
    entries = F.array_sort(F.map_entries(F.from_json(col, schema)))
    rows = df.select("p", "d", entries.alias("kv"))
    root = rows.select("p", "d", F.lit(1).alias("start_tag"), (2 + 2 * F.size("kv")).alias("end_tag"), F.lit(1).alias("lev"), F.lit("object").alias("label"), F.lit(None).cast("string").alias("text"))
    leaf = rows.select("p", "d", F.posexplode("kv").alias("i", "e")).select("p", "d", (2 + 2 * F.col("i")).alias("start_tag"), (3 + 2 * F.col("i")).alias("end_tag"), F.lit(2).alias("lev"), F.col("e.key").alias("label"), F.col("e.value").cast("string").alias("text"))
    return root.unionByName(leaf)
