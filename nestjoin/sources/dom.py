"""Elements of raw web pages, numbered by two passes with a stack. Unclosed paragraphs enclose what follows, or are closed by it."""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Fixed values of HTML: elements without an end tag.
VOID = frozenset({"meta", "br", "img", "hr", "link", "input", "area", "base", "col", "embed", "source", "track", "wbr"})
TAGS = re.compile(r"</?[a-zA-Z][a-zA-Z0-9]*")
HIDDEN = re.compile(r"<!--.*?-->|(<(style|script)\b[^>]*>).*?(</\2\s*>)", re.S | re.I)

ELEMENT = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("tag", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("level", T.IntegerType())])


def number_tokens(tokens: list[str], unclosed: str = "enclosing") -> list[tuple[str, int, int, int]]:
    """(tag, start, end, level). A close ends the nearest open match and all inside it; without a match it is ignored."""
    out: list[list] = []
    stack: list[int] = []
    clock = 0

    def close(to: int) -> None:
        nonlocal clock
        while len(stack) > to:
            clock += 1
            out[stack.pop()][2] = clock

    for token in tokens:
        closing, tag = token.startswith("</"), token.strip("</").lower()
        if closing:
            at = next((i for i in range(len(stack) - 1, -1, -1) if out[stack[i]][0] == tag), None)
            if at is not None:
                close(at)
            continue
        if unclosed == "implied" and tag == "p":
            at = next((i for i in range(len(stack) - 1, -1, -1) if out[stack[i]][0] == "p"), None)
            if at is not None:
                close(at)
        clock += 1
        out.append([tag, clock, None, len(stack) + 1])
        stack.append(len(out) - 1)
        if tag in VOID:
            close(len(stack) - 1)
    close(0)
    return [tuple(x) for x in out]


def tokens_of(html: str | None) -> list[str]:
    return TAGS.findall(HIDDEN.sub(lambda m: (m[1] or "") + (m[3] or ""), html or ""))


def texts_of(html: str | None) -> list[str]:
    """For each open tag, the characters from its end up to the next tag."""
    clean = HIDDEN.sub(lambda m: (m[1] or "") + (m[3] or ""), html or "")
    out = []
    for m in TAGS.finditer(clean):
        if not m[0].startswith("</"):
            at = clean.find(">", m.end()) + 1
            to = clean.find("<", at)
            out.append(clean[at : to if to >= 0 else len(clean)] if at else "")
    return out


def dom_with_text(pages: DataFrame, unclosed: str = "enclosing") -> DataFrame:
    """Elements of every page with `text`: what follows their open tag up to the next tag, as it is written."""
    schema = T.StructType([*ELEMENT.fields, T.StructField("text", T.StringType())])

    def work(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        for b in batches:
            rows = [(i, *e, t) for i, h in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for e, t in zip(number_tokens(tokens_of(h), unclosed), texts_of(h), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True) if rows else [[]] * 6, to_arrow_schema(schema), strict=True)], schema=to_arrow_schema(schema))

    return pages.select(F.col("page_id").cast("long"), "html").mapInArrow(work, schema)


def dom(pages: DataFrame, unclosed: str = "enclosing") -> DataFrame:
    """Elements of every page; a narrow map. Null and empty pages have none."""

    def work(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        for b in batches:
            rows = [(i, *e) for i, h in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for e in number_tokens(tokens_of(h), unclosed)]
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True) if rows else [[]] * 5, to_arrow_schema(ELEMENT), strict=True)], schema=to_arrow_schema(ELEMENT))

    return pages.select(F.col("page_id").cast("long"), "html").mapInArrow(work, ELEMENT)
