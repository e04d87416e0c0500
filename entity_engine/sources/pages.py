"""Web pages as documents: visible text, and fields with tags around them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.tokens import tokens_of

#: What is replaced in turn, the same for both engines.
STEPS = [
    (r"(?is)<script[^>]*>.*?</script>", " "), (r"(?is)<style[^>]*>.*?</style>", " "), (r"(?s)<!--.*?-->", " "), (r"(?s)<[^>]*>", " "),
    ("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"), (r"[ \t\r\n]+", " "),
]
#: Field and the element that holds it.
FIELDS = {"TITLE": "title", "HEAD": "h1"}


def visible_text(html: Column) -> Column:
    for pattern, by in STEPS:
        html = F.regexp_replace(html, pattern, by)
    return F.trim(html)


def field_spans(pages: DataFrame) -> DataFrame:
    """(doc_id, field, start, len): the first instance of each field in the tokens of the page's source."""
    rows = []
    for field, tag in FIELDS.items():
        inner = F.regexp_extract("html", rf"(?s)<{tag}>(.*?)</{tag}>", 1)
        before = F.regexp_extract("html", rf"(?s)^(.*?<{tag}>)", 1)
        rows.append(F.struct(F.lit(field).alias("field"), F.size(tokens_of(before)).alias("start"), F.size(tokens_of(inner)).alias("len")))
    return pages.select(F.col("page_id").alias("doc_id"), F.inline(F.array(*rows))).filter("len > 0")
