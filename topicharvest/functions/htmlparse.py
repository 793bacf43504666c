"""HTML with column functions: text, links with anchors, frames, titles. Null pages have empty text and no links."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Entities that occur in text; &amp; comes last.
ENTITIES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&"))
LINK = r'<a href="([^"]*)"[^>]*>([^<]*)</a>'
FRAME = r'<i?frame[^>]*src="([^"]*)"'
# What goes before tags go.
DROPPED = (r"(?s)<script.*?</script>", r"(?s)<style.*?</style>", r"(?s)<!--.*?-->")


def html_to_text(html: Column) -> Column:
    text = F.coalesce(html, F.lit(""))
    for pattern in (*DROPPED, "<[^>]*>"):
        text = F.regexp_replace(text, pattern, " ")
    for entity, char in ENTITIES:
        text = F.replace(text, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(text, r"[ \t\r\n]+", " "))


def html_text(pages: DataFrame, html: str = "html") -> DataFrame:
    return pages.withColumn("text", html_to_text(F.col(html)))


def extract_links(pages: DataFrame, key: str = "page_id", html: str = "html", frames: bool = False) -> DataFrame:
    """key, href, anchor, kind; with frames=True a frame's source is a link as well, without an anchor."""
    source = F.coalesce(F.col(html), F.lit(""))
    pairs = F.transform(
        F.arrays_zip(F.regexp_extract_all(source, F.lit(LINK), 1).alias("a"), F.regexp_extract_all(source, F.lit(LINK), 2).alias("b")),
        lambda x: F.struct(x["a"].alias("href"), x["b"].alias("anchor"), F.lit("a").alias("kind")),
    )
    if frames:
        inner = F.transform(F.regexp_extract_all(source, F.lit(FRAME), 1), lambda x: F.struct(x.alias("href"), F.lit("").alias("anchor"), F.lit("frame").alias("kind")))
        pairs = F.concat(pairs, inner)
    return pages.select(key, F.explode(pairs).alias("l")).select(key, "l.*")


def title(html: Column) -> Column:
    return F.regexp_extract(F.coalesce(html, F.lit("")), "<h1>(.*?)</h1>", 1)
