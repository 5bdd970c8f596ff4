"""Result pages in HTML as records: built-in functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def parse_pages(pages: DataFrame) -> DataFrame:
    """page_id, host, path, lang, title, n_links, n_paragraphs, html_chars, text_chars of raw pages."""
    html = F.coalesce(F.col("html"), F.lit(""))
    body = F.regexp_replace(html, "(?s)<(script|style)[^>]*>.*?</(script|style)>", " ")
    text = F.trim(F.regexp_replace(F.regexp_replace(body, "(?s)<[^>]*>", " "), r"[ \t\r\n]+", " "))
    return pages.select(
        "page_id",
        F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"),
        F.regexp_extract("url", "^[a-z]+://[^/?#]+([^?#]*)", 1).alias("path"),
        F.regexp_extract(html, '<html lang="([^"]*)"', 1).alias("lang"),
        F.regexp_extract(html, "(?s)<title>(.*?)</title>", 1).alias("title"),
        F.size(F.regexp_extract_all(html, F.lit("<a "), 0)).cast("long").alias("n_links"),
        F.size(F.regexp_extract_all(html, F.lit("<p>"), 0)).cast("long").alias("n_paragraphs"),
        F.length(html).cast("long").alias("html_chars"),
        F.length(text).cast("long").alias("text_chars"),
    )
