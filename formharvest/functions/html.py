"""Native HTML functions: record boundaries, tag stripping, record hashes, next links, phrases."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Tags that end a record.
RECORD_ENDS = ("</tr>", "<hr>", "<p>", "</table>", "</blockquote>", "</html>")
#: The same as a pattern (attributes and self-closing allowed, any case).
RECORD_END_PATTERN = r"(?i)</tr\s*>|<hr(\s[^>]*)?/?>|<p(\s[^>]*)?/?>|</table\s*>|</blockquote\s*>|</html\s*>"
TAG_PATTERN = r"<[^>]*>"
SCRIPT_PATTERN = r"(?is)<(script|style)[^>]*>.*?</(script|style)\s*>|<!--.*?-->"
NEXT_PATTERN = r'(?is)<a\s[^>]*href="([^"]*)"[^>]*>\s*(next|more)\b'
NEXT_BUTTON_PATTERN = r'(?is)<(button|input)[^>]*(value="(next|more)"|>\s*(next|more)\b)'
NO_RECORD_PHRASES = ("no matching", "no records", "not found", "0 results")
MISSING_FIELD_PHRASES = ("required field", "please fill", "field missing")


def strip_tags(html: Column | str, drop_script: bool = False) -> Column:
    """Text without tags, runs of blanks as one space, trimmed; ``drop_script`` also drops scripts, styles and comments."""
    body = F.regexp_replace(html, SCRIPT_PATTERN, " ") if drop_script else F.col(html) if isinstance(html, str) else html
    return F.trim(F.regexp_replace(F.regexp_replace(body, TAG_PATTERN, " "), r"\s+", " "))


def pieces(html: Column | str, mode: str = "record") -> Column:
    """Array of raw pieces: between record-ending tags, or sentences of plain text."""
    if mode == "sentence":
        return F.split(F.regexp_replace(html, r"([.!?])\s+", "$1\u0001"), "\u0001")
    return F.split(F.regexp_replace(html, RECORD_END_PATTERN, "\u0001"), "\u0001")


def fingerprint(text: Column | str, algo: str = "md5") -> Column:
    """Record hash: md5, or two seeded 64-bit hashes. (One 64-bit hash is too short for 10^13 records.)"""
    if algo == "md5":
        return F.md5(text)
    if algo == "xxhash64x2":
        return F.concat_ws("-", F.hex(F.xxhash64(text)), F.hex(F.xxhash64(text, F.lit(1))))
    raise ValueError(algo)


def segment(pages: DataFrame, html: str = "html", mode: str = "record", drop_script: bool = False, algo: str = "md5") -> DataFrame:
    """One row per non-empty record: the input's other columns, rec_no, text, n_bytes, fp.

    Narrow: a replace, a split and a generate; no page becomes longer than it was. A page without record
    tags is one record (with the text after ``</html>``).
    """
    others = [c for c in pages.columns if c != html]
    out = pages.select(*others, F.posexplode(pieces(html, mode)).alias("rec_no", "_raw"))
    out = out.withColumn("text", strip_tags("_raw", drop_script)).filter("text <> ''")
    return out.select(*others, "rec_no", "text", F.octet_length("text").cast("long").alias("n_bytes"), fingerprint("text", algo).alias("fp"))


def next_link(html: Column | str) -> Column:
    """Target of the link to the next page, the text of a next button, or null."""
    link = F.regexp_extract(html, NEXT_PATTERN, 1)
    return F.when(link != "", link).when(F.regexp_extract(html, NEXT_BUTTON_PATTERN, 1) != "", F.lit("#button"))


def has_phrase(text: Column | str, phrases: tuple[str, ...]) -> Column:
    """Baseline: does the text hold one of the phrases?"""
    own = F.lower(text)
    return F.greatest(*[own.contains(p) for p in phrases]) if len(phrases) > 1 else own.contains(phrases[0])


def logical_page(pages: DataFrame, carry_tail: bool = True) -> DataFrame:
    """Raw pages of a query as one logical page, kept as rows: (query_idx, page_no, html).

    With ``carry_tail`` the unclosed end of a page (text after its last record tag) moves to the head of the
    next one, as if the pages were one string; no string grows beyond a page and a tail. Where the next page is missing, it stays.
    """
    if not carry_tail:
        return pages.select("query_idx", "page_no", "html")
    parts = F.split(F.regexp_replace("html", f"({RECORD_END_PATTERN})", "$1\u0001"), "\u0001")
    split = pages.withColumn("_tail", F.element_at(parts, -1)).withColumn("_head", F.expr("substring(html, 1, length(html) - length(_tail))"))
    # tails are dealt by (query, page), so an answer of very many pages isn't gathered in one task
    passed = split.select("query_idx", (F.col("page_no") + 1).alias("page_no"), F.col("_tail").alias("_before"))
    followed = split.select("query_idx", (F.col("page_no") - 1).alias("page_no"), F.lit(True).alias("_followed"))
    split = split.join(passed, ["query_idx", "page_no"], "left").join(followed, ["query_idx", "page_no"], "left")
    own_tail = F.when(F.col("_followed"), "").otherwise(F.col("_tail"))
    return split.select("query_idx", "page_no", F.concat(F.coalesce("_before", F.lit("")), F.col("_head"), own_tail).alias("html"))
