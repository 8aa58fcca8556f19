"""URLs and text as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

ANCHOR = r'<a\s[^>]*?href="([^"]*)"'
TITLE = r"(?s)<title>(.*?)</title>"
TERM = r"[a-zà-ÿß]+"


def host_of(url: Column) -> Column:
    """Between ``://`` and the path, small letters; null where there is none."""
    h = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))
    return F.when(h != "", h)


def path_of(url: Column) -> Column:
    """Path without query and fragment; ``/`` where it is empty."""
    p = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*([^?#]*)", 1)
    return F.when(p == "", F.lit("/")).otherwise(p)


def canonical_url(url: Column) -> Column:
    """Host and path without scheme, query, fragment, final slash and ``.html``: equal for URLs of one page."""
    return F.concat(host_of(url), F.regexp_replace(F.regexp_replace(path_of(url), r"/+$", ""), r"\.html$", ""))


def domain_of(host: Column, labels: int = 2) -> Column:
    """The last labels of a host."""
    return F.substring_index(host, ".", -labels)


def hrefs(html: Column) -> Column:
    return F.regexp_extract_all(html, F.lit(ANCHOR), F.lit(1))


def title_of(html: Column) -> Column:
    return F.regexp_extract(html, TITLE, 1)


def resolved(href: Column, host: Column) -> Column:
    """Host and path that a link on a page of ``host`` leads to; null for fragments, mail and scripts."""
    h = F.regexp_replace(F.trim(href), r"[?#].*$", "")
    return (
        F.when(h.rlike(r"^(?i:mailto|javascript|tel|data):") | (h == ""), F.lit(None))
        .when(h.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*://"), F.concat(host_of(h), path_of(h)))
        .when(h.startswith("//"), F.concat(host_of(F.concat(F.lit("http:"), h)), path_of(F.concat(F.lit("http:"), h))))
        .when(h.startswith("/"), F.concat(host, h))
        .otherwise(F.concat(host, F.lit("/"), h))
    )


def tokens(text: Column) -> Column:
    """Words of a title or query, small letters."""
    return F.regexp_extract_all(F.lower(text), F.lit(TERM), F.lit(0))
