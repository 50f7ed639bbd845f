"""URLs, servers and HTML as Catalyst expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def host(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1)


def server_of(url: Column, mode: str = "host") -> Column:
    """Server name: the host; without a leading www or web; or its last two labels."""
    h = host(url)
    if mode == "host":
        return h
    if mode == "strip_prefix":
        return F.regexp_replace(h, r"^(www|web)[0-9]*\.", "")
    if mode == "registrable":
        return F.substring_index(h, ".", -2)
    raise ValueError(mode)


def hrefs(html: Column) -> Column:
    return F.regexp_extract_all(html, F.lit(r'href="([^"]+)"'), F.lit(1))


def resolve(base: Column, href: Column) -> Column:
    """A link made absolute: absolute, from the root, or beside the base's path."""
    root = F.regexp_extract(base, r"^([a-z]+://[^/?#]+)", 1)
    folder = F.regexp_replace(F.regexp_replace(base, r"[?#].*$", ""), r"[^/]*$", "")
    return F.when(href.rlike("^[a-z]+://"), href).when(href.startswith("/"), F.concat(root, href)).otherwise(F.concat(folder, href))


def canonical(url: Column) -> Column:
    """Without a fragment and tracking parameters."""
    plain = F.regexp_replace(url, "#.*$", "")
    return F.regexp_replace(F.regexp_replace(plain, r"([?&])(utm_[a-z]+|sessionid|ref)=[^&]*", "$1"), r"[?&]+$", "")


def truncations(url: Column) -> Column:
    """Every shorter path of a URL, the server's root included, the longest first."""
    root = F.regexp_extract(url, r"^([a-z]+://[^/?#]+)", 1)
    path = F.regexp_replace(F.regexp_replace(url, r"[?#].*$", ""), r"^[a-z]+://[^/]+/?", "")
    parts = F.filter(F.split(path, "/"), lambda x: x != "")
    n = F.size(parts)
    cuts = F.when(n > 0, F.sequence(n - 1, F.lit(0), F.lit(-1))).otherwise(F.array().cast("array<int>"))
    return F.transform(cuts, lambda i: F.when(i == 0, F.concat(root, F.lit("/"))).otherwise(F.concat(root, F.lit("/"), F.array_join(F.slice(parts, 1, i), "/"), F.lit("/"))))


def stripped(html: Column) -> Column:
    """Text of a page: scripts, styles, comments and tags become blanks."""
    out = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"(?s)<!--.*?-->", " ")
    return F.regexp_replace(out, r"(?s)<[^>]*>", " ")


def title(html: Column) -> Column:
    return F.regexp_extract(html, r"(?is)<title>(.*?)</title>", 1)
