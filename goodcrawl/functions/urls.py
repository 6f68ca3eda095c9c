"""URL resolution, canonical form, host and words."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

TRACKING = r"(?:utm_[a-z]+|gclid|fbclid|ref)"


def host_of(url: Column) -> Column:
    """Host name in lower case; null if there is none."""
    return F.nullif(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)", 1)), F.lit(""))


def resolve_url(base: Column, href: Column) -> Column:
    """Absolute URL of a link on a page; null for other schemes (mailto, javascript), null and empty links."""
    href = F.trim(href)
    root = F.regexp_extract(base, r"^([A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)", 1)
    scheme = F.regexp_extract(base, r"^([A-Za-z][A-Za-z0-9+.-]*):", 1)
    plain = F.regexp_replace(base, r"[?#].*$", "")
    folder = F.regexp_extract(F.when(plain == root, F.concat(root, F.lit("/"))).otherwise(plain), r"^(.*/)", 1)
    joined = F.concat(folder, href)
    for _ in range(6):  # a/../ and ./ steps, inner ones first
        joined = F.regexp_replace(F.regexp_replace(joined, r"/\./", "/"), r"(?<![:/])/(?!\.\./)[^/?#:]+/\.\./", "/")
    joined = F.regexp_replace(joined, r"^([A-Za-z][A-Za-z0-9+.-]*://[^/]+)/(?:\.\./)+", "$1/")
    return (
        F.when(href.isNull() | (href == ""), None)
        .when(href.rlike(r"^(?i:https?)://"), href)
        .when(href.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*:"), None)
        .when(href.startswith("//"), F.concat(scheme, F.lit(":"), href))
        .when(href.startswith("/"), F.concat(root, href))
        .when(href.startswith("?"), F.concat(plain, href))
        .when(href.startswith("#"), F.concat(F.regexp_replace(base, r"#.*$", ""), href))
        .otherwise(joined)
    )


def canonical_url(url: Column) -> Column:
    """One spelling of an address: scheme and host in lower case, no fragment, default port, tracking parameter or trailing slash."""
    out = F.regexp_replace(F.trim(url), r"#.*$", "")
    out = F.regexp_replace(out, rf"([?&]){TRACKING}=[^&]*", "$1")
    out = F.regexp_replace(F.regexp_replace(out, r"&&+", "&"), r"\?&+", "?")
    out = F.regexp_replace(out, r"[?&]+$", "")
    head = F.regexp_extract(out, r"^([A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)", 1)
    tail = F.substring(out, F.length(head) + 1, F.length(out))
    low = F.regexp_replace(F.regexp_replace(F.lower(head), r"^(http://[^/]*):80$", "$1"), r"^(https://[^/]*):443$", "$1")
    return F.concat(low, F.regexp_replace(tail, r"/$", ""))


def url_words(url: Column) -> Column:
    """Letter and digit runs of an address without its scheme, lower case."""
    rest = F.regexp_replace(F.lower(url), r"^[a-z][a-z0-9+.-]*://", "")
    return F.filter(F.split(rest, r"[^\p{L}\p{N}]+"), lambda w: w != "")
