"""Visible text, titles, and links with their surroundings from HTML, as column expressions; and a parser for broken pages."""

from __future__ import annotations

from html.parser import HTMLParser

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# What is cut, what is a link, and the entities that are decoded.
HIDDEN = r"(?is)<(?:script\b.*?</script\s*>|style\b.*?</style\s*>|!--.*?-->|head\b.*?</head\s*>)"
LINK = r"""(?is)<a\b[^>]*?\bhref\s*=\s*("[^"]*"|'[^']*'|[^\s>"']+)[^>]*>(.*?)</a\s*>"""
TAG = r"<[^>]*>"
ENTITIES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&"))


def _decoded(text: Column) -> Column:
    for name, char in ENTITIES:
        text = F.replace(text, F.lit(name), F.lit(char))
    return text


def _shown(html: Column) -> Column:
    """Text of a piece of HTML; white space runs become one blank."""
    return F.regexp_replace(_decoded(F.regexp_replace(html, TAG, " ")), r"[\s]+", " ")


def visible_text(html: Column) -> Column:
    return F.trim(_shown(F.regexp_replace(F.coalesce(html, F.lit("")), HIDDEN, " ")))


def title_of(html: Column) -> Column:
    return F.trim(_shown(F.regexp_extract(F.coalesce(html, F.lit("")), r"(?is)<title[^>]*>(.*?)</title", 1)))


def extract_links(pages: DataFrame, width: int = 50, key: str = "page_id", html: str = "html", keep: tuple[str, ...] = ()) -> DataFrame:
    """A row for each link: key, pos (from 0), href, anchor, before, after (``width`` visible characters on each side).

    Of a page's own columns the key and those to ``keep`` stay. Null HTML has no links.
    """
    key = [key, *keep]
    rows = pages.select(*key, F.regexp_replace(F.coalesce(F.col(html), F.lit("")), HIDDEN, " ").alias("_h"))
    rows = rows.select(*key, F.regexp_extract_all("_h", F.lit(LINK), F.lit(1)).alias("_u"), F.regexp_extract_all("_h", F.lit(LINK), F.lit(2)).alias("_a"), F.split("_h", LINK, -1).alias("_g"))
    shown = lambda arr: F.transform(arr, lambda x: _shown(x))
    rows = rows.select(*key, "_u", shown(F.col("_a")).alias("_a"), shown(F.col("_g")).alias("_g"))
    # the visible text's pieces in order: before the first link, its anchor, between it and the second, ...
    rows = rows.select(*key, "_u", "_a", F.flatten(F.zip_with("_g", F.concat("_a", F.array(F.lit(""))), lambda g, a: F.array(g, a))).alias("_t"))
    # of a piece no more than its ``width`` outer characters can be a link's surroundings
    ends = lambda cut: F.transform("_t", lambda x: cut(x, F.lit(width)))
    rows = rows.select(*key, "_u", "_a", ends(F.right).alias("_tails"), ends(F.left).alias("_heads"))
    near = 2 * width

    def before(i: Column) -> Column:
        count = i * 2 + 1
        text = F.array_join(F.slice("_tails", F.greatest(F.lit(1), count - near + 1), F.least(count, F.lit(near))), "")
        whole = F.array_join(F.slice("_tails", F.lit(1), count), "")
        return F.right(F.when((count <= near) | (F.length(text) >= width), text).otherwise(whole), F.lit(width))

    def after(i: Column) -> Column:
        text = F.array_join(F.slice("_heads", i * 2 + 3, F.lit(near)), "")
        whole = F.array_join(F.slice("_heads", i * 2 + 3, F.size("_heads")), "")
        return F.left(F.when((F.size("_heads") - i * 2 - 2 <= near) | (F.length(text) >= width), text).otherwise(whole), F.lit(width))

    href = lambda x: F.replace(F.regexp_replace(x, r"""^["']|["']$""", ""), F.lit("&amp;"), F.lit("&"))
    link = lambda x, i: F.struct(i.alias("pos"), href(x).alias("href"), F.trim(F.get("_a", i)).alias("anchor"), before(i).alias("before"), after(i).alias("after"))
    return rows.select(*key, F.inline_outer(F.transform("_u", link))).where("pos IS NOT NULL")


def link_context(before: Column, after: Column, whole_words: bool = True) -> Column:
    """The text on both sides; with ``whole_words``, a word cut at the outer edge goes."""
    if whole_words:
        before = F.when(F.length(before) >= 50, F.regexp_replace(before, r"^\p{L}+", "")).otherwise(before)
        after = F.when(F.length(after) >= 50, F.regexp_replace(after, r"\p{L}+$", "")).otherwise(after)
    return F.concat_ws(" ", before, after)


class _Links(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.text, self.links, self.open, self.hidden = "", [], None, 0

    def handle_starttag(self, tag, attrs):
        if tag in ("script", "style", "head"):
            self.hidden += 1
        elif tag == "a" and dict(attrs).get("href") is not None:
            self.handle_endtag("a")
            self.open = (dict(attrs)["href"], len(self.text))
        else:
            self.text += " "

    def handle_endtag(self, tag):
        if tag in ("script", "style", "head"):
            self.hidden = max(0, self.hidden - 1)
        elif tag == "a" and self.open:
            self.links.append((*self.open, len(self.text)))
            self.open = None

    def handle_data(self, data):
        if not self.hidden:
            self.text += data


def parsed_links(html: str | None, width: int = 50) -> list[tuple[int, str, str, str, str]]:
    """(pos, href, anchor, before, after) by a real parser; an anchor that isn't closed ends with the next one or the page."""
    p = _Links()
    p.feed(html or "")
    p.close()
    p.handle_endtag("a")
    flat = lambda s: " ".join(s.split())
    return [(i, u, flat(p.text[a:b]), p.text[max(0, a - width) : a], p.text[b : b + width]) for i, (u, a, b) in enumerate(p.links)]


def register_link_table(spark: SparkSession) -> None:
    """SQL: SELECT * FROM pages, LATERAL link_table(html)."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="pos int, href string, anchor string, before string, after string")
    class LinkTable:
        def eval(self, html: str):
            yield from parsed_links(html)

    spark.udtf.register("link_table", LinkTable)
