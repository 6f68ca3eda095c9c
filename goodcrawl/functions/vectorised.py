"""Arrow-batched forms of two expressions, for callers who write their own Python functions; the engine uses the native ones."""

from __future__ import annotations

import html
import math
import re

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType

from goodcrawl.functions.html import HIDDEN, TAG

_HIDDEN, _TAG, _BLANKS = re.compile(HIDDEN), re.compile(TAG), re.compile(r"\s+")
KNOWN = re.compile("&(?:lt|gt|quot|#39|nbsp|amp);")


def _visible(page: str | None) -> str:
    text = _TAG.sub(" ", _HIDDEN.sub(" ", page or ""))
    text = KNOWN.sub(lambda m: " " if m[0] == "&nbsp;" else html.unescape(m[0]), text)
    return _BLANKS.sub(" ", text).strip(" ")


@F.pandas_udf(StringType())
def visible_text_batch(pages: pd.Series) -> pd.Series:
    """The visible text of HTML, as ``html.visible_text``, but for entities that an entity's decoding makes."""
    return pages.map(_visible)


@F.pandas_udf(DoubleType())
def bm25_sum(qt: pd.Series, w: pd.Series) -> float:
    """Sum of query weight times term weight of a group, null factors left out; 0 for a group without any."""
    return math.fsum(x for x in (qt * w).dropna())
