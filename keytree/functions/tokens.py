"""Keywords of a label: lower-cased runs of letters and digits, each once."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPLIT = r"[^\p{L}\p{N}]+"


def keywords(text: Column) -> Column:
    return F.array_distinct(F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), SPLIT), lambda w: w != ""))


def normalise(words: list[str]) -> list[str]:
    """The keywords of a query, each once, in the order given."""
    import re

    out = dict.fromkeys(w for x in words for w in re.split(r"[\W_]+", x.lower()) if w)
    if not out:
        raise ValueError("a query needs at least one keyword")
    return list(out)
