"""Words, occurrences and the stable hashes of samples and word ids."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Everything but letters and digits separates words.
SEPARATORS = r"[^\p{L}\p{N}]+"
#: Positions take the low 20 bits where (document, position) is packed in one BIGINT.
POS_BITS = 20


def words(text: Column) -> Column:
    """array<string> of the folded words of a text; null text has none."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), SEPARATORS), lambda x: x != "")


def without_markup(html: Column) -> Column:
    """Scripts, styles, tags and entities of a page replaced by blanks."""
    for pattern in (r"(?is)<(script|style)[^>]*>.*?</(script|style)>", r"(?s)<[^>]*>", r"&[#a-zA-Z0-9]+;"):
        html = F.regexp_replace(html, pattern, " ")
    return html


def occurrences(docs: DataFrame, doc_id: str = "doc_id", text: str | Column = "text") -> DataFrame:
    """(doc_id BIGINT, pos INT from 1, word STRING), one row a token."""
    t = F.col(text) if isinstance(text, str) else text
    out = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.posexplode(words(t)).alias("p", "word"))
    return out.select("doc_id", (F.col("p") + 1).alias("pos"), "word")


def hash60(*parts: Column | str) -> Column:
    """60-bit hash of the parts joined by '/', equal in every SQL engine that has md5."""
    cols = [p if isinstance(p, Column) else F.lit(p) for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws("/", *[c.cast("string") for c in cols])), 1, 15), 16, 10).cast("bigint")


def keep_share(share: float, seed: int, *parts: Column) -> Column:
    """True for about ``share`` of all values of the parts; reruns agree."""
    return F.pmod(hash60(str(seed), *parts), F.lit(1_000_000)) < F.lit(round(share * 1_000_000))


def packed(doc: str = "doc_id", pos: str = "pos") -> Column:
    """(document, position) as one BIGINT; a position that needs more bits is an error, not a collision."""
    fits = F.col(doc) * F.lit(1 << POS_BITS) + F.col(pos)
    return F.when(F.col(pos) < (1 << POS_BITS), fits).otherwise(F.raise_error(F.lit(f"a position needs more than {POS_BITS} bits")).cast("bigint"))
