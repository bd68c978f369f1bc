"""Words of texts and pages."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Frequent function words of four languages.
STOP_WORDS = {
    "de": "aber als am an auch auf aus bei bin das dass dem den der des die ein eine einem einen einer es für hat ich im in ist mit nicht noch sich sie sind und von war wie zu zum zur".split(),
    "en": "a an and are as at be by for from has he her his i in is it its not of on or she that the their they this to was we were which will with you".split(),
    "es": "a al con como de del el en es la las lo los más no para pero por que se sin su sus un una y ya".split(),
    "fr": "a au aux avec ce ces dans de des du elle en est et il je la le les leur mais ne nous ou par pas pour qui sa se ses son sur un une vous".split(),
}


def words(text: str | Column, ascii_only: bool = False) -> Column:
    """Lower-case words in order: letters of any script, or ``a-z`` only."""
    column = F.col(text) if isinstance(text, str) else text
    pattern = "[a-z]+" if ascii_only else r"\p{L}+"
    return F.regexp_extract_all(F.lower(F.coalesce(column, F.lit(""))), F.lit(f"({pattern})"))


def strip_html(html: str | Column) -> Column:
    """Text of a page: scripts, styles, comments, tags and entities give way to blanks."""
    column = F.col(html) if isinstance(html, str) else html
    bare = F.regexp_replace(F.coalesce(column, F.lit("")), r"(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->", " ")
    return F.regexp_replace(F.regexp_replace(bare, r"(?s)<[^>]*>", " "), r"&#?\w+;", " ")


def page_words(html: str | Column) -> Column:
    return words(strip_html(html))


def stop_words(spark, *languages: str) -> DataFrame:
    """The stop words of some languages (all without any named) as a table ``item``."""
    found = sorted({w for k in (languages or STOP_WORDS) for w in STOP_WORDS[k]})
    return spark.createDataFrame([(w,) for w in found], "item string")


def without_stop_words(items: Column, *languages: str) -> Column:
    found = sorted({w for k in (languages or STOP_WORDS) for w in STOP_WORDS[k]})
    return F.array_except(items, F.array(*[F.lit(w) for w in found]))
