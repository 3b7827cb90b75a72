"""From documents to incidence: which word occurs in which document."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LETTERS = r"\p{L}+"


def words_of(text: Column, pattern: str = LETTERS, min_len: int = 1) -> Column:
    """The distinct words of a text as an array; the distinct never leaves the row."""
    words = F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(pattern), F.lit(0)))
    return words if min_len <= 1 else F.filter(words, lambda w: F.length(w) >= min_len)


def incidence(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", pattern: str = LETTERS, min_len: int = 1) -> DataFrame:
    """term, doc_id, each pair once if ids are unique. No shuffle."""
    return docs.select(F.explode(words_of(F.col(text_col), pattern, min_len)).alias("term"), F.col(id_col).cast("long").alias("doc_id"))


def incidence_from_columns(df: DataFrame, doc_col: str, term_col: str) -> DataFrame:
    """term, doc_id from any two columns; nulls are no words."""
    return df.select(F.col(term_col).cast("string").alias("term"), F.col(doc_col).cast("long").alias("doc_id")).where("term is not null and doc_id is not null").distinct()


def tag_stripped(html: Column) -> Column:
    """Visible text of a page: scripts, styles, comments and tags become blanks, the five basic entities are decoded."""
    text = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>", " ")
    text = F.regexp_replace(F.regexp_replace(text, r"(?s)<!--.*?-->", " "), r"<[^>]*>", " ")
    for entity, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        text = F.replace(text, F.lit(entity), F.lit(char))
    return text
