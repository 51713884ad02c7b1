"""Text expressions: words of a text, sizes of tuples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bytes that the model counts for a tuple besides its word.
TUPLE_OVERHEAD = 8
SEPARATORS = "[ \\t\\r\\n]+"
TOKENS_SQL = "(SELECT word FROM (SELECT unnest(string_split_regex(text, '[ \\t\\r\\n]+')) AS word FROM {table}) WHERE word <> '')"


def words(text: Column) -> Column:
    return F.filter(F.split(text, SEPARATORS), lambda w: w != "")


def tokens(df: DataFrame, text_col: str = "text") -> DataFrame:
    """(word): one row for each word of each text."""
    return df.select(F.explode(words(F.col(text_col))).alias("word"))


def token_positions(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return df.select(F.col(id_col), F.posexplode(words(F.col(text_col))).alias("pos", "word"))


def tuple_bytes(word: Column, overhead: int = TUPLE_OVERHEAD) -> Column:
    return F.octet_length(word) + F.lit(overhead)


def strip_tags(html: Column) -> Column:
    return F.regexp_replace(html, "<[^>]*>", " ")
