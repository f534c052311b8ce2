"""Keyword queries and the mask of contained keywords, in built-in expressions only."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Words that no query and no selectivity class counts.
STOP_WORDS = "the of and to a in is be as that it was for an with this are by from at on or he en es er re".split()
TOKEN = r"[\p{L}\p{N}]+"
MODES = ("token", "substring", "exact_value")


@dataclass(frozen=True)
class KeywordQuery:
    """Distinct lower-case keywords; keyword i is bit i of every mask."""

    words: tuple[str, ...]
    t_max: int

    def __init__(self, words, t_max: int):
        clean = tuple(dict.fromkeys(w.strip().lower() for w in words if w and w.strip()))
        if not clean or len(clean) > 31 or t_max < 1:
            raise ValueError("1..31 keywords and t_max of 1 or more")
        object.__setattr__(self, "words", clean)
        object.__setattr__(self, "t_max", int(t_max))

    @property
    def m(self) -> int:
        return len(self.words)

    @property
    def full(self) -> int:
        return (1 << self.m) - 1

    def without_stop_words(self) -> "KeywordQuery":
        return KeywordQuery([w for w in self.words if w not in STOP_WORDS], self.t_max)


def tokens(text: Column) -> Column:
    """Runs of letters and digits, lower-cased."""
    return F.regexp_extract_all(F.lower(text), F.lit(TOKEN), F.lit(0))


def joined_text(columns: tuple[str, ...] | list[str]) -> Column:
    return F.concat_ws(" ", *[F.col(c) for c in columns])


def keyword_mask(columns: tuple[str, ...] | list[str], query: KeywordQuery, mode: str = "token") -> Column:
    """Int with bit i set if the text columns contain keyword i; null text contains nothing."""
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    if not columns:
        return F.lit(0)
    text = F.lower(joined_text(columns))
    out = F.lit(0)
    for i, w in enumerate(query.words):
        if mode == "token":
            # a cheap substring test first: most rows fail it and are never tokenized
            has = F.contains(text, F.lit(w)) & F.array_contains(tokens(joined_text(columns)), w)
        elif mode == "substring":
            has = F.contains(text, F.lit(w))
        else:
            has = F.lit(False)
            for c in columns:
                has = has | F.coalesce(F.lower(F.col(c)) == w, F.lit(False))
        out = out + F.when(has, F.lit(1 << i)).otherwise(F.lit(0))
    return out


def with_mask(rows: DataFrame, key: str, fks, columns, query: KeywordQuery, mode: str = "token") -> DataFrame:
    """(tid, foreign keys as they are named, kw_mask) of each row: one scan for all 2**m classes."""
    return rows.select(F.col(key).cast("long").alias("tid"), *[F.col(f).cast("long").alias(f) for f in fks], keyword_mask(columns, query, mode).cast("int").alias("kw_mask"))


def tuple_set(masked: DataFrame, mask: int) -> DataFrame:
    """Rows that contain the keywords of ``mask`` and no other query keyword."""
    return masked.where(F.col("kw_mask") == mask)


def free_set(masked: DataFrame) -> DataFrame:
    return tuple_set(masked, 0)


def at_least(masked: DataFrame, mask: int) -> DataFrame:
    """Rows that contain at least the keywords of ``mask``."""
    return masked.where(F.col("kw_mask").bitwiseAND(F.lit(mask)) == mask)


def register_mask_function(spark, name: str = "kw_mask") -> None:
    """SQL function ``kw_mask(text, words)``: bit i for word i (0-based) of the array, without Python on the data path."""
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION {name}(body STRING, words ARRAY<STRING>) RETURNS INT RETURN
        aggregate(transform(words, (w, i) -> CASE WHEN array_contains(regexp_extract_all(lower(body), '[\\\\p{{L}}\\\\p{{N}}]+', 0), w) THEN shiftleft(1, i) ELSE 0 END), 0, (a, b) -> a + b)"""
    )


def normalise_words(text: str) -> list[str]:
    """The driver's copy of ``tokens`` for a short string."""
    return re.findall(r"[^\W_]+", text.lower())
