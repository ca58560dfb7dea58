"""Key extractors: column functions from a value or token to an array of keys."""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from decimal import Decimal

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

SPLIT = r"[^\p{L}\p{N}]+"


def tokens(value: Column | str) -> Column:
    """Distinct lower-cased runs of letters and digits; null gives an empty array."""
    col = F.col(value) if isinstance(value, str) else value
    return F.array_distinct(F.filter(F.split(F.lower(F.coalesce(col, F.lit(""))), SPLIT), lambda t: t != ""))


def qgrams(token: Column, q: int) -> Column:
    """Character q-grams of a token; a shorter token stays whole. Repeats are kept."""
    return F.transform(F.sequence(F.lit(1), F.greatest(F.length(token) - q + 1, F.lit(1))), lambda i: F.substr(token, i, F.lit(q)))


def qgram_combinations(token: Column, q: int, threshold: float) -> Column:
    """Every order-keeping choice of at least floor(k * threshold) of a token's k q-grams, concatenated.

    For tokens of many q-grams see long_combinations, which holds no array of all choices.
    """
    grams = qgrams(token, q)
    least = F.greatest(F.floor(F.size(grams).cast("decimal(10,0)") * F.lit(Decimal(str(threshold)))).cast("int"), F.lit(1))
    start = F.array(F.struct(F.lit("").alias("text"), F.lit(0).alias("left_out")))

    def grow(acc: Column, gram: Column) -> Column:
        taken = F.transform(acc, lambda a: F.struct(F.concat(a["text"], gram).alias("text"), a["left_out"].alias("left_out")))
        skipped = F.transform(acc, lambda a: F.struct(a["text"].alias("text"), (a["left_out"] + 1).alias("left_out")))
        return F.filter(F.concat(taken, skipped), lambda a: a["left_out"] <= F.size(grams) - least)

    return F.array_distinct(F.transform(F.aggregate(grams, start, grow), lambda a: a["text"]))


def long_combinations(q: int, threshold: float, rows: int = 10_000):
    """The same choices for a mapInPandas over (side, eid, token), made by what they leave out, a batch of keys at a time."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for side, eid, token in zip(pdf["side"], pdf["eid"], pdf["token"], strict=True):
                grams = [token[i : i + q] for i in range(max(len(token) - q + 1, 1))]
                least = max(int(len(grams) * Decimal(str(threshold))), 1)
                kept = itertools.chain.from_iterable(itertools.combinations(grams, n) for n in range(least, len(grams) + 1))
                while part := list(itertools.islice(kept, rows)):
                    yield pd.DataFrame({"side": side, "eid": eid, "key": ["".join(x) for x in part]})

    return run


def suffixes(token: Column, least: int) -> Column:
    """Suffixes of at least `least` characters; a shorter token stays whole."""
    return F.transform(F.sequence(F.lit(1), F.greatest(F.length(token) - least + 1, F.lit(1))), lambda i: F.substr(token, i))


def substrings(token: Column, least: int) -> Column:
    """All substrings of at least `least` characters; a shorter token stays whole."""
    n = F.length(token)
    every = F.flatten(F.transform(F.sequence(F.lit(1), F.greatest(n - least + 1, F.lit(1))), lambda i: F.transform(
        F.sequence(F.least(F.lit(least), n), n), lambda k: F.when(i + k - 1 <= n, F.substr(token, i, k)))))
    return F.array_distinct(F.filter(every, lambda s: s.isNotNull()))


def of_tokens(value: Column | str, extract) -> Column:
    """Distinct keys that `extract` makes of all tokens of a value."""
    return F.array_distinct(F.flatten(F.transform(tokens(value), extract)))
