"""Baseline: string similarity by Jaro and Winkler."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from taxalign.session import unsent


def jaro(a: str, b: str) -> float:
    """Matches within half the longer name, less their transpositions (pairs out of order, counted whole)."""
    if a == b:
        return 1.0 if a else 0.0
    n, m = len(a), len(b)
    if not n or not m:
        return 0.0
    reach = max(max(n, m) // 2 - 1, 0)
    free = [True] * m
    first = []
    for i, ch in enumerate(a):
        lo, hi = max(0, i - reach), min(m, i + reach + 1)
        j = b.find(ch, lo, hi)
        while j >= 0 and not free[j]:
            j = b.find(ch, j + 1, hi)
        if j >= 0:
            free[j] = False
            first.append(ch)
    k = len(first)
    if not k:
        return 0.0
    second = [b[j] for j in range(m) if not free[j]]
    half = sum(x != y for x, y in zip(first, second, strict=True)) // 2
    return (k / n + k / m + (k - half) / k) / 3


def jaro_winkler(a: str, b: str, scale: float = 0.1, longest: int = 4, boost: float = 0.7) -> float:
    """Jaro, raised by a shared prefix where it is above ``boost``."""
    base = jaro(a, b)
    if base <= boost:
        return base
    same = 0
    for x, y in zip(a[:longest], b[:longest], strict=False):
        if x != y:
            break
        same += 1
    return base + same * scale * (1 - base)


def _score_batch(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else jaro_winkler(x, y) for x, y in zip(a, b, strict=True)], dtype="float64")


def jaro_winkler_udf():
    """The score as a column function, by Arrow batches; made when a session exists."""
    return F.pandas_udf(_score_batch, "double")


#: A character's place among the slots of its occurrence, and how many occurrences have slots of their own.
CODES, TIMES = 96, 5
WORDS = -(-CODES * TIMES // 64)
#: Tasks that all pairs are dealt to; Spark would choose few, as names are few.
PARTS = 96


def _counted(names: DataFrame, name: str) -> DataFrame:
    """Distinct ``name`` with what bounds a score: its length, its first characters, and slots of its counted characters.

    The k-th last occurrence of a character takes a slot, a bit of ``WORDS`` longs. Characters
    that fall into taken slots are counted in ``spare``.
    """
    chars = F.sequence(F.lit(1), F.char_length(name))
    nth = lambda i: F.char_length(name) - F.char_length(F.replace(F.substr(name, i, F.char_length(name)), F.substr(name, i, F.lit(1)), F.lit("")))
    left = lambda i: nth(i) - (i - 1)
    slot = lambda i: F.pmod(F.ascii(F.substr(name, i, F.lit(1))), F.lit(CODES)) + CODES * F.pmod(left(i) - 1, F.lit(TIMES))
    slots = F.when(F.char_length(name) > 0, F.transform(chars, slot)).otherwise(F.array().cast("array<int>"))
    bit = lambda s: F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(s, F.lit(64)))
    word = lambda k: F.aggregate("slots", F.lit(0).cast("long"), lambda acc, s: acc.bitwiseOR(F.when(F.floor(s / 64) == k, bit(s)).otherwise(F.lit(0).cast("long"))))
    rows = names.select(name).where(F.col(name).isNotNull()).distinct().withColumn("slots", slots)
    rows = rows.select(name, F.char_length(name).alias(f"n{name}"), *[word(k).alias(f"{name}_{k}") for k in range(WORDS)])
    taken = sum((F.bit_count(f"{name}_{k}") for k in range(WORDS)), F.lit(0))
    return unsent(rows.withColumns({f"spare_{name}": F.col(f"n{name}") - taken} | {f"{name}_first{k}": F.substr(name, F.lit(1), F.lit(k)) for k in range(1, 5)}))


def _best(pairs: DataFrame, delta: float) -> DataFrame:
    """The best y of each x among pairs of :func:`_counted` names.

    Names of n and m characters of which c are common, each as often as in both, have a Jaro
    score of at most (c/n + c/m + 1) / 3, raised by the characters they begin with alike. Hopeless
    pairs, most of them, are left out before Python sees them, and no other.
    """
    n, m = F.col("nx"), F.col("ny")
    alike = F.lit(0)
    for k in range(1, 5):
        alike = F.when(F.col(f"x_first{k}") == F.col(f"y_first{k}"), k).otherwise(alike)
    raised = lambda b: b + 0.1 * alike * (1 - b)
    lengths = (2 + F.least(n, m) / F.greatest(n, m, F.lit(1))) / 3
    both = sum((F.bit_count(F.col(f"x_{k}").bitwiseAND(F.col(f"y_{k}"))) for k in range(WORDS)), F.lit(0))
    c = F.least(both + F.least("spare_x", "spare_y"), n, m)
    common = (c / F.greatest(n, F.lit(1)) + c / F.greatest(m, F.lit(1)) + 1) / 3
    hopeful = pairs.where(raised(lengths) >= delta - 1e-9).where(raised(common) >= delta - 1e-9)
    scored = hopeful.select("x", "y", jaro_winkler_udf()("x", "y").alias("score")).where(F.round("score", 9) >= delta)
    best = Window.partitionBy("x").orderBy(F.round("score", 9).desc(), "y")
    return scored.withColumn("r", F.row_number().over(best)).where("r = 1").select(F.col("x").alias("mention"), F.col("y").alias("entity"), "score")


def jaro_winkler_match(pairs: DataFrame, delta: float = 0.9) -> DataFrame:
    """``mention, entity, score``: the best entity of each mention among ``pairs(x, y)`` with similarity delta or more.

    Pairs come from a block chosen by the caller. Characters are counted once per name.
    """
    return _best(pairs.select("x", "y").join(_counted(pairs, "x"), "x").join(_counted(pairs, "y"), "y"), delta)


def all_pairs_match(a: DataFrame, b: DataFrame, delta: float = 0.9) -> DataFrame:
    """Every pair of ``a(x)`` and ``b(y)``, those scored whose characters allow delta: the naive baseline.

    Names are counted before they meet, so a pair costs a few operations on longs.
    """
    return _best(_counted(a, "x").repartition(PARTS, "x").crossJoin(_counted(b, "y")), delta)
