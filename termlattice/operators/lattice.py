"""The lattice over k chosen terms: counts in closed form, cells, bit masks, combination expressions."""

from __future__ import annotations

from math import comb

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def size(k: int | Column, printed: bool = False) -> int | Column:
    """Non-empty cells; printed: the figure 2 ** (k - 1) instead. Of a number or of a column."""
    if isinstance(k, Column):
        power = F.call_function("shiftleft", F.lit(1).cast("long"), (k - 1 if printed else k).cast("int"))
        return power if printed else power - 1
    return 2 ** (k - 1) if printed else 2**k - 1


def width(k: int | Column, level: int | Column) -> int | Column:
    if isinstance(k, Column):
        return F.when((level > 0) & (level <= k), n_choose(k, level)).otherwise(0).cast("long")
    return comb(k, level) if 0 < level <= k else 0


def guard(k: int, level: int, documents: int = 1, most: float = 1e12) -> None:
    """Refuses work that no cluster ends: width times documents beyond most."""
    if width(k, level) * documents > most:
        raise ValueError(f"{width(k, level)} cells at level {level} over {documents} documents exceed {most:g}; use fewer keywords")


def cells(kw: DataFrame, levels: list[int]) -> DataFrame:
    """(combo, level) for every combination of the keywords (column term) of the given sizes; terms ascend in a combo."""
    listed = kw.agg(F.sort_array(F.collect_set("term")).alias("t"))  # k terms
    out = None
    for level in levels:
        part = listed.select(F.explode(combos(F.col("t"), level)).alias("combo")).withColumn("level", F.lit(level))
        out = part if out is None else out.unionByName(part)
    return out


def combos(items: Column, level: int) -> Column:
    """All sub-arrays of that size, in the order of the items."""
    if level == 1:
        return F.transform(items, lambda x: F.array(x))

    def lead(x: Column, i: Column) -> Column:
        rest = F.slice(items, i + 2, F.size(items))
        return F.transform(combos(rest, level - 1), lambda c: F.concat(F.array(x), c))

    return F.flatten(F.transform(items, lead))


def mask_to_combo(mask: Column, ordered: Column) -> Column:
    """Terms of the array at the places of the mask's bits."""
    return F.filter(ordered, lambda _, i: F.expr("0") + mask.bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), i)) != 0)


def combo_to_mask(combo: Column, ordered: Column) -> Column:
    bit = lambda t: F.call_function("shiftleft", F.lit(1).cast("long"), (F.array_position(ordered, t) - 1).cast("int"))
    return F.aggregate(combo, F.lit(0).cast("long"), lambda acc, t: acc.bitwiseOR(bit(t)))


def n_choose(n: Column, k: Column) -> Column:
    """Binomial coefficient as a column; exact while it fits a long."""
    step = lambda acc, i: (acc * (n - i + 1) / i).cast("decimal(38,6)")
    counted = F.aggregate(F.sequence(F.lit(1), F.greatest(k, F.lit(1))), F.lit(1).cast("decimal(38,6)"), step)
    return F.when((k < 0) | (k > n), 0).when(k == 0, 1).otherwise(F.round(counted)).cast("long")
