"""Itemsets as ascending arrays of item numbers."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MAX_SUBSET_ITEMS = 20


def prefix(itemset: Column) -> Column:
    """All but the last item."""
    return F.slice(itemset, 1, F.size(itemset) - 1)


def last(itemset: Column) -> Column:
    return F.element_at(itemset, -1)


def is_subset(small: Column, large: Column) -> Column:
    return F.size(F.array_except(small, large)) == 0


def subsets(items: Column, most: int | None = None) -> Column:
    """All non-empty subsets of an array, or those of at most ``most`` items, which alone are then made.

    Without ``most`` an array of more than MAX_SUBSET_ITEMS items is an error.
    """
    if most is None:
        small = F.when(F.size(items) <= MAX_SUBSET_ITEMS, items).otherwise(F.raise_error(F.lit(f"more than {MAX_SUBSET_ITEMS} items")).cast("array<int>"))
        masks = F.sequence(F.lit(1).cast("long"), F.pow(F.lit(2.0), F.size(small)).cast("long") - 1)
        masks = F.when(F.size(items) > 0, masks).otherwise(F.array().cast("array<bigint>"))
        return F.transform(masks, lambda m: F.filter(items, lambda _, i: F.getbit(m, i) == 1))
    none = F.array().cast("array<array<int>>")

    def with_item(made: Column, item: Column) -> Column:
        longer = F.transform(F.filter(made, lambda s: F.size(s) < most), lambda s: F.concat(s, F.array(item)))
        return F.concat(made, longer, F.array(F.array(item)))

    return F.aggregate(items, none, with_item) if most > 0 else none


def drop_one(itemset: Column) -> Column:
    """The subsets with one item less."""
    return F.transform(itemset, lambda x: F.array_remove(itemset, x))
