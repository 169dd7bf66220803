"""Rows as sets of items, and the dictionary of frequent items.

An item is a value of an attribute, told as (attribute position, value as text). Its number follows the order of
attributes in the star and then of values, so that itemsets of two bound dimensions are simply concatenated.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from star_itemsets.schema import Attribute

MAX_DRIVER_ITEMS, LITERAL_ITEMS = 200_000, 1000


def _told_by(attribute: int):
    return lambda v: F.struct(F.lit(attribute).alias("a"), v.cast("string").alias("v"))


def raw_items(frame: DataFrame, attributes: list[Attribute], first: int) -> Column:
    """The row's items as ARRAY<STRUCT<a, v>>; null gives no item, an array gives its distinct elements."""
    parts, single = [], []
    kinds = frame.select(*[F.expr(a.sql).alias(f"x{i}") for i, a in enumerate(attributes)]).schema
    for i, a in enumerate(attributes):
        x = F.expr(a.sql)
        if not isinstance(kinds[i].dataType, T.ArrayType):
            single.append(F.when(x.isNotNull(), _told_by(first + i)(x)))
            continue
        parts += [F.array_compact(F.array(*single))] if single else []
        parts.append(F.transform(F.array_compact(F.coalesce(F.array_distinct(x), F.array())), _told_by(first + i)))
        single = []
    parts += [F.array_compact(F.array(*single))] if single else []
    return F.concat(*parts) if parts else F.array().cast("array<struct<a:int,v:string>>")


def item_dictionary(frame: DataFrame, attributes: list[Attribute], weight: Column | None = None) -> DataFrame:
    """(attr, value, support): domains of the attributes with weighted counts of rows, in one scan."""
    names = F.array(*[F.lit(a.name) for a in attributes])
    rows = frame.select(F.explode(raw_items(frame, attributes, 0)).alias("i"), (weight if weight is not None else F.lit(1)).alias("w"))
    return rows.groupBy(F.element_at(names, F.col("i.a") + 1).alias("attr"), F.col("i.v").alias("value")).agg(F.sum("w").cast("long").alias("support"))


@dataclass(frozen=True)
class Dictionary:
    """Frequent items in order; item numbers are places in it. ``owners``: for each the place of its dimension; ``places``: that of its
    attribute in the star."""

    attrs: list[str]
    values: list[str]
    owners: list[int]
    places: list[int]

    def __len__(self) -> int:
        return len(self.values)

    @property
    def labels(self) -> list[str]:
        return [f"{a}={v}" for a, v in zip(self.attrs, self.values, strict=True)]

    def text(self, itemset: Column) -> Column:
        """Canonical text of an itemset: ``attr=value`` joined by ``&``."""
        if not len(self):
            return F.lit("")
        labels = F.from_json(F.lit(_json(self.labels)), "array<string>")
        return F.concat_ws("&", F.transform(itemset, lambda i: F.get(labels, i)))

    def first_of(self, owner: int) -> int:
        """The first item number of a dimension (where it would be, if it has none)."""
        return sum(o < owner for o in self.owners)

    def first_of_attribute(self, place: int) -> int:
        return sum(p < place for p in self.places)

    def split(self, itemset: Column, owners: list[int]) -> list[Column]:
        """How many items each of the dimensions gives to an itemset."""
        within = lambda lo, hi: lambda i: (i >= lo) & (i < hi)
        return [F.size(F.filter(itemset, within(self.first_of(o), self.first_of(o + 1)))) for o in owners]


def _json(x: object) -> str:
    import json

    return json.dumps(x)


def frequent_dictionary(weighted: list[DataFrame], attributes: list[list[Attribute]], minsup: int) -> Dictionary:
    """From one frame (items, weight) a dimension: the items that reach ``minsup``.

    At most |fact| / minsup values of an attribute are frequent, whatever its domain; the driver takes
    MAX_DRIVER_ITEMS items or refuses.
    """
    union = None
    for d, frame in enumerate(weighted):
        rows = frame.select(F.lit(d).alias("d"), F.explode("items").alias("i"), "weight")
        union = rows if union is None else union.unionByName(rows)
    counts = union.groupBy("d", "i").agg(F.sum("weight").alias("sup")).where(F.col("sup") >= minsup)
    rows = counts.select("d", "i.a", "i.v").orderBy("d", "a", "v").limit(MAX_DRIVER_ITEMS + 1).collect()
    if len(rows) > MAX_DRIVER_ITEMS:
        raise ValueError(f"more than {MAX_DRIVER_ITEMS} frequent items; raise minsup")
    names = [a.name for group in attributes for a in group]
    return Dictionary([names[r["a"]] for r in rows], [r["v"] for r in rows], [r["d"] for r in rows], [r["a"] for r in rows])


def numbered(items: Column, dictionary: Dictionary) -> Column:
    """Raw items as an ascending array of the numbers of frequent ones, by a literal in the plan; for up to LITERAL_ITEMS items."""
    if not len(dictionary):
        return F.array().cast("array<int>")
    by_attr: list[dict[str, int]] = [{} for _ in range(max(dictionary.places) + 1)]
    for i, (a, v) in enumerate(zip(dictionary.places, dictionary.values, strict=True)):
        by_attr[a][v] = i
    table = F.from_json(F.lit(_json(by_attr)), "array<map<string,int>>")
    return F.array_sort(F.array_compact(F.transform(items, lambda i: F.try_element_at(F.get(table, i["a"]), i["v"]))))


def words(numbers: Column, first: int, n: int) -> list[Column]:
    """Item numbers from ``first`` on, ``n`` of them, as the bits of longs; an item is in one place, so that keys with the same items are alike."""
    bit = lambda at: lambda x: F.when((x >= at) & (x < at + 64), F.call_function("shiftleft", F.lit(1).cast("long"), x - at)).otherwise(F.lit(0).cast("long"))
    return [F.aggregate(F.transform(numbers, bit(at)), F.lit(0).cast("long"), lambda s, x: s.bitwiseOR(x)) for at in range(first, first + n, 64)]


def numbered_rows(rows: DataFrame, key: str, dictionary: Dictionary) -> DataFrame:
    """(key, numbers) from rows (key, items) with one row a key: frequent items by their numbers, ascending. A large dictionary is joined."""
    if len(dictionary) <= LITERAL_ITEMS:
        return rows.select(key, numbered(F.col("items"), dictionary).alias("numbers"))
    known = rows.sparkSession.createDataFrame(list(zip(dictionary.places, dictionary.values, range(len(dictionary)), strict=True)), "a int, v string, number int")
    told = rows.select(key, F.explode_outer("items").alias("i")).select(key, F.col("i.a").alias("a"), F.col("i.v").alias("v"))
    return told.join(F.broadcast(known), ["a", "v"], "left").groupBy(key).agg(F.array_sort(F.collect_list("number")).alias("numbers"))  # at most MAX_DRIVER_ITEMS rows
