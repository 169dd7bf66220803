"""Tid-lists: which transactions hold something, and how often each occurs in the fact table.

As a column a list is MAP<tid, count>, as a relation rows (owner, tid, cnt). A union adds counts, an intersection takes
the smaller count, a total adds up. Caution: intersecting two lists that reached another dimension through
different itemsets by minimum gives only an upper bound; see ``operators.binding``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def tl_union(a: Column, b: Column) -> Column:
    return F.map_zip_with(a, b, lambda _, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))


def tl_intersect(a: Column, b: Column) -> Column:
    return F.map_filter(F.map_zip_with(a, b, lambda _, x, y: F.when(x.isNotNull() & y.isNotNull(), F.least(x, y))), lambda _, n: n.isNotNull())


def tl_total(a: Column) -> Column:
    return F.aggregate(F.map_values(a), F.lit(0).cast("bigint"), lambda s, n: s + n)


def tl_collect(tid: str = "tid", cnt: str = "cnt") -> Column:
    """Aggregate: rows of distinct tids as one list."""
    return F.map_from_entries(F.sort_array(F.collect_list(F.struct(F.col(tid).alias("key"), F.col(cnt).alias("value")))))


def union_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("tid", "cnt").unionByName(b.select("tid", "cnt")).groupBy("tid").agg(F.sum("cnt").alias("cnt"))


def intersect_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.join(b.withColumnRenamed("cnt", "cnt_b"), "tid").select("tid", F.least("cnt", "cnt_b").alias("cnt"))


def total_rows(a: DataFrame) -> DataFrame:
    return a.agg(F.coalesce(F.sum("cnt"), F.lit(0)).cast("long").alias("total"))


_MAP = "MAP<BIGINT, BIGINT>"
_SQL_FUNCTIONS = {
    "tl_union": (f"a {_MAP}, b {_MAP}", _MAP, "map_zip_with(a, b, (k, x, y) -> coalesce(x, 0L) + coalesce(y, 0L))"),
    "tl_intersect": (f"a {_MAP}, b {_MAP}", _MAP, "map_filter(map_zip_with(a, b, (k, x, y) -> if(x is null or y is null, null, least(x, y))), (k, n) -> n is not null)"),
    "tl_total": (f"a {_MAP}", "BIGINT", "aggregate(map_values(a), 0L, (s, n) -> s + n)"),
    "itemset_subsets": ("s ARRAY<INT>", "ARRAY<ARRAY<INT>>", "transform(sequence(1L, shiftleft(1L, size(s)) - 1), m -> filter(s, (x, i) -> getbit(m, i) = 1))"),
}


def register_functions(spark: SparkSession) -> None:
    """The functions above as SQL functions of the session."""
    for name, (arguments, kind, body) in _SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
