"""The experiments' stars on the given tables, each told once for Spark and for DuckDB.

A ``Spec`` lists dimensions with attributes as (name, Spark SQL, DuckDB SQL); ``star`` builds the schema and ``joined_sql`` the
definition (the join) for the oracles.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from star_itemsets.schema import Attribute, Dimension, StarSchema
from star_itemsets.sources.staging import stage

Attr = tuple[str, str, str]


def both(name: str, expr: str | None = None) -> Attr:
    return (name, expr or name, expr or name)


#: Bins of numeric, time and JSON columns, for Spark and for DuckDB.
BINS: dict[str, Attr] = {
    n: (n, s, d)
    for n, s, d in (
        ("p_size_bin", "int((p_size - 1) div 10)", "((p_size - 1) // 10)::INT"),
        ("s_bal", "int(floor(s_acctbal / 2500))", "floor(s_acctbal / 2500)::INT"),
        ("c_bal", "int(floor(c_acctbal / 2500))", "floor(c_acctbal / 2500)::INT"),
        ("o_year", "year(o_orderdate)", "year(o_orderdate)::INT"),
        ("qty_bin", "int(floor(l_quantity / 10))", "floor(l_quantity / 10)::INT"),
        ("disc_pct", "int(floor(l_discount * 100 + 0.5))", "floor(l_discount * 100 + 0.5)::INT"),
        ("hour_bin", "hour(ts) div 6", "(hour(ts) // 6)::INT"),
        ("dow", "dayofweek(ts) - 1", "dayofweek(ts)::INT"),
        ("value_bin", "int(floor(value / 50))", "floor(value / 50)::INT"),
        ("k_bin", "int(get_json_object(props, '$.k')) div 25", "(json_extract(props, '$.k')::INT // 25)"),
        ("long_doc", "int(n_chars >= 1000)", "(n_chars >= 1000)::INT"),
    )
}


@dataclass(frozen=True)
class Dim:
    name: str
    table: str  # SQL of its rows, the same in both dialects; tables in braces
    tid: str
    link: str
    attrs: tuple[Attr, ...]


@dataclass(frozen=True)
class Spec:
    fact: str
    dims: tuple[Dim, ...]
    fact_attrs: tuple[Attr, ...] = field(default=())
    fact_duck: str | None = None

    def star(self, spark: SparkSession, sf_dir: str) -> StarSchema:
        rows = lambda sql: spark_sql(spark, sf_dir, sql)
        dims = [Dimension(d.name, rows(d.table), d.tid, [Attribute(n, s) for n, s, _ in d.attrs]) for d in self.dims]
        fact = stage(rows(self.fact), "fact") if " JOIN " in self.fact else rows(self.fact)  # read several times, joined once
        return StarSchema(fact, {d.name: d.link for d in self.dims}, dims, [Attribute(n, s) for n, s, _ in self.fact_attrs])

    @property
    def names(self) -> list[str]:
        return [a[0] for d in self.dims for a in d.attrs] + [a[0] for a in self.fact_attrs]

    def joined_sql(self) -> str:
        columns = [f"{d.name}_.{n} AS {n}" for d in self.dims for n, _, _ in d.attrs] + [f"fact_.{n} AS {n}" for n, _, _ in self.fact_attrs]
        fact = f"(SELECT *, {', '.join(f'{s} AS {n}' for n, _, s in self.fact_attrs) or '1 AS one_'} FROM ({duck_sql(self.fact_duck or self.fact)}))"
        joins = " ".join(f"JOIN (SELECT {d.tid} AS tid_{', ' if d.attrs else ''}{', '.join(f'{s} AS {n}' for n, _, s in d.attrs)} FROM ({duck_sql(d.table)})) {d.name}_ ON fact_.{d.link} = {d.name}_.tid_" for d in self.dims)
        return f"SELECT {', '.join(columns)} FROM {fact} fact_ {joins}"

    def minsup(self, star: StarSchema, per_mille: int) -> int:
        return max(2, star.fact.count() * per_mille // 1000)

    def minsup_sql(self, per_mille: int) -> str:
        return f"(SELECT greatest(2, count(*) * {per_mille} // 1000) FROM ({duck_sql(self.fact_duck or self.fact)}))"

    def levels_sql(self, per_mille: int, most: int) -> str:
        """(itemset, k, support) of the frequent itemsets of up to ``most`` items over the join, level by level; for many attributes."""
        rows = f"SELECT row_number() OVER () AS r, * FROM ({self.joined_sql()})"
        items = " UNION ALL ".join(f"SELECT r, {i} AS a, '{n}=' || {n} AS t FROM rows_ WHERE {n} IS NOT NULL" for i, n in enumerate(self.names))
        least = f"least AS MATERIALIZED (SELECT {self.minsup_sql(per_mille)} AS least)"
        parts = [f"rows_ AS MATERIALIZED ({rows})", least, f"v AS ({items})"]
        parts.append("f1 AS MATERIALIZED (SELECT row_number() OVER () AS s, t AS itemset, n AS support FROM (SELECT t, count(*) AS n FROM v GROUP BY t HAVING count(*) >= (SELECT least FROM least)))")
        parts.append("m1 AS MATERIALIZED (SELECT r, a, s FROM v JOIN f1 ON t = itemset)")
        for k in range(2, most + 1):
            met = f"m{k - 1} x JOIN m1 y ON y.r = x.r AND y.a > x.a"
            found = f"SELECT x.s AS p, y.s AS i, count(*) AS support FROM {met} GROUP BY x.s, y.s HAVING count(*) >= (SELECT least FROM least)"
            parts.append(f"f{k} AS MATERIALIZED (SELECT row_number() OVER () AS s, c.p, c.i, z.itemset || '&' || o.itemset AS itemset, c.support FROM ({found}) c JOIN f{k - 1} z ON z.s = c.p JOIN f1 o ON o.s = c.i)")
            parts.append(f"m{k} AS MATERIALIZED (SELECT x.r, y.a, f.s FROM {met} JOIN f{k} f ON f.p = x.s AND f.i = y.s)")
        return f"WITH {', '.join(parts)} " + " UNION ALL ".join(f"SELECT itemset, {k} AS k, support FROM f{k}" for k in range(1, most + 1))

    def cube_sql(self, per_mille: int, attrs: list[str] | None = None) -> str:
        """(itemset, k, support) of all frequent itemsets over some of the attributes, by an iceberg cube over the join."""
        names = attrs or self.names
        text = ", ".join(f"CASE WHEN grouping({n}) = 0 THEN '{n}=' || {n} END" for n in names)
        k = " + ".join(f"1 - grouping({n})" for n in names)
        known = " AND ".join(f"(grouping({n}) = 1 OR {n} IS NOT NULL)" for n in names)
        return f"SELECT concat_ws('&', {text}) AS itemset, ({k})::INT AS k, count(*) AS support FROM ({self.joined_sql()}) GROUP BY CUBE ({', '.join(names)}) HAVING {known} AND {k} > 0 AND count(*) >= {self.minsup_sql(per_mille)}"


def spark_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """SQL whose tables are in braces, over the Parquet tables of a folder."""
    import re

    names = sorted(set(re.findall(r"\{(\w+)\}", sql)))
    frames = {n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names}
    return spark.sql(sql, **frames)


def duck_sql(sql: str) -> str:
    return sql.replace("{", "").replace("}", "").replace(" div ", " // ")


_PLACE = "SELECT * FROM {%s} JOIN {nation} ON %s = n_nationkey JOIN {region} ON n_regionkey = r_regionkey"
SUPPLIER_ROWS, CUSTOMER_ROWS = _PLACE % ("supplier", "s_nationkey"), _PLACE % ("customer", "c_nationkey")

PART = Dim("part", "SELECT * FROM {part}", "p_partkey", "l_partkey", (both("p_brand"), both("p_type"), BINS["p_size_bin"]))
SUPPLIER = Dim("supplier", SUPPLIER_ROWS, "s_suppkey", "l_suppkey", (both("s_nation", "n_name"), both("s_region", "r_name"), BINS["s_bal"]))
ORDERS = Dim("orders", "SELECT * FROM {orders}", "o_orderkey", "l_orderkey", (both("o_orderstatus"), both("o_orderpriority"), BINS["o_year"]))
LINEITEM = "SELECT * FROM {lineitem}"


def with_attrs(d: Dim, *names: str) -> Dim:
    return replace(d, attrs=tuple(a for a in d.attrs if a[0] in names))


REAL = Spec(LINEITEM, (PART, SUPPLIER, ORDERS))
PART_SUPPLIER = Spec(LINEITEM, (PART, SUPPLIER))
FACT_ONLY = Spec(LINEITEM, (), (both("l_returnflag"), both("l_linestatus"), BINS["qty_bin"], BINS["disc_pct"]))
PART_NAMES = Spec(LINEITEM, (replace(PART, attrs=(both("word", "split(p_name, ' ')"), BINS["p_size_bin"])),))
FACT_ATTRS = Spec(
    LINEITEM,
    (with_attrs(PART, "p_type", "p_size_bin"), with_attrs(SUPPLIER, "s_region", "s_bal"), with_attrs(ORDERS, "o_orderstatus", "o_orderpriority")),
    (both("l_returnflag"), both("l_linestatus")),
)
SMALL = Spec(LINEITEM, (with_attrs(PART, "p_type"), with_attrs(ORDERS, "o_orderstatus", "o_orderpriority")), (both("l_returnflag"), both("l_linestatus")))
_ORDERED = "SELECT l_partkey, l_suppkey, l_orderkey, o_custkey, l_returnflag FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey"
CUSTOMER = Dim("customer", CUSTOMER_ROWS, "c_custkey", "o_custkey", (both("c_mktsegment"), both("c_region", "r_name")))
#: The snowflake as its definition sees it: every base dimension joined to the outer fact.
SNOWFLAKE = Spec(_ORDERED, (with_attrs(PART, "p_type"), with_attrs(SUPPLIER, "s_region"), with_attrs(ORDERS, "o_orderstatus", "o_orderpriority"), CUSTOMER), (both("l_returnflag"),))
MANY = Spec(
    _ORDERED,
    (
        with_attrs(PART, "p_type"), with_attrs(SUPPLIER, "s_region"), replace(with_attrs(ORDERS, "o_orderstatus"), name="status"), replace(with_attrs(ORDERS, "o_orderpriority"), name="priority"),
        replace(with_attrs(CUSTOMER, "c_mktsegment"), name="segment"), replace(with_attrs(CUSTOMER, "c_region"), name="place"),
    ),
    (both("l_returnflag"),),
)
EVENTS = Spec(
    "SELECT * FROM {events}",
    (replace(CUSTOMER, link="user_id"),),
    (both("event_type"), BINS["hour_bin"], BINS["dow"], BINS["value_bin"], BINS["k_bin"]),
)
LABELS = Spec("SELECT * FROM {labels}", (Dim("documents", "SELECT doc_id AS d_id, lang, source, n_chars FROM {documents}", "d_id", "doc_id", (both("lang"), both("source"), BINS["long_doc"])),), (both("quality"), both("toxic")))


def snowflake_star(spark: SparkSession, sf_dir: str) -> StarSchema:
    """lineitem with part, supplier and orders, where orders is a fact table of its own with customer below."""
    rows = lambda sql: spark_sql(spark, sf_dir, sql)
    pick = lambda d: [Attribute(n, s) for n, s, _ in d.attrs]
    part, supplier, orders, customer = SNOWFLAKE.dims
    inner = StarSchema(rows("SELECT * FROM {orders}"), {"customer": "o_custkey"}, [Dimension("customer", rows(CUSTOMER_ROWS), "c_custkey", pick(customer))])
    dims = [Dimension("part", rows(part.table), "p_partkey", pick(part)), Dimension("supplier", rows(supplier.table), "s_suppkey", pick(supplier)), Dimension("orders", rows(orders.table), "o_orderkey", pick(orders), inner)]
    return StarSchema(rows(LINEITEM), {"part": "l_partkey", "supplier": "l_suppkey", "orders": "l_orderkey"}, dims, [Attribute("l_returnflag")])


# --- planted stars


def planted_attrs(side: str, key: str, m: int = 3) -> tuple[Attr, ...]:
    """``m`` attributes of domain 10: the first ones follow the key's group in 7 of 10 groups, the rest don't."""
    shift, out = {"a": 0, "b": 2, "c": 4}[side], []
    pattern = 2 if m <= 5 else 4
    for j in range(1, m + 1):
        g = f"({key} % 10)"
        if j <= pattern:
            e = f"CASE WHEN {g} < 7 THEN ({g} * {2 * j + 1 + shift} + {j}) % 10 ELSE (({key} div 10) * {2 * j + 3} + {j} + {g}) % 10 END"
        else:
            e = f"(({key} div {j + 2}) * {2 * j + 5} + {j}) % 10"
        out.append((f"{side}{j}", f"int({e})", f"({duck_sql(e)})::INT"))
    return tuple(out)


def _aligned(u: str, v: str) -> str:
    """A key moved to the group of another."""
    return f"({u} - {u} % 10 + {v} % 10)"


def planted_fact(mode: str, noise: int = 10, b_r: int = 100, slices: int = 6) -> str:
    """Rows (pk, sk, ck). ``pair`` ties suppliers to parts, ``all`` customers too, ``mixture`` by bands of a hash."""
    base = f"SELECT l_partkey AS p, l_suppkey AS s, o_custkey AS c, (31 * l_orderkey + 17 * l_linenumber + 7 * l_partkey) % 100 AS h FROM {{lineitem}} JOIN {{orders}} ON l_orderkey = o_orderkey WHERE l_orderkey % 6 < {slices}"
    if mode == "mixture":
        p = f"CASE WHEN h < 10 THEN {_aligned('p', '(h % 3)')} WHEN h BETWEEN 45 AND 59 THEN {_aligned('p', 'c')} ELSE p END"
        s = f"CASE WHEN h BETWEEN 10 AND 19 THEN {_aligned('s', '(h % 3)')} WHEN h BETWEEN 30 AND 44 OR h BETWEEN 75 AND 84 THEN {_aligned('s', 'p')} ELSE s END"
        c = f"CASE WHEN h BETWEEN 20 AND 29 THEN {_aligned('c', '(h % 3)')} WHEN h BETWEEN 60 AND 74 THEN {_aligned('c', 's')} WHEN h BETWEEN 75 AND 84 THEN {_aligned('c', 'p')} ELSE c END"
    else:
        p, s = "p", f"CASE WHEN h < {noise} THEN s ELSE {_aligned('s', 'p')} END"
        c = f"CASE WHEN h < {noise} THEN c ELSE {f'c % {b_r}' if mode == 'pair' else _aligned('c', 'p')} END"
    return f"SELECT {p} AS pk, {s} AS sk, {c} AS ck FROM ({base}) base"


def planted(mode: str, m: int = 3, **parameters: int) -> Spec:
    dims = (
        Dim("part", "SELECT p_partkey FROM {part}", "p_partkey", "pk", planted_attrs("a", "p_partkey", m)),
        Dim("supplier", "SELECT s_suppkey FROM {supplier}", "s_suppkey", "sk", planted_attrs("b", "s_suppkey", m)),
        Dim("customer", "SELECT c_custkey FROM {customer}", "c_custkey", "ck", planted_attrs("c", "c_custkey", m)),
    )
    return Spec(planted_fact(mode, **parameters), dims)


# --- generated stars of any size


def generate_dimension(spark: SparkSession, n: int, m: int, d: int, s: int, t: int, seed: int = 0) -> DataFrame:
    """(tid, v1..vm): ``n`` rows over domains of ``d`` values; groups of up to ``t`` rows share a pattern of up to ``s`` values.

    Values come from hashes of (seed, row, attribute), so any partitioning gives the same rows.
    """
    value = lambda j, of: F.pmod(F.xxhash64(F.lit(seed), F.lit(j), of), F.lit(d)).cast("int")
    group = F.floor(F.col("id") / t)
    size = F.pmod(F.xxhash64(F.lit(seed), F.lit("size"), group), F.lit(s)) + 1
    return spark.range(n).select(F.col("id").alias("tid"), *[F.when(F.lit(j) <= size, value(j, group)).otherwise(value(-j, F.col("id"))).alias(f"v{j}") for j in range(1, m + 1)])


#: Shares in a hundred of the mixture of three dimensions, by the dimensions that a pattern ties; the rest is noise.
MIXTURE = (((0,), 10), ((1,), 10), ((2,), 10), ((0, 1), 15), ((1, 2), 15), ((0, 2), 15), ((0, 1, 2), 10))


def _tied(mode: str, dims: int, pattern: Column) -> list[Column]:
    """For each dimension whether a pattern ties it."""
    if mode == "mixture":
        band, at = F.lit(None), 0
        for tied, share in MIXTURE:
            band = F.when((pattern % 85 >= at) & (pattern % 85 < at + share), F.array(*[F.lit(d in tied) for d in range(3)])).otherwise(band)
            at += share
        return [F.get(band, d) for d in range(dims)]
    return [F.lit(d < (2 if mode == "pair" else dims)) for d in range(dims)]


def generate_fact(spark: SparkSession, sizes: list[int], t: int, sup: int, patterns: int, noise: int, mode: str = "pair", b_r: int = 100, seed: int = 0) -> DataFrame:
    """(pattern, tid_1..): for each of ``patterns`` a group of tids of one dimension meets a group of the next ``sup`` times;
    ``noise`` rows (pattern null) pick every tid at random. ``pair`` ties the first two dimensions, the others are among
    ``b_r`` tids; ``all`` ties all; ``mixture`` ties one, two or three dimensions in the shares of MIXTURE, the others are random."""
    if mode == "mixture" and len(sizes) != 3:
        raise ValueError("a mixture has three dimensions")
    rows = spark.range(patterns * sup + noise)
    rows = rows.withColumn("pattern", F.when(F.col("id") < patterns * sup, F.floor(F.col("id") / sup)))
    pick = lambda i, of, n: F.pmod(F.xxhash64(F.lit(seed), F.lit(i), of), F.lit(n))
    tids = []
    for i, (n, tied) in enumerate(zip(sizes, _tied(mode, len(sizes), F.col("pattern")), strict=True)):
        inside = _group(i, n, t, seed, F.col("pattern")) * t + pick(i + 100, F.col("id"), t)
        loose = pick(i + 200, F.col("id"), n if mode == "mixture" else min(b_r, n))
        tids.append(F.when(F.col("pattern").isNull(), pick(i + 300, F.col("id"), n)).when(tied, inside % n).otherwise(loose).alias(f"tid_{i + 1}"))
    return rows.select("pattern", *tids)


def _group(i: int, n: int, t: int, seed: int, pattern: Column) -> Column:
    return F.pmod(F.xxhash64(F.lit(seed), F.lit(i), pattern), F.lit(max(n // t, 1)))


def planted_truth(spark: SparkSession, dimensions: list[DataFrame], sizes: list[int], s: int, t: int, patterns: int, dimension_seeds: list[int], mode: str = "pair", seed: int = 0) -> DataFrame:
    """(pattern, items): the values, as (dimension, attribute, value), that all rows of a pattern of ``generate_fact`` have over dimensions
    made by ``generate_dimension`` with the same ``s`` and ``t``."""
    base = spark.range(patterns).withColumnRenamed("id", "pattern")
    out = None
    for i, (rows, n, tied, dim_seed) in enumerate(zip(dimensions, sizes, _tied(mode, len(sizes), F.col("pattern")), dimension_seeds, strict=True)):
        group = F.floor(F.col("tid") / t)
        size = F.pmod(F.xxhash64(F.lit(dim_seed), F.lit("size"), group), F.lit(s)) + 1
        names = [c for c in rows.columns if c != "tid"]
        held = F.array(*[F.struct(F.lit(i).alias("dimension"), F.lit(c).alias("attribute"), F.col(c).cast("string").alias("value")) for c in names])
        shared = rows.where(F.col("tid") % t == 0).select(group.alias("g"), F.slice(held, 1, F.least(size, F.lit(len(names))).cast("int")).alias("items"))
        told = base.where(tied).withColumn("g", _group(i, n, t, seed, F.col("pattern"))).join(shared, "g").select("pattern", F.explode("items").alias("item"))
        out = told if out is None else out.unionByName(told)
    return out.groupBy("pattern").agg(F.sort_array(F.collect_list("item")).alias("items"))
