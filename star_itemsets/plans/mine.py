"""Mining a star: condense, mine each dimension, bind one after another.

Two scans of the fact read its keys: one counts them all, by grouping sets, for the items' supports; one condenses the fact after keys
are replaced by what matters of them. In ``class`` mode that is the set of frequent items a key holds: keys with the same
frequent items are interchangeable, so the condensed fact is bounded by combinations of frequent items, whatever the size
of the dimensions. ``tid`` mode keeps the keys. A condensed fact of up to DEPTH_ROWS rows is mined inside tasks, depth first over all
dimensions; a larger one depth first too, by slices of its rows, or by distributed bindings if it has many items. Where classes are so many that
condensing would hardly merge rows, it is left out: slices are made of the fact's own rows, all of them.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import cached_property
from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

from star_itemsets.operators.binding import bind, binding_order
from star_itemsets.operators.depth_first import mine_depth_first
from star_itemsets.operators.fact import keyed_fact, reduced_fact
from star_itemsets.operators.items import LITERAL_ITEMS, Dictionary, frequent_dictionary, numbered, numbered_rows, raw_items, words
from star_itemsets.operators.local import CUBE_ITEMS, mine_local
from star_itemsets.operators.slices import mine_in_slices
from star_itemsets.plans.measures import RunCost
from star_itemsets.schema import Attribute, Dimension, StarSchema
from star_itemsets.sources.staging import stage

FACT, FACT_ITEMS = "fact", "fact_items"
DEPTH_ROWS = 1_000_000
SCATTER = 4  # combinations of classes for each row of the fact, above which it isn't condensed
BROADCAST_BYTES = 64 << 20


@dataclass
class Arm:
    """A dimension in binding terms: its name, attributes, and rows (link, raw items); the fact attributes have none.

    ``parts``: numbers of attributes of the dimensions it is derived from, several for an arm of a snowflake.
    """

    name: str
    attributes: list[Attribute]
    rows: DataFrame | None
    link: str
    first: int
    parts: list[int]
    narrow: bool


@dataclass
class Prepared:
    dictionary: Dictionary
    condensed: Callable[[], tuple[DataFrame, list[DataFrame]]]
    keys: DataFrame | None  # (key_0, key_1, ..., cnt), staged, in ``tid`` mode
    rows: Callable[[], DataFrame]  # (items, cnt) of the condensed fact
    names: list[str]
    order: list[int]  # of binding
    arms: list[Arm]
    alike: list[int]  # for each item a number shared with the other values of its single-valued attribute
    looked: DataFrame  # how often each key occurs, and its items, staged
    whole: bool  # no fact row points nowhere
    words: DataFrame | None = None  # the fact's rows, items as bits of longs by dimension, where condensing would hardly merge rows

    @cached_property
    def _condensed(self) -> tuple[DataFrame, list[DataFrame]]:
        return self.condensed()

    @property
    def compact(self) -> DataFrame:
        """(k0, k1, ..., cnt), in the order of ``names``."""
        return self._condensed[0]

    @property
    def classes(self) -> list[DataFrame]:
        """(key, items, weight) by dimension."""
        return self._condensed[1]

    def span(self, arm: int) -> tuple[int, int]:
        """The dimension's item numbers: from, below."""
        return self.dictionary.first_of(arm), self.dictionary.first_of(arm + 1)


@dataclass
class MiningResult:
    sets: DataFrame  # itemset, support
    dictionary: Dictionary
    names: list[str]
    trace: list[dict] = field(default_factory=list)
    prepared: Prepared | None = None
    cost: RunCost = field(default_factory=RunCost)  # wall seconds of ``prepare``, ``local`` and ``global`` mining

    def itemsets(self) -> DataFrame:
        """(itemset, k, support) with canonical text."""
        return self.sets.select(self.dictionary.text(F.col("itemset")).alias("itemset"), F.size("itemset").alias("k"), "support")

    def store(self) -> DataFrame:
        """(itemset, k, split, support): ``split`` tells how many items each dimension gives."""
        counts = self.dictionary.split(F.col("itemset"), list(range(len(self.names))))
        split = F.create_map(*[x for n, c in zip(self.names, counts, strict=True) for x in (F.lit(n), c)])
        return self.sets.select(self.dictionary.text(F.col("itemset")).alias("itemset"), F.size("itemset").alias("k"), split.alias("split"), "support")

    def family(self, size: int | None = None, split: dict[str, int] | None = None) -> DataFrame:
        """The sets of a size, or of given numbers of items by dimension (others give none unless told)."""
        out = self.store()
        if size is not None:
            out = out.where(F.col("k") == size)
        for name, n in (split or {}).items():
            out = out.where(F.col("split")[name] == n)
        return out


def flattened(star: StarSchema) -> StarSchema:
    """A snowflake as a star of its base dimensions; for the join, and as the other way to mine one.

    Leaves first: the inner fact's keys are resolved by key-only joins, so that supports inside it are weighted by the
    outer fact; no attribute is joined to a fact.
    """
    fact, links, dims = star.fact, dict(star.links), []
    for d in star.dimensions:
        if d.inner is None:
            dims.append(d)
            continue
        inner = flattened(d.inner)
        keys = inner.fact.select(F.col(d.tid).alias(f"__{d.name}"), *[F.expr(inner.links[x.name]).alias(f"__{x.name}") for x in inner.dimensions])
        fact = fact.join(keys, F.expr(star.links[d.name]) == F.col(f"__{d.name}"))
        own = replace(d, inner=None, frame=inner.fact, attributes=d.attributes)
        tail = Dimension(f"{d.name} fact", inner.fact, d.tid, inner.fact_attributes)
        links.pop(d.name)
        links |= {x.name: f"__{d.name}" for x in (own, tail) if x.attributes} | {x.name: f"__{x.name}" for x in inner.dimensions}
        dims += [own] * bool(own.attributes) + inner.dimensions + [tail] * bool(tail.attributes)
    return StarSchema(fact, links, dims, star.fact_attributes, star.dangling)


def _rows(d: Dimension, link: str, first: int) -> tuple[DataFrame, list[int]]:
    """(link, items) of a dimension, and the numbers of attributes of the dimensions that it is derived from.

    An arm of a snowflake is the inner fact with its keys replaced by the items they stand for, as one derived dimension.
    """
    if d.inner is None:
        return d.frame.select(F.col(d.tid).alias(link), raw_items(d.frame, d.attributes, first).alias("items")), [len(d.attributes)]
    inner, at, parts = d.inner, first + len(d.attributes), [len(d.attributes)]
    last = at + len(inner.all_attributes) - len(inner.fact_attributes)
    own = [raw_items(inner.fact, d.attributes, first).alias("own"), raw_items(inner.fact, inner.fact_attributes, last).alias("tail")]
    keys = [f"{link}_{i}" for i in range(len(inner.dimensions))]
    out = inner.fact.select(F.col(d.tid).alias(link), *own, *[F.expr(inner.links[x.name]).alias(k) for x, k in zip(inner.dimensions, keys, strict=True)])
    for x, k in zip(inner.dimensions, keys, strict=True):
        rows, made = _rows(x, k, at)
        out = out.join(rows.withColumnRenamed("items", f"items_{k}"), k)
        at, parts = at + sum(made), parts + made
    items = F.concat("own", *[f"items_{k}" for k in keys], "tail")
    return out.select(link, items.alias("items")), [n for n in [*parts, len(inner.fact_attributes)] if n]


def arms_of(star: StarSchema) -> list[Arm]:
    """The dimensions of a star or snowflake in declared order, the fact attributes last."""
    out: list[Arm] = []
    first = 0
    for i, d in enumerate(star.dimensions):
        rows, parts = _rows(d, f"key_{i}", first)
        attributes = d.attributes + (d.inner.all_attributes if d.inner else [])
        out.append(Arm(d.name, attributes, rows, f"key_{i}", first, parts, d.inner is None and len(attributes) <= CUBE_ITEMS and not any(_multi_valued(d))))
        first += len(attributes)
    if star.fact_attributes:
        own = Dimension(FACT, star.fact, "", star.fact_attributes)
        out.append(Arm(FACT, star.fact_attributes, None, FACT_ITEMS, first, [len(star.fact_attributes)], len(star.fact_attributes) <= CUBE_ITEMS and not any(_multi_valued(own))))
    return out


def _multi_valued(d: Dimension) -> list[bool]:
    """For each attribute of a dimension, as declared, whether it is an array."""
    arrays = lambda frame, attributes: [isinstance(f.dataType, ArrayType) for f in frame.select(*[F.expr(a.sql).alias(f"x{i}") for i, a in enumerate(attributes)]).schema]
    out = arrays(d.frame, d.attributes)
    if d.inner:
        for x in d.inner.dimensions:
            out += _multi_valued(x)
        out += arrays(d.inner.fact, d.inner.fact_attributes)
    return out


def prepare(star: StarSchema, minsup: int, collapse: str = "class", order: str | list[str] = "given", snowflake: str = "leaves", known: Prepared | None = None) -> Prepared:
    """Dictionary, condensed fact and classes. Local supports come from the reduced fact, never from dimension rows.

    Keys are counted first and then looked up, so that only a fact with rows that point nowhere takes semi-joins of all its rows, and a
    further scan. ``known``: what was prepared in the other mode for the same star, ``minsup`` and ``snowflake``; its counts and dictionary hold.
    """
    star.validate()
    if snowflake == "flat":
        star = flattened(star)
    arms = arms_of(star)
    links = [a.link for a in arms]

    def keys_of(fact: DataFrame) -> DataFrame:
        tail = [raw_items(fact, [Attribute(a.name) for a in star.fact_attributes], arms[-1].first).alias(FACT_ITEMS)] if star.fact_attributes else []
        return fact.select(*links[: len(star.dimensions)], *tail)

    count = lambda fact: stage(keys_of(fact).groupingSets([[x] for x in links], *links).agg(F.count("*").alias("weight"), F.grouping_id().alias("g")), "counts")
    counted = known.looked if known else count(keyed_fact(star))
    of_arm = lambda i: (1 << len(arms)) - 1 - (1 << (len(arms) - 1 - i))

    def looked_up(counted: DataFrame) -> DataFrame:
        """(links, items, weight, g, known): all counted keys with their items, staged."""
        out = None
        for i, (a, x) in enumerate(zip(arms, links, strict=True)):
            rows = counted.where(F.col("g") == of_arm(i)).select(F.col(x).alias("__key"), F.col("weight").alias("__weight"), F.col("g").alias("__g"))
            items, at = F.col("__key"), F.lit(0)
            if a.rows is not None:  # items are made after the join where they can be: they take far more room than what they come from
                d = star.dimensions[i]
                side, tid_of, items = (d.frame, d.tid, raw_items(d.frame, d.attributes, a.first)) if d.inner is None else (a.rows, x, F.col("items"))
                rows, at = rows.join(side, F.col("__key") == F.col(tid_of), "left"), F.col(tid_of)
            rows = rows.select(F.col("__key").alias(x), items.alias("items"), F.col("__weight").alias("weight"), F.col("__g").alias("g"), at.isNotNull().alias("known"))
            rows = rows.select(*[F.col(y) if y == x else F.lit(None).cast(kinds[y].dataType).alias(y) for y in links], "items", "weight", "g", "known")
            out = rows if out is None else out.unionByName(rows)
        return stage(out, "keys_items")

    kinds = counted.schema
    looked = known.looked if known else looked_up(counted)
    seen_of = lambda looked: looked.groupBy("g", "known").agg(F.count("*"), F.sum("weight")).collect()
    seen = seen_of(looked)
    whole = known.whole if known else all(found for _, found, _, _ in seen)
    if not known and not whole:
        counted = count(reduced_fact(star))
        looked = looked_up(counted)
        seen = seen_of(looked)
    found = [looked.where(F.col("g") == of_arm(i)) for i in range(len(arms))]
    dictionary = known.dictionary if known else frequent_dictionary([f.select("items", "weight") for f in found], [a.attributes for a in arms], minsup)
    numbers = [numbered_rows(f.select(a.link, "items"), a.link, dictionary) for f, a in zip(found, arms, strict=True)]
    tid = lambda i, a: F.array(F.concat(F.lit(f"{i}:"), F.col(a.link).cast("string")))
    keys = None
    if collapse != "class":
        keys = stage(keys_of(keyed_fact(star) if whole else reduced_fact(star)).groupBy(*links).agg(F.count("*").alias("cnt")), "keys")

    def by_items() -> DataFrame:
        """The fact, or its distinct keys, with each key replaced by the frequent items it holds; a key without a row goes."""
        out = keys_of(keyed_fact(star)).withColumn("cnt", F.lit(1).cast("long")) if keys is None else keys
        for i, (a, n) in enumerate(zip(arms, numbers, strict=True)):
            if a.rows is None and len(dictionary) <= LITERAL_ITEMS:
                out = out.withColumn(f"k{i}", numbered(F.col(a.link), dictionary)).drop(a.link)
            else:
                out = out.join(n.withColumnRenamed("numbers", f"k{i}"), a.link).drop(a.link)
        return out

    def by_tids() -> DataFrame:
        out = keys
        for i, (a, n) in enumerate(zip(arms, numbers, strict=True)):
            if a.rows is not None:
                out = out.withColumn(f"k{i}", tid(i, a))
                continue
            if len(dictionary) <= LITERAL_ITEMS:
                out = out.withColumn(f"k{i}", numbered(F.col(a.link), dictionary))
            else:
                out = out.join(n.withColumnRenamed("numbers", f"k{i}"), a.link)
            out = out.withColumn(f"k{i}", F.transform(f"k{i}", lambda x, i=i: F.concat(F.lit(f"{i}:"), x.cast("string"))))
        return out

    def condensed() -> tuple[DataFrame, list[DataFrame]]:
        keyed = by_items() if collapse == "class" else by_tids()
        compact = stage(keyed.groupBy(*[f"k{i}" for i in range(len(arms))]).agg(F.sum("cnt").alias("cnt")), "compact")
        classes = []
        for i, (a, n) in enumerate(zip(arms, numbers, strict=True)):
            weights = compact.groupBy(F.col(f"k{i}").alias("key")).agg(F.sum("cnt").alias("weight"))
            if collapse == "class":
                weights = weights.withColumn("items", F.col("key"))
            elif a.rows is None:
                weights = weights.withColumn("items", F.transform("key", lambda x: F.split_part(x, F.lit(":"), F.lit(2)).cast("int")))
            else:
                weights = weights.join(n.select(tid(i, a).alias("key"), F.col("numbers").alias("items")), "key")
            classes.append(weights.select("key", "items", "weight"))
        return compact, classes

    def rows() -> DataFrame:
        return (made.compact if collapse == "class" else by_items()).select(F.concat(*[f"k{i}" for i in range(len(arms))]).alias("items"), "cnt")

    def by_words() -> DataFrame | None:
        """The fact with each key replaced by the bits of its frequent items, if combinations of classes are many times its rows.

        The rows (key, bits) are staged, and up to BROADCAST_BYTES of them broadcast, the smallest dimensions first.
        """
        most, coded = max(-(-n // 64) for n in widths), None
        for i, a in enumerate(arms):
            bits = words(numbered(F.col("items"), dictionary), dictionary.first_of(i), widths[i])
            rows = found[i].select(*links, "g", *[(bits[j] if j < len(bits) else F.lit(0).cast("long")).alias(f"w{j}") for j in range(most)])
            coded = rows if coded is None else coded.unionByName(rows)
        coded = stage(coded, "coded")
        told = {g: (n, keys) for g, n, keys in coded.groupBy("g").agg(F.approx_count_distinct(F.xxhash64(*[f"w{j}" for j in range(most)])), F.count("*")).collect()}
        if prod(told[of_arm(i)][0] for i in range(len(arms))) <= SCATTER * total:  # an estimate of classes is enough: it changes the way, not the result
            return None
        names = [[f"w{i}_{j}" for j in range(-(-n // 64))] for i, n in enumerate(widths)]
        sizes = [told[of_arm(i)][1] * 8 * (2 + len(names[i])) for i in range(len(arms))]
        out, sent = keys_of(keyed_fact(star)), 0
        for i in sorted(range(len(arms)), key=sizes.__getitem__):
            link = arms[i].link
            if arms[i].rows is None:
                out = out.withColumns(dict(zip(names[i], words(numbered(F.col(link), dictionary), dictionary.first_of(i), widths[i]), strict=True))).drop(link)
                continue
            sent += sizes[i]
            rows = coded.where(F.col("g") == of_arm(i)).select(link, *[F.col(f"w{j}").alias(x) for j, x in enumerate(names[i])])
            out = out.join(F.broadcast(rows) if sent <= BROADCAST_BYTES else rows, link).drop(link)
        return out.select(*[x for group in names for x in group])

    names = [a.name for a in arms]
    total = max((rows for *_, rows in seen), default=0)  # the same for every arm
    widths = [dictionary.first_of(i + 1) - dictionary.first_of(i) for i in range(len(arms))]
    if order == "size":
        places = binding_order([sum(n for g, _, n, _ in seen if g == of_arm(i)) if a.rows is not None else 1 << 62 for i, a in enumerate(arms)])
    else:
        places = list(range(len(arms))) if order == "given" else [names.index(x) for x in order]
    many = [m for d in star.dimensions for m in _multi_valued(d)] + _multi_valued(Dimension(FACT, star.fact, "", star.fact_attributes))
    alike = [-1 - i if many[p] else p for i, p in enumerate(dictionary.places)]
    made = Prepared(dictionary, condensed, keys, rows, names, places, arms, alike, looked, whole)
    if collapse == "class" and total > DEPTH_ROWS and 0 < len(dictionary) <= LITERAL_ITEMS:
        made.words = by_words()
    if collapse == "class" and made.words is None:
        made.compact  # noqa: B018  made at once; in ``tid`` mode slices go without
    return made


def _mined_arm(p: Prepared, i: int, minsup: int, max_len: int | None, method: str, **options) -> tuple[DataFrame, DataFrame]:
    """(sets, members) of one dimension; those that an arm of a snowflake is derived from are bound first, from the leaves."""
    arm, classes = p.arms[i], stage(p.classes[i], "classes")
    if len(arm.parts) == 1:
        return mine_local(classes, minsup, max_len, "cube" if method == "auto" and arm.narrow else method, p.alike)
    ends = [arm.first + sum(arm.parts[:j]) for j in range(len(arm.parts) + 1)]
    spans = [(p.dictionary.first_of_attribute(a), p.dictionary.first_of_attribute(b)) for a, b in zip(ends, ends[1:], strict=False)]
    inside = lambda lo, hi: lambda x: (x >= lo) & (x < hi)
    compact = classes.groupBy(*[F.filter("items", inside(*s)).alias(f"k{j}") for j, s in enumerate(spans)]).agg(F.sum("weight").alias("cnt"))
    parts = [compact.groupBy(F.col(f"k{j}").alias("key")).agg(F.sum("cnt").alias("weight")).withColumn("items", F.col("key")) for j in range(len(spans))]
    mined = [mine_local(stage(c, "classes"), minsup, max_len, method, p.alike) for c in parts]
    sets, members = mined[0]
    compact = stage(compact, "compact")
    for j in range(1, len(spans)):
        bound = bind(compact, "k0", f"k{j}", (sets, members), mined[j], minsup, spans[j], max_len, alike=p.alike, **options)
        sets, members, compact = bound.sets, bound.members, bound.compact
    told = classes.select("key", F.col("items").alias("in_items"))
    members = members.withColumnRenamed("key", "in_items").join(told, "in_items").select("itemset", "key")
    return stage(sets, "sets"), members


def mine_star(
    star: StarSchema, minsup: int, *, max_len: int | None = None, engine: str = "relational", collapse: str = "class", order: str | list[str] = "size",
    strategy: str = "auto", local: str = "auto", prune_subsets: bool = True, snowflake: str = "leaves", prepared: Prepared | None = None,
) -> MiningResult:
    """All frequent itemsets of the natural join of a star or snowflake (support of at least ``minsup``).

    ``order`` of binding: ``size`` (increasing number of keys), ``given``, or names of dimensions; items keep the declared order. Left-deep:
    every bind adds one dimension to what is bound. ``strategy``: ``depth_first`` in tasks, ``one_shot``, ``levelwise``; ``auto`` takes
    the first for a condensed fact of up to DEPTH_ROWS rows or LITERAL_ITEMS items where no other option asks for a binding; above
    DEPTH_ROWS rows no task gets all of them, and a fact that would hardly condense is mined as it is. ``snowflake``: ``leaves`` mines
    an inner fact first and treats the result as one derived dimension, ``flat`` binds all base dimensions to the outer fact. In ``tid``
    mode ``auto`` takes slices above DEPTH_ROWS distinct keys, whose lists bindings would carry from level to level. ``prepared``: the same
    star as ``prepare`` gave it for the same ``minsup``, ``collapse``, ``order`` and ``snowflake``.
    """
    if minsup < 1:
        raise ValueError("minsup must be at least 1")
    if strategy == "depth_first" and (engine, collapse, local) != ("relational", "class", "auto"):
        raise ValueError("depth_first has neither engines nor local methods, and works on classes")
    cost = RunCost()
    with cost.phase("prepare"):
        p = prepared or prepare(star, minsup, collapse, order, snowflake)
        plain = (engine, local) == ("relational", "auto")
        fits = plain and strategy in ("auto", "depth_first")
        scattered = fits and p.words is not None
        small = fits and not scattered and (p.compact if collapse == "class" else p.keys).count() <= DEPTH_ROWS
        if strategy == "auto" and plain and (collapse == "class" if small else len(p.dictionary) <= LITERAL_ITEMS):
            strategy = "depth_first"
    if strategy == "depth_first":
        with cost.phase("global"):
            if small:
                parts = min(32, max(1, star.fact.sparkSession.sparkContext.defaultParallelism))
                sets = stage(mine_depth_first(p.compact, len(p.arms), minsup, max_len, parts), "sets")
            elif scattered:
                widths = [b - a for a, b in (p.span(i) for i in range(len(p.arms)))]
                sets = mine_in_slices(p.words, len(p.dictionary), minsup, max_len, p.alike, widths)
            else:
                sets = mine_in_slices(p.rows(), len(p.dictionary), minsup, max_len, p.alike)
        return MiningResult(sets, p.dictionary, p.names, [], p, cost)
    options = {"engine": engine, "strategy": strategy, "prune_subsets": prune_subsets}
    with cost.phase("local"):
        mined = {i: _mined_arm(p, i, minsup, max_len, local, **options) for i in p.order}
    with cost.phase("global"):
        sets, members = mined[p.order[0]]
        compact, trace, left = p.compact.withColumnRenamed(f"k{p.order[0]}", "left"), [], [p.names[p.order[0]]]
        for i in p.order[1:]:
            bound = bind(compact, "left", f"k{i}", (sets, members), mined[i], minsup, p.span(i), max_len, is_last=i == p.order[-1], alike=p.alike, **options)
            sets, members, compact = bound.sets, bound.members, bound.compact
            left.append(p.names[i])
            trace.append({"bound": list(left), "levels": bound.trace})
    return MiningResult(sets, p.dictionary, p.names, trace, p, cost)


def in_declared_order(result: MiningResult, star: StarSchema) -> DataFrame:
    """(itemset, k, support) with items in the declared order of attributes; whatever the order of binding, they are in it."""
    return result.itemsets()
