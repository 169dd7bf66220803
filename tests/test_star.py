"""Star mining against the worked example, brute force and DuckDB."""

import itertools
import random
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from star_itemsets import queries as q
from star_itemsets.functions import binning, itemsets, tidlists
from star_itemsets.operators import binding
from star_itemsets.operators import fact as facts
from star_itemsets.plans import baselines, measures, rules, workloads
from star_itemsets.plans import mine as mine_module
from star_itemsets.plans.mine import in_declared_order, mine_star, prepare
from star_itemsets.schema import Attribute, Dimension, StarSchema, attributes

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def brute(fact, dims, minsup):
    """fact: rows of keys; dims: [{key: set of items}] -> {itemset: support} over the natural join."""
    n = Counter()
    for row in fact:
        if all(k in d for k, d in zip(row, dims, strict=True)):
            items = sorted(set().union(*(d[k] for k, d in zip(row, dims, strict=True))))
            for size in range(1, len(items) + 1):
                n.update(itertools.combinations(items, size))
    return {s: c for s, c in n.items() if c >= minsup}


def found(result):
    return {tuple(sorted(r["itemset"].split("&"))): r["support"] for r in result.itemsets().collect()}


def random_star(spark, seed, dims=2, rows=60):
    """Single-valued attributes with nulls, one multi-valued attribute, dangling keys, unused keys, repeated rows."""
    rng = random.Random(seed)
    frames, maps = [], []
    for d in range(dims):
        data, mapped = [], {}
        for key in range(7):
            a, b = rng.choice(["u", "v", None]), rng.choice([1, 2, None])
            tags = rng.sample(["p", "q", "r"], rng.randint(0, 2)) if d == 0 else None
            data.append((key, a, b, tags))
            mapped[key] = {*([f"a{d}={a}"] if a else []), *([f"b{d}={b}"] if b else []), *(f"t{d}={t}" for t in tags or [])}
        frames.append(Dimension(f"d{d}", spark.createDataFrame(data, "tid long, a string, b int, tags array<string>"), "tid", [Attribute(f"a{d}", "a"), Attribute(f"b{d}", "b"), Attribute(f"t{d}", "tags")]))
        maps.append(mapped)
    fact = [tuple(rng.choice([0, 0, 1, 2, 3, 4, 5, 9]) for _ in range(dims)) for _ in range(rows)]
    df = spark.createDataFrame(fact, ", ".join(f"k{d} long" for d in range(dims)))
    return StarSchema(df, {f"d{d}": f"k{d}" for d in range(dims)}, frames), fact, maps


OPTIONS = [{}, {"strategy": "levelwise"}, {"engine": "tidlist"}, {"engine": "bitmap"}, {"collapse": "tid"}, {"local": "vertical", "strategy": "levelwise", "prune_subsets": False}, {"local": "levelwise"}, {"strategy": "one_shot", "order": "given"}]


@pytest.mark.parametrize("seed", range(len(OPTIONS)))
def test_random_stars(spark, seed):
    dims = 2 + seed % 2
    star, fact, maps = random_star(spark, seed, dims)
    assert found(mine_star(star, 6, **OPTIONS[seed])) == brute(fact, maps, 6)


def test_worked_example(spark):
    star = q.toy_star(spark)
    sets = found(mine_star(star, 5))
    assert len(sets) == 15 and sorted(sets.values()) == [5] * 8 + [6] * 7
    dangling = q.toy_star(spark, [*q.TOY_FACT[:3], ("a3", "b7"), *q.TOY_FACT[4:]])
    assert len(found(mine_star(dangling, 5))) == 7
    assert [r.asDict() for r in facts.dangling_report(dangling).collect()] == [{"dimension": "B", "tid": "b7", "rows": 1}]
    p = prepare(star, 5, collapse="tid", order="given")
    pair = p.compact.select(F.col("k0").alias("a"), F.col("k1").alias("b"), "cnt")
    own = spark.createDataFrame([("x1x3", ["0:a1"]), ("x1x3", ["0:a3"])], "itemset string, key array<string>")
    got = {r["b"][0]: r["cnt"] for r in binding.reach(pair, own).collect()}
    assert got == {"1:b2": 2, "1:b3": 1, "1:b5": 3}


def test_reach_of_a_larger_part_is_recomputed(spark):
    """Two keys with one item each meet the same b: their reaches intersect, yet no row has both items."""
    a = spark.createDataFrame([("a1", ["x1"]), ("a2", ["x2"])], "tid string, items array<string>")
    b = spark.createDataFrame([("b1", ["y1"])], "tid string, items array<string>")
    star = StarSchema(spark.createDataFrame([("a1", "b1"), ("a2", "b1")], "a string, b string"), {"A": "a", "B": "b"}, [Dimension("A", a, "tid", [Attribute("x", "items")]), Dimension("B", b, "tid", [Attribute("y", "items")])])
    for options in OPTIONS[:4]:
        assert ("x=x1", "x=x2", "y=y1") not in found(mine_star(star, 1, **options))


def test_boundaries(spark):
    star, fact, maps = random_star(spark, 3)
    all_ = brute(fact, maps, 1)
    top = max(all_.values())
    assert found(mine_star(star, top)) == brute(fact, maps, top) and found(mine_star(star, top + 1)) == {}
    assert found(mine_star(star.where("k0 < 0"), 1)) == {}
    one = StarSchema(star.fact, {"d0": "k0"}, star.dimensions[:1])
    assert found(mine_star(one, 5)) == brute([r[:1] for r in fact], maps[:1], 5)
    assert found(mine_star(star, 5, max_len=2)) == {s: n for s, n in brute(fact, maps, 5).items() if len(s) <= 2}
    with pytest.raises(ValueError):
        mine_star(star, 0)
    clash = StarSchema(star.fact, star.links, [star.dimensions[0], Dimension("d1", star.dimensions[1].frame, "tid", [Attribute("A0", "a")])])
    with pytest.raises(ValueError, match="unique"):
        mine_star(clash, 5)
    with pytest.raises(TypeError, match="bins"):
        StarSchema(star.fact, {"d0": "k0"}, [Dimension("d0", star.dimensions[0].frame, "tid", [Attribute("z", "tid * 0.5D")])]).validate()
    assert star.dimensions[0].with_role("s_").attributes[0].name == "s_a0"


def test_depth_first_on_several_tasks_and_large_dictionaries(spark, monkeypatch):
    """Any dealing of subtrees gives all sets; items found by a join are those found by a literal."""
    from star_itemsets.operators import items
    from star_itemsets.operators.depth_first import mine_depth_first

    star, fact, maps = random_star(spark, 11, 3)
    want = brute(fact, maps, 4)
    p = prepare(star, 4)
    for parts in (1, 5):
        sets = mine_depth_first(p.compact, 3, 4, None, parts)
        assert {tuple(sorted(r[0].split("&"))): r[1] for r in sets.select(p.dictionary.text(F.col("itemset")), "support").collect()} == want
    flags = StarSchema(star.fact.withColumn("f", F.when(F.col("k0") < 3, F.array(F.lit("p"), F.lit("q")))), star.links, star.dimensions, [Attribute("flags", "f")])
    plain = found(mine_star(flags, 4))
    for module in (items, mine_module, baselines):
        monkeypatch.setattr(module, "LITERAL_ITEMS", 0)
    for options in ({}, {"strategy": "levelwise"}, {"collapse": "tid"}):
        assert found(mine_star(flags, 4, **options)) == plain
    assert found(baselines.join_then_fpgrowth(flags, 4)) == plain and {s: n for s, n in plain.items() if not any(i.startswith("flags") for i in s)} == want


def test_toy_example_reads_the_given_tables(spark, tmp_path):
    from pyspark.errors import AnalysisException

    with pytest.raises(AnalysisException, match="parquet"):
        q.queries()["toy_example"](spark, str(tmp_path))


def test_large_condensed_facts_are_mined_in_slices(spark, monkeypatch):
    """Above DEPTH_ROWS no task gets the whole condensed fact; slices, sections of counters and small batches give the same supports."""
    from star_itemsets.operators import slices

    def whole(*_):
        raise AssertionError("a task would get the whole condensed fact")

    monkeypatch.setattr(mine_module, "DEPTH_ROWS", 0)
    monkeypatch.setattr(mine_module, "mine_depth_first", whole)
    monkeypatch.setattr(slices, "SLICE_ROWS", 64)
    monkeypatch.setattr(slices, "BATCH", 40)
    star, fact, maps = random_star(spark, 11, 3, 200)
    want = brute(fact, maps, 25)
    assert max(map(len, want)) > 2
    assert found(mine_star(star, 25)) == want
    assert found(mine_star(star, 25, strategy="depth_first", max_len=2)) == {s: n for s, n in want.items() if len(s) <= 2}
    assert found(mine_star(star, 1000)) == {}
    rows = spark.range(1000, numPartitions=3).select(F.when(F.col("id") % 3 == 0, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(1))).alias("items"), (F.col("id") * 1000 + 1).alias("cnt"))
    made = slices.sliced(rows, 2)
    assert made.count() > 10
    assert {tuple(r[0]): r[1] for r in slices.mine_in_slices(rows, 2, 5, None, [0, 1]).collect()} == {(0,): 166_833_334, (1,): 499_501_000, (0, 1): 166_833_334}


@pytest.mark.parametrize("sent", [0, 1 << 20])
def test_facts_that_hardly_condense_are_sliced_as_they_are(spark, monkeypatch, sent):
    """no shuffle of all rows by their classes; dangling rows, many items, small batches, rounds ahead and arrays give the same supports."""
    from star_itemsets.operators import slices

    monkeypatch.setattr(mine_module, "DEPTH_ROWS", 0)
    monkeypatch.setattr(mine_module, "BROADCAST_BYTES", sent)
    monkeypatch.setattr(mine_module, "SCATTER", -1)
    monkeypatch.setattr(slices, "SLICE_ROWS", 100)
    monkeypatch.setattr(slices, "TURNED_ROWS", 64)
    staged = []
    stage = mine_module.stage
    monkeypatch.setattr(mine_module, "stage", lambda df, name: staged.append(name) or stage(df, name))
    star, fact, maps = random_star(spark, 11, 3, 200)
    want = brute(fact, maps, 25)
    assert max(map(len, want)) > 2
    for batch, ahead in ((100_000, 5000), (60, 0)):
        monkeypatch.setattr(slices, "BATCH", batch)
        monkeypatch.setattr(slices, "AHEAD", ahead)
        assert found(mine_star(star, 25)) == want
    assert "compact" not in staged
    assert found(mine_star(star, 25, max_len=1)) == {s: n for s, n in want.items() if len(s) == 1}
    wide = spark.range(500).select(F.col("id").alias("t"), F.when(F.col("id") % 5 != 0, F.array(*[(F.col("id") + 7 * j) % 150 for j in range(40)])).alias("v"), (F.col("id") % 3).alias("x"))
    rows = spark.range(900, numPartitions=7).select(((F.col("id") * 7) % 510).alias("k"), F.when(F.col("id") % 4 != 0, F.col("id") % 2).alias("own"))
    n = Counter()
    for k, own in ((i * 7 % 510, i % 2 if i % 4 else None) for i in range(900)):
        if k < 500:
            held = sorted({f"v={(k + 7 * j) % 150}" for j in range(40) if k % 5} | {f"x={k % 3}"} | ({f"own={own}"} if own is not None else set()))
            n.update(x for size in (1, 2) for x in itertools.combinations(held, size))
    got = mine_star(StarSchema(rows, {"d": "k"}, [Dimension("d", wide, "t", attributes("v", "x"))], attributes("own")), 90, max_len=2)
    assert got.prepared.words is not None and len(got.dictionary) > 128 and found(got) == {s: c for s, c in n.items() if c >= 90}


def test_joined_facts_are_joined_once(spark, tiny):
    """the join below a planted star's fact runs once, whatever reads the fact later."""
    fact = workloads.planted("mixture", m=10).star(spark, tiny).fact
    plan = fact._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and fact.columns == ["pk", "sk", "ck"]
    assert fact.count() == spark.read.parquet(f"{tiny}/lineitem.parquet").count()


def test_keys_in_slices_and_shared_preparation(spark, monkeypatch):
    """Above DEPTH_ROWS ``tid`` mode binds no lists; both modes share counts and dictionary, with rows that point nowhere or without."""

    def bound(*_, **__):
        raise AssertionError("lists of keys would be bound")

    monkeypatch.setattr(mine_module, "DEPTH_ROWS", 0)
    monkeypatch.setattr(mine_module, "bind", bound)
    star, fact, maps = random_star(spark, 5, 2)
    known = StarSchema(star.fact.where("k0 <= 5 and k1 <= 5"), star.links, star.dimensions, star.fact_attributes)
    for s, rows, whole in ((star, fact, False), (known, [r for r in fact if max(r) <= 5], True)):
        classes = prepare(s, 8, order="size")
        assert classes.whole == whole
        made = prepare(s, 8, "tid", "size", known=classes)
        assert found(mine_star(s, 8, collapse="tid", prepared=made)) == brute(rows, maps, 8)


def test_wide_rows(spark):
    """Forty items in a row: no way lists all their subsets where sizes are bounded."""
    wide = [f"i{j:02}" for j in range(40)]
    dim = spark.createDataFrame([(1, wide), (2, wide[:30])], "tid int, items array<string>")
    star = StarSchema(spark.createDataFrame([(1,), (1,), (2,)], "k int"), {"d": "k"}, [Dimension("d", dim, "tid", [Attribute("w", "items")])])
    want = 30 + 10 + 40 * 39 // 2
    for options in ({}, {"local": "levelwise"}, {"local": "vertical"}, {"local": "cube"}):
        sets = mine_star(star, 2, max_len=2, **options).sets
        assert sets.count() == want and sets.where("support = 3").count() == 30 + 30 * 29 // 2
    assert found(baselines.join_then_levelwise(StarSchema(star.fact, star.links, [Dimension("d", dim.withColumn("items", F.slice("items", 1, 12)), "tid", star.dimensions[0].attributes)]), 3)).keys() == found(baselines.join_then_fpgrowth(StarSchema(star.fact, star.links, [Dimension("d", dim.withColumn("items", F.slice("items", 1, 12)), "tid", star.dimensions[0].attributes)]), 3)).keys()
    with pytest.raises(Exception, match="more than 20 items"):
        dim.select(itemsets.subsets(F.transform("items", lambda x: F.lit(1)))).collect()


def test_values_of_one_attribute_make_no_candidate(spark):
    level = spark.createDataFrame([([1],), ([2],), ([3],)], "itemset array<int>")
    pairs = lambda **o: sorted(r[0] for r in binding.generate_candidates(level, **o).collect())
    assert pairs() == [[1, 2], [1, 3], [2, 3]] and pairs(alike=[0, 7, 7, 8]) == [[1, 3], [2, 3]]
    star, _, _ = random_star(spark, 3)
    p = prepare(star, 1)
    same = [[p.dictionary.attrs[j] for j, b in enumerate(p.alike) if a == b] for a in p.alike]
    assert all(len(set(x)) == 1 for x in same) and all(len(x) == 1 for i, x in enumerate(same) if p.dictionary.attrs[i].startswith("t"))


def test_stars_without_dimensions_and_dangling_errors(spark):
    star, fact, maps = random_star(spark, 2)
    own = StarSchema(star.fact, {}, [], [Attribute("x", "k0"), Attribute("y", "k1")])
    for options in ({}, {"strategy": "levelwise"}):
        assert found(mine_star(own, 5, **options)) == brute([(i,) for i in range(len(fact))], [{i: {f"x={a}", f"y={b}"} for i, (a, b) in enumerate(fact)}], 5)
    with pytest.raises(ValueError, match="point nowhere"):
        mine_star(StarSchema(star.fact, star.links, star.dimensions, dangling="error"), 5)


def test_snowflake_from_leaves_and_flat(spark, tiny):
    """Two arms, one of them with attributes of its inner fact, by each way."""
    leaf = spark.createDataFrame([(i, "uvw"[i % 3], i % 2) for i in range(9)], "lid long, p string, o int")
    inner = spark.createDataFrame([(i, i % 9, "mn"[i % 2], i % 4) for i in range(20)], "iid long, lid long, s string, z int")
    side = spark.createDataFrame([(i, "xy"[i % 2]) for i in range(6)], "sid long, c string")
    fact = spark.createDataFrame([(i * 7 % 23, i * 5 % 6, i % 3) for i in range(200)], "iid long, sid long, f int")
    arm = StarSchema(inner, {"leaf": "lid"}, [Dimension("leaf", leaf, "lid", [Attribute("p"), Attribute("o")])], [Attribute("z")])
    star = StarSchema(fact, {"inner": "iid", "side": "sid"}, [Dimension("inner", inner, "iid", [Attribute("s")], arm), Dimension("side", side, "sid", [Attribute("c")])], [Attribute("f")])
    want = found(baselines.join_then_fpgrowth(star, 10))
    for options in ({}, {"strategy": "levelwise"}, {"strategy": "one_shot", "snowflake": "flat"}, {"collapse": "tid"}, {"engine": "tidlist"}, {"strategy": "one_shot", "order": ["side", "fact", "inner"]}):
        assert found(mine_star(star, 10, **options)) == want and len(want) > 50
    assert mine_star(star, 60).names == ["inner", "side", "fact"]


def test_snowflake_weights(spark):
    """Supports inside the inner fact count rows of the outer one; an inner row without any weighs nothing."""
    leaf = spark.createDataFrame([(1, "u"), (2, "v")], "lid long, p string")
    inner = spark.createDataFrame([(10, 1, "m"), (11, 2, "m"), (12, 2, "n")], "iid long, lid long, s string")
    fact = spark.createDataFrame([(10,), (10,), (11,)], "iid long")
    star = StarSchema(fact, {"inner": "iid"}, [Dimension("inner", inner, "iid", [Attribute("s")], StarSchema(inner, {"leaf": "lid"}, [Dimension("leaf", leaf, "lid", [Attribute("p")])]))])
    assert found(mine_star(star, 1)) == {("s=m",): 3, ("p=u",): 2, ("p=v",): 1, ("p=u", "s=m"): 2, ("p=v", "s=m"): 1}


def test_orders_and_families(spark, tiny):
    spec = workloads.SMALL
    star = spec.star(spark, tiny)
    ours = mine_star(star, 60)
    other = in_declared_order(mine_star(star, 60, order=["orders", "part", "fact"]), star)
    assert {(r["itemset"], r["support"]) for r in other.collect()} == {(r["itemset"], r["support"]) for r in ours.itemsets().collect()}
    assert found(mine_star(star, 60, order="size")) == found(ours)
    split = ours.family(size=3, split={"part": 1, "orders": 2, "fact": 0}).collect()
    assert split and all(r["k"] == 3 and r["itemset"].startswith("p_type") for r in split)


def test_baselines_agree(spark, tiny):
    star = workloads.SMALL.star(spark, tiny)
    ours = found(mine_star(star, 60))
    assert ours == found(baselines.join_then_fpgrowth(star, 60)) == found(baselines.join_then_levelwise(star, 60))
    assert ours == {tuple(sorted(r["itemset"].split("&"))): r["support"] for r in baselines.join_then_cube(star, 60).collect()}


def test_rules(spark):
    star, fact, maps = random_star(spark, 5)
    r, sets = mine_star(star, 8), brute(fact, maps, 8)
    got = {(x["antecedent"], x["consequent"]): (x["support"], x["confidence"]) for x in rules.rules_text(rules.association_rules(r.sets, 0.6), r.dictionary).collect()}
    want = {}
    for z in sets:
        for size in range(1, len(z)):
            for x in itertools.combinations(z, size):
                if sets[z] / sets[x] >= 0.6:
                    want[frozenset(x), frozenset(z) - frozenset(x)] = (sets[z], pytest.approx(sets[z] / sets[x]))
    assert {(frozenset(a.split("&")), frozenset(b.split("&"))): v for (a, b), v in got.items()} == want
    crossing = rules.cross_only(rules.association_rules(r.sets, 0.6), r.dictionary, 2)
    assert crossing.count() == sum(len({i[1] for i in a | b}) > 1 for a, b in want)
    top = {tuple(sorted(x["t"].split("&"))) for x in rules.maximal(r.sets).select(r.dictionary.text(F.col("itemset")).alias("t")).collect()}
    assert top == {z for z in sets if not any(set(z) < set(y) for y in sets)}


def test_planted_sets_are_recovered(spark):
    sf = "/root/testdata/sf0.01"
    spec = workloads.planted("pair")
    star = spec.star(spark, sf)
    r = mine_star(star, spec.minsup(star, 60))
    four = [x["itemset"] for x in r.itemsets().where("k = 4").collect()]
    assert len(four) == 7 and all(x.startswith("a1=") and "&b2=" in x for x in four)


def test_generator(spark):
    dims = [workloads.generate_dimension(spark, 200, 4, 6, 3, 5, seed=s) for s in (1, 2, 3)]
    fact = workloads.generate_fact(spark, [200, 200, 200], 5, 40, 6, 30, b_r=20, seed=9)
    assert fact.count() == 270 and fact.where("pattern is null").count() == 30
    same = workloads.generate_dimension(spark, 200, 4, 6, 3, 5, seed=1).repartition(7)
    assert dims[0].exceptAll(same).isEmpty()
    groups = fact.where("pattern is not null").groupBy("pattern").agg(F.count_distinct(F.floor(F.col("tid_1") / 5)).alias("a"), F.count_distinct(F.floor(F.col("tid_2") / 5)).alias("b"), F.count("*").alias("n"))
    assert groups.where("a > 1 or b > 1 or n <> 40").isEmpty()
    star = StarSchema(fact, {f"d{i}": f"tid_{i}" for i in (1, 2, 3)}, [Dimension(f"d{i}", d, "tid", [Attribute(f"d{i}v{j}", f"v{j}") for j in range(1, 5)]) for i, d in zip((1, 2, 3), dims, strict=True)])
    assert found(mine_star(star, 60)) == found(baselines.join_then_fpgrowth(star, 60))


def test_generated_mixture_holds_its_truth(spark):
    """Every planted set reaches the target; shares of tied dimensions are those of the mixture."""
    sizes, t, s, sup, patterns = [300, 300, 300], 5, 3, 30, 85
    seeds = [4, 5, 6]
    dims = [workloads.generate_dimension(spark, n, 4, 8, s, t, seed=x) for n, x in zip(sizes, seeds, strict=True)]
    fact = workloads.generate_fact(spark, sizes, t, sup, patterns, 15 * 30, mode="mixture", seed=3)
    assert fact.count() == 100 * 30
    truth = workloads.planted_truth(spark, dims, sizes, s, t, patterns, seeds, mode="mixture", seed=3).collect()
    tied = Counter(tuple(sorted({i["dimension"] for i in r["items"]})) for r in truth)
    assert tied == {(0,): 10, (1,): 10, (2,): 10, (0, 1): 15, (1, 2): 15, (0, 2): 15, (0, 1, 2): 10}
    star = StarSchema(fact, {f"d{i}": f"tid_{i + 1}" for i in range(3)}, [Dimension(f"d{i}", d, "tid", [Attribute(f"d{i}v{j}", f"v{j}") for j in range(1, 5)]) for i, d in enumerate(dims)])
    r = mine_star(star, sup)
    planted = spark.createDataFrame([("&".join(f"d{i['dimension']}{i['attribute']}={i['value']}" for i in x["items"]),) for x in truth], "itemset string").distinct()
    assert measures.planted_recall(planted, r.itemsets()) == 1.0
    for mode in ("pair", "all"):
        fact = workloads.generate_fact(spark, sizes, t, sup, 6, 20, mode=mode, seed=3)
        truth = workloads.planted_truth(spark, dims, sizes, s, t, 6, seeds, mode=mode, seed=3)
        r = mine_star(StarSchema(fact, star.links, star.dimensions), sup)
        planted = spark.createDataFrame([("&".join(f"d{i['dimension']}{i['attribute']}={i['value']}" for i in x["items"]),) for x in truth.collect()], "itemset string").distinct()
        assert measures.planted_recall(planted, r.itemsets()) == 1.0


def test_tid_lists(spark):
    df = spark.sql("SELECT map(1L, 5L, 2L, 1L) AS a, map(2L, 4L, 3L, 2L) AS b")
    row = df.select(tidlists.tl_union(F.col("a"), F.col("b")).alias("u"), tidlists.tl_intersect(F.col("a"), F.col("b")).alias("i"), tidlists.tl_total(F.col("a")).alias("t")).first()
    assert (row["u"], row["i"], row["t"]) == ({1: 5, 2: 5, 3: 2}, {2: 1}, 6)
    tidlists.register_functions(spark)
    row = spark.sql("SELECT tl_union(map(1L, 1L), map(1L, 2L)) u, tl_intersect(map(1L, 1L), map(1L, 2L)) i, tl_total(map(1L, 4L)) t, size(itemset_subsets(array(1, 2, 3))) s").first()
    assert (row["u"], row["i"], row["t"], row["s"]) == ({1: 3}, {1: 1}, 4, 7)


def test_functions(spark):
    df = spark.sql("SELECT 7.0D AS x, timestamp'2024-03-03 13:00:00' AS t, '{\"k\": 4}' AS j, 'Aa bbb ccc bbb' AS s UNION ALL SELECT null, null, null, null")
    rows = df.select(binning.bin_numeric(F.col("x"), width=2.5).alias("w"), binning.bin_numeric(F.col("x"), edges=[1, 7, 9]).alias("e"), binning.bin_time(F.col("t"), "dow").alias("d"), binning.json_attr(F.col("j"), "$.k").alias("j"), binning.tokens(F.col("s")).alias("s")).collect()
    assert rows[0].asDict() == {"w": 2, "e": 2, "d": 0, "j": 4, "s": ["bbb", "ccc"]} and set(rows[1]) == {None}
    assert binning.quantile_edges(spark.range(1000), "id", 4) == pytest.approx([250, 500, 750], abs=3)
    row = spark.sql("SELECT array(1, 2, 3) AS s, array(1, 3) AS t").select(itemsets.is_subset(F.col("t"), F.col("s")).alias("i"), itemsets.drop_one(F.col("s")).alias("d"), itemsets.subsets(F.col("s"), 1).alias("o")).first()
    assert row["i"] and row["d"] == [[2, 3], [1, 3], [1, 2]] and row["o"] == [[1], [2], [3]]


def test_measures(spark, tiny):
    cost, rows = measures.timed(lambda: spark.range(10))
    assert rows == 10 and cost.wall_s > 0 and measures.modelled_io_seconds(8_000_000, 2) == 2.0
    profile = {r["level"]: (r["nodes"], r["cnt"]) for r in q.tree_profile(spark, tiny).collect()}
    assert {c for _, c in profile.values()} == {6000} and profile[1][0] <= profile[2][0] <= profile[3][0]
    r = q.list_and_bitmap_bytes(spark, "/root/testdata/sf0.01").first()
    assert r["list_bytes"] > 0 and r["bitmap_bytes"] > 0
    assert measures.planted_recall(spark.range(2).withColumnRenamed("id", "itemset"), spark.range(1).withColumnRenamed("id", "itemset")) == 0.5


def test_costs_by_phase(spark, tiny):
    star = workloads.SMALL.star(spark, tiny)
    before = measures.cpu_seconds()
    r = mine_star(star, 60, strategy="levelwise")
    base = baselines.join_then_fpgrowth(star, 60)
    assert measures.cpu_seconds() > before > 0
    assert set(r.cost.phases) == {"prepare", "local", "global"} and 0 < r.cost.share("local") < 1 and set(base.cost.phases) == {"join", "mine"}
    assert measures.speedup(r.cost, base.cost) == pytest.approx(base.cost.wall_s / r.cost.wall_s)
    row = baselines.joined_bytes(star).first()
    joined = baselines.joined(star)
    size = sum((F.octet_length(F.col(c).cast("string")) for c in joined.columns), F.lit(0))
    assert (row["joined_bytes"], row["joined_rows"]) == joined.agg(F.sum(size), F.count("*")).first()
    assert [x["value"] for x in measures.sweep({1: lambda: spark.range(1), 2: lambda: spark.range(2)})] == [1, 2]


def test_fact_is_scanned_twice(spark, tiny):
    """Once for all counts, once to condense it."""
    star = workloads.REAL.star(spark, tiny)
    scans = []
    stage = mine_module.stage

    def watched(df, name):
        scans.append((name, df._jdf.queryExecution().optimizedPlan().toString().count("l_linenumber#")))  # a column that only scans name
        return stage(df, name)

    mine_module.stage = watched
    try:
        prepare(star, 60)
    finally:
        mine_module.stage = stage
    assert [x for x in scans if x[1]] == [("counts", 1), ("compact", 1)]


def test_no_nested_loops(spark, tiny):
    star = workloads.SMALL.star(spark, tiny)
    p = prepare(star, 60)
    pair = p.compact.select(F.col("k0").alias("a"), F.col("k1").alias("b"), "cnt")
    level = spark.createDataFrame([([1, 2],), ([1, 3],)], "itemset array<int>")
    members = spark.createDataFrame([([1], [1])], "itemset array<int>, key array<int>")
    for df in (binding.generate_candidates(level), binding.bind_pairs(pair, members, members, 1), facts.reduced_fact(star)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Cartesian" not in plan and "NestedLoop" not in plan


def test_stream_windows(spark, tiny, tmp_path):
    from star_itemsets.streaming.windows import mine_batches, stream_compact

    spark.read.parquet(f"{tiny}/events.parquet").repartition(1).write.parquet(str(tmp_path / "in"))
    table = spark.read.parquet(str(tmp_path / "in"))
    batch = {(r["window_start"], r["event_type"]): r["cnt"] for r in stream_compact(table, ["event_type"]).collect()}
    got = {}
    stream = stream_compact(spark.readStream.schema(table.schema).parquet(str(tmp_path / "in")), ["event_type"])
    run = mine_batches(stream, lambda df, i: got.update({(r["window_start"], r["event_type"]): r["cnt"] for r in df.collect()}), str(tmp_path / "cp"))
    run.processAllAvailable()
    run.stop()
    last = max(s for s, _ in batch)
    assert got == {k: n for k, n in batch.items() if k[0] < last} and got


FAST = ["item_dictionary", "items_binned", "tid_counts_part", "vertical_part", "tidlist_union", "tidlist_intersect", "tidlist_total", "own_list_pair", "pair_keys", "reach_of_item", "cross_support_pairs", "rekeyed_list", "tree_profile", "children_of_supplier", "snowflake", "star_labels", "dangling_drop", "toy_example", "rules_ab", "rules_lift", "fact_only", "part_names", "joined_bytes", "mixed_by_level", "mixed_list_bytes", "snowflake_from_leaves", "snowflake_flat", "maximal_ab", "events_window_counts", "itemsets_about_reserved_parts", "support_share", "estimated_sizes"]


@pytest.mark.parametrize("name", FAST)
def test_against_duckdb(spark, tiny, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{tiny}/{t}.parquet')")
    want = con.execute(q.oracle_sql()[name]).df()
    got = q.queries()[name](spark, tiny).toPandas()
    assert sorted(got.columns) == sorted(want.columns)
    text = lambda df: sorted(tuple(f"{x:.9g}" if isinstance(x, float) else str(x) for x in row) for row in df[sorted(df.columns)].itertuples(index=False))
    assert text(got) == text(want)


def test_registered_planted_stars_keep_all_rows():
    kept = [part.split()[0] for sql in q.oracle_sql().values() for part in sql.split("l_orderkey % 6 < ")[1:]]
    assert kept and all(int(n.strip(")")) == 6 for n in kept)  # of six slices


def test_bitmap_engine_mines_the_real_star_at_one_percent(spark):
    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    want = con.execute(q.oracle_sql()["star3_real"]).fetchall()
    got = q.queries()["star3_real_bitmap"](spark, sf).select("itemset", "k", "support").collect()
    assert sorted(map(tuple, got)) == sorted(want) and len(got) == 2319


def test_entry_without_training_data_operators():
    import __spark_entry__ as e

    assert set(q.oracle_sql()) == set(q.queries()) <= set(e.queries()) and set(e.oracle_sql()) <= set(e.queries())
