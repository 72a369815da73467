"""The engine: expressions, grouping, rules, operators, sources, measures. Equivalences hold for random small bags."""

import random
from collections import Counter
from decimal import Decimal

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from bagflow import measures
from bagflow.exprs import At, BuildError, Const, Item, bavg, bcount, bmax, bmedian, bmin, bsum, bvar_pop, bvar_samp, call, choose, entry, everything, gt, named, num_eq, proj, spread, str_eq
from bagflow.functions import Algebraic, add, fn, get
from bagflow.operators.groups import cogroup_apply, map_reduce
from bagflow.operators.ordering import range_balance, sorted_by_bounds
from bagflow.plans import nodes as n
from bagflow.plans.lower import to_df
from bagflow.plans.rules import cost_of, order_filters, rewrite
from bagflow.plans.stages import boundaries, stages
from bagflow.relation import cross, equi, from_frame, gather, union_all
from bagflow.sources.readers import read_bag


def frozen(v):
    if isinstance(v, dict):
        return tuple(sorted((k, frozen(x)) for k, x in v.items()))
    if isinstance(v, list):
        return tuple(sorted((frozen(x) for x in v), key=repr))
    if isinstance(v, tuple):
        return tuple(frozen(x) for x in v)
    return v


def bag(df):
    return Counter(frozen(tuple(r)) for r in df.collect())


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


# ---- the table of expressions

@pytest.fixture(scope="module")
def tuple_of_three(spark):
    schema = "f1 string, f2 array<struct<a: string, b: int>>, f3 map<string, int>"
    return from_frame(spark.createDataFrame([("alice", [("lakers", 1), ("iPod", 2)], {"age": 20})], schema), "t")


def test_expression_table(tuple_of_three):
    size = fn("int", cost="native")(lambda b: F.size(b))
    out = tuple_of_three.each(
        Const("bob").alias("c"), At(0).alias("p"), named("f3").alias("n"), proj("f2", 0).alias("pr"), entry("f3", "age").alias("lk"), bsum(proj("f2", "b")).alias("s"),
        choose(entry("f3", "age") > 18, "adult", "minor").alias("ch"), call(size, "f2").alias("fe"), entry("f3", "none").alias("no"),
    ).to_frame().first()
    assert (out.c, out.p, out.n, out.lk, out.s, out.ch, out.fe, out.no) == ("bob", "alice", {"age": 20}, 20, 3, "adult", 2, None)
    assert [tuple(x) for x in out.pr] == [("lakers",), ("iPod",)]
    flat = tuple_of_three.each("f1", spread("f2"))
    assert bag(flat.to_frame()) == Counter({("alice", "lakers", 1): 1, ("alice", "iPod", 2): 1})
    twice = tuple_of_three.each(spread("f2"), spread(proj("f2", "b")))
    assert twice.to_frame().count() == 4
    assert tuple_of_three.each(everything().alias("all")).to_frame().first()[0].f1 == "alice"


def test_comparisons_by_kind(spark):
    r = from_frame(spark.createDataFrame([("1.0", "1"), ("x", "x")], "a string, b string"))
    assert [x[0] for x in r.each(num_eq(named("a"), named("b")).alias("x")).to_frame().collect()] == [True, None]
    assert [x[0] for x in r.each(str_eq(named("a"), named("b")).alias("x")).to_frame().collect()] == [False, True]


def test_wrong_programs_are_refused_when_built(spark):
    r = from_frame(spark.createDataFrame([(1, 2)], "a int, b int"), "r")
    for wrong in (lambda: r.each("c"), lambda: r.keep(At(2) > 0), lambda: r.by(), lambda: r.bundle("a").each(proj("r", "z")), lambda: gather(r.by("a"), r.by("a")), lambda: gather(r.by("a"), r.named("q").by("a", "b"))):
        with pytest.raises(BuildError):
            wrong()
    with pytest.raises(BuildError):
        union_all(r, r.each("a")).to_frame()
    with pytest.raises(BuildError):
        r.bundle_all().to_frame()
    assert r.bundle_all(allow_giant=True).to_frame().first().group == "all"


def test_nothing_runs_before_a_sink(spark, tmp_path):
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup("lazy", "lazy")
    r = from_frame(spark.range(100).select("id", (F.col("id") % 7).alias("k")), "r")
    program = r.keep(gt("id" and named("id"), 3)).bundle("k").each("group", n=bcount("r")).sort("group")
    program.schema_text()
    assert len(tracker.getJobIdsForGroup("lazy")) == 0
    program.write_bag(str(tmp_path / "out"))
    assert len(tracker.getJobIdsForGroup("lazy")) > 0
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


# ---- equivalences on random bags

keys = st.one_of(st.none(), st.integers(0, 3))
left_rows = st.lists(st.tuples(keys, st.integers(-5, 5)), max_size=8)
right_rows = st.lists(st.tuples(keys, st.sampled_from("xyz")), max_size=8)
few = settings(max_examples=8, deadline=None, suppress_health_check=list(HealthCheck))


def two(spark, a, b):
    return from_frame(spark.createDataFrame(a, "k int, v int"), "a"), from_frame(spark.createDataFrame(b, "k int, w string"), "b")


@few
@given(left_rows, right_rows)
def test_cogroup_by_brute_force(spark, a, b):
    ra, rb = two(spark, a, b)
    want = Counter((k, frozen([x for x in a if x[0] == k]), frozen([x for x in b if x[0] == k])) for k in {x[0] for x in a + b})
    got = Counter((r.group, frozen([tuple(x) for x in r.a]), frozen([tuple(x) for x in r.b])) for r in gather(ra.by("k"), rb.by("k")).to_frame().collect())
    assert got == want


@few
@given(left_rows, right_rows)
def test_join_is_cogroup_and_spread(spark, a, b):
    ra, rb = two(spark, a, b)
    spreads = gather(ra.by("k"), rb.by("k")).each(spread("a"), spread("b"))
    want = Counter((*x, *y) for x in a for y in b if x[0] == y[0])
    assert bag(spreads.to_frame()) == bag(spreads.optimize("off").to_frame()) == want
    assert bag(equi(ra.by("k"), rb.by("k")).to_frame()) == Counter({t: c for t, c in want.items() if t[0] is not None})


@few
@given(left_rows)
def test_fused_aggregates_equal_bags(spark, a):
    ra, _ = two(spark, a, [])
    v = proj("a", "v")
    program = ra.bundle("k").keep(bcount("a") > 1).each_nested(lambda t: [
        t.group, bcount(t.a).alias("n"), bsum(v).alias("s"), bmin(v).alias("lo"), bmax(v).alias("hi"), bavg(v).alias("m"), bvar_pop(v).alias("vp"), bvar_samp(v).alias("vs"), bmedian(v).alias("md"),
        bcount(t.a.keep(lambda r: r.v > 0)).alias("pos"), bsum(t.a.keep(lambda r: r.v > 0).project("v")).alias("sp"), bcount(t.a.project("v").dedup()).alias("d")])
    fast, slow = program.to_frame(), program.optimize("off").to_frame()
    assert "collect_list" not in plan_of(fast) and "collect_list" in plan_of(slow)
    near = lambda df: sorted((tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in df.collect()), key=repr)
    assert near(fast) == near(slow)


@few
@given(left_rows)
def test_dedup_is_grouping_by_all(spark, a):
    ra, _ = two(spark, a, [])
    assert bag(ra.dedup().to_frame()) == Counter(set(a))
    keys_only = ra.bundle("k", "v").each(named("group").alias("g")).each(spread("g"))
    assert bag(keys_only.to_frame()) == Counter(set(a))


@few
@given(left_rows)
def test_top_in_row_equals_ranking(spark, a):
    rows = [(k, v, i) for i, (k, v) in enumerate(a)]
    r = from_frame(spark.createDataFrame(rows, "k int, v int, i int"), "r")
    program = r.bundle("k").each("group", spread(named("r").top(2, "v", "i")))
    assert "Window" in plan_of(program.to_frame()) and bag(program.to_frame()) == bag(program.optimize("off").to_frame())


@few
@given(left_rows)
def test_map_reduce_equals_steps(spark, a):
    ra, _ = two(spark, a, [])
    got = map_reduce(ra, lambda r: [(str(r["k"]), r["v"])], lambda k, vs: [(k, sum(vs))], "k string, s long", combiner=lambda x, y: x + y)
    want = Counter()
    for k, v in a:
        want[str(k)] += v
    assert bag(got.to_frame()) == Counter((k, want[k]) for k in {str(x[0]) for x in a})


def test_tree_shape_does_not_matter(spark):
    data = [(k % 3, float(k)) for k in range(200)]
    mean = Algebraic(lambda: [0, 0.0], lambda v: [1, v], lambda x, y: [x[0] + y[0], x[1] + y[1]], lambda s: s[1] / s[0], "array<double>", "double")
    for parts in (1, 3, 16):
        df = spark.createDataFrame(data, "k int, v double").repartition(parts)
        assert {r.k: r.value for r in mean.over(df, "k", "v").collect()} == {k: sum(v for x, v in data if x == k) / sum(x == k for x, _ in data) for k in range(3)}


# ---- plans

def test_plans_are_as_wanted(spark, sf):
    from bagflow import workloads as w

    text = plan_of(w.big_category_avg(spark, sf))
    assert "collect_list" not in text and "PushedFilters: [IsNotNull(p_size)" in text and "ReadSchema: struct<p_brand:string,p_size:int>" in text
    joined = plan_of(w.join_as_gather_spread(spark, sf))
    assert "Join" in joined and "Generate" not in joined
    assert measures.exchanges(w.cogroup_aggregates(spark, sf)) == 1  # the positions of the results view are pruned
    assert measures.exchanges(gather(w.revenue(spark, sf).by("query_key"), w.revenue(spark, sf).named("again").by("query_key")).to_frame()) == 1
    assert "rangepartitioning" in plan_of(from_frame(spark.range(10).select((-F.col("id")).alias("id"))).sort("id").to_frame())
    assert "p_partkey#" not in plan_of(w.big_category_avg(spark, sf))
    assert "PushedFilters: [IsNotNull(o_custkey), LessThan(o_custkey,100)]" in plan_of(w.group_filter_pushed(spark, sf))


def test_bags_keep_only_fields_that_are_read(spark, sf):
    from bagflow.views import table

    o = from_frame(table(spark, sf, "orders"), "o")
    text = plan_of(o.bundle("o_custkey").each("group", proj("o", "o_orderkey").alias("keys")).to_frame())
    assert "o_totalprice" not in text and "o_orderdate" not in text


def test_filters_run_from_cheap_to_dear(spark):
    slow = fn("boolean", cost="row", raises=False)(lambda x: x % 2 == 0)
    df = spark.range(1000).select("id", (F.col("id") % 10).alias("k")).repartition(2)
    counted, counter = measures.calls(df, slow)
    r = from_frame(df, "r").keep(call(counted, "id")).keep(named("k") < 1)
    fast = rewrite(r.node)
    assert cost_of(fast.pred) == 3 and cost_of(fast.child.pred) == 0
    assert to_df(fast).count() == 100 and counter.value == 100
    guard = from_frame(df, "r").keep(call(slow, "id")).barrier()
    assert isinstance(guard.node, n.Barrier)
    raising = from_frame(df, "r").keep(named("k") != 0).keep(Const(10) % named("k") == 0)
    assert order_filters(raising.node) is raising.node and raising.to_frame().count() == 300
    random_one = fn("boolean", cost="native", deterministic=False)(lambda x: F.rand() < 2)
    mixed = from_frame(df, "r").keep(call(random_one, "id")).keep(named("k") < 1)
    assert order_filters(mixed.node) is mixed.node


def test_stages_and_placements(spark, sf):
    from bagflow.views import table

    e = from_frame(table(spark, sf, "events"), "e").keep(named("user_id") > 0)
    per = e.bundle("user_id").each("group", m=bcount("e")).named("per").keep(named("m") > 1)
    program = per.bundle("m").each("group", k=bcount("per"))
    assert boundaries(program.node) == 2 and boundaries(program.sort("group").node) == 4
    after, before = stages(program.node, "after"), stages(program.node, "before")
    assert [s.boundary for s in after] == ["gather", "gather"]
    assert after[0].map_ops == ["scan", "keep"] and after[0].reduce_ops == ["each", "keep"] and after[1].map_ops == []
    assert before[0].reduce_ops == [] and before[1].map_ops == ["each", "keep"] and before[1].reduce_ops == ["each"]


def test_sorted_ranges(spark, sf):
    from bagflow.views import table

    li = table(spark, sf, "lineitem")
    assert 1.0 <= range_balance(li, ["l_extendedprice"], 8) < 2.0
    few_values = table(spark, sf, "events")
    assert range_balance(few_values, ["event_type"], 16) > range_balance(few_values, ["event_type", "event_id"], 16)
    explicit = sorted_by_bounds(li.select("l_extendedprice"), [F.col("l_extendedprice")], [F.col("l_extendedprice").asc()], 6)
    got = [r[0] for r in explicit.collect()]
    assert got == sorted(got) and len(got) == li.count() and explicit.rdd.getNumPartitions() == 6


def test_measures(spark, sf):
    from bagflow.views import results, revenue

    a, b = results(spark, sf).to_frame(), revenue(spark, sf).to_frame()
    assert measures.join_blowup(a, b, "query_key") == pytest.approx(8931 / 2500)
    assert measures.group_sizes(b, "query_key")[0] <= 30
    grouped = b.groupBy("query_key").agg(F.sum("cents"))
    bags = b.groupBy("query_key").agg(F.collect_list("cents"))
    assert 0 < measures.combiner_ratio(grouped, 1500) <= 1
    assert measures.shuffle_bytes(bags) > 0


# ---- sources and sinks

def test_text_round_trips(spark, tmp_path):
    rows = spark.createDataFrame([(1, "a b", None), (2, "", "z")], "i int, s string, t string")
    r = from_frame(rows)
    r.write_bag(str(tmp_path / "tsv"))
    back = read_bag(spark, str(tmp_path / "tsv"), fields="i:int, s, t")
    assert back.to_frame().where("i = 1").first().s == "a b" and read_bag(spark, str(tmp_path / "tsv")).to_frame().columns == ["_0", "_1", "_2"]
    with pytest.raises(Exception):
        r.write_bag(str(tmp_path / "tsv"))
    r.write_bag(str(tmp_path / "own"), using=lambda t: f"{t['i']}/{t['s']}")
    parse = lambda line: [tuple(line.split("/"))]
    assert {tuple(x) for x in read_bag(spark, str(tmp_path / "own"), fields="i, s", using=parse).to_frame().collect()} == {("1", "a b"), ("2", "")}


def test_nested_round_trip_and_refusal(spark, tmp_path):
    r = from_frame(spark.createDataFrame([("k", [(1, "x")], {"a": 1})], "k string, b array<struct<i:int,s:string>>, m map<string,int>"))
    with pytest.raises(BuildError):
        r.write_bag(str(tmp_path / "t"))
    r.write_bag(str(tmp_path / "n"), format="nested")
    assert read_bag(spark, str(tmp_path / "n"), format="nested").to_frame().collect() == r.to_frame().collect()
    r.write_bag(str(tmp_path / "j"), flatten="json")
    for form in ("json", "orc"):
        from_frame(spark.range(3)).write_bag(str(tmp_path / form), format=form)
        assert read_bag(spark, str(tmp_path / form), format=form).to_frame().count() == 3


def test_ragged_lines(spark, tmp_path):
    (tmp_path / "r.tsv").write_text("a\tb\nc\n")
    assert {tuple(x) for x in read_bag(spark, str(tmp_path / "r.tsv"), fields="x, y").to_frame().collect()} == {("a", "b"), ("c", None)}
    assert read_bag(spark, str(tmp_path / "r.tsv"), ragged="variant").to_frame().count() == 2


def test_own_data_source(spark, tmp_path):
    from bagflow.sources.line_format import PairLines

    spark.dataSource.register(PairLines)
    df = spark.createDataFrame([("1", "x"), ("2", None)], "a string, b string")
    df.write.format("pairs").mode("append").option("path", str(tmp_path / "p")).save()
    back = spark.read.format("pairs").schema("a string, b string").option("path", str(tmp_path / "p")).load()
    assert bag(back) == bag(df)


# ---- others

def test_unions_of_ragged_bags(spark):
    a = from_frame(spark.createDataFrame([(1, "x")], "i int, s string"))
    b = from_frame(spark.createDataFrame([(2,)], "i int"))
    assert bag(union_all(a, b, ragged="pad").to_frame()) == Counter({(1, "x"): 1, (2, None): 1})
    tagged = union_all(a, b, ragged="variant").dedup()
    assert tagged.to_frame().count() == 2
    assert cross(a, b, a).to_frame().count() == 1


def test_cogroup_function_sees_empty_bags(spark):
    a, b = two(spark, [(1, 5), (None, 6)], [(2, "x"), (None, "y")])
    got = cogroup_apply([a.by("k"), b.by("k")], lambda key, bags: [(key[0], len(bags[0]), len(bags[1]))], "k int, n long, m long")
    assert bag(got.to_frame()) == Counter([(1, 1, 0), (2, 0, 1), (None, 1, 1)])


def test_inner_flags(spark):
    a, b = two(spark, [(1, 5), (3, 6)], [(2, "x"), (3, "y")])
    g = gather(a.by("k"), b.by("k"), inner=(True, False))
    want = {1, 3}
    assert {r.group for r in g.to_frame().collect()} == want == {r[0] for r in g.each("group", n=bcount("a")).to_frame().collect()}


def test_shared_functions():
    f = add("test_only", fn("int")(lambda x: x))
    assert get("test_only") is f and add("test_only", f) is f
    with pytest.raises(ValueError):
        add("test_only", fn("int")(lambda x: x))


def test_item_and_sizes():
    assert Item().name_of.name == "name_of" and Item()[1].place == 1
    assert Decimal(1) + random.Random(0).randrange(1) == 1


def test_external_processes_stream_and_tell_their_status(spark):
    from bagflow.functions import external_fn

    df = spark.range(40).repartition(8).where("id < 3")  # most partitions are empty or hold no match
    assert sorted(r.id for r in external_fn(["awk", '/"id": [12]}/'], df, "id long").collect()) == [1, 2]
    assert external_fn(["grep", "nothing"], df, "id long", ok=(0, 1)).count() == 0
    with pytest.raises(Exception, match="status 1"):
        external_fn(["grep", "nothing"], df, "id long").count()


def test_sorted_ranges_of_any_key_and_direction(spark):
    rows = spark.createDataFrame([(f"n{k * 7919 % 500:04d}", k) for k in range(500)] + [(None, 900)], "s string, k int")
    for desc in (False, True):
        order = [F.col("s").desc() if desc else F.col("s").asc()]
        made = sorted_by_bounds(rows, [F.col("s")], order, 5, desc)
        got = [r.s for r in made.collect()]
        assert got == [r.s for r in rows.orderBy(*order).collect()] and made.rdd.getNumPartitions() == 5
    assert sorted_by_bounds(rows.limit(0), [F.col("s")], [F.col("s")], 3).count() == 0


def test_sorted_and_distinct_bags_pass_by(spark):
    from bagflow.operators.groups import sorted_apply

    rows = spark.createDataFrame([(k % 3, -k, "x") for k in range(60)] * 2, "k int, v int, t string")
    firsts = lambda key, ts: [(key[0], next(ts)[0], 1 + sum(1 for _ in ts))]
    assert bag(sorted_apply(rows, ["k"], ["v"], firsts, "k int, v int, n long")) == Counter([(0, -57, 40), (1, -58, 40), (2, -59, 40)])
    assert bag(sorted_apply(rows, ["k"], ["v"], firsts, "k int, v int, n long", distinct=True)) == Counter([(0, -57, 20), (1, -58, 20), (2, -59, 20)])


def test_combiner_lasts_over_batches(spark, monkeypatch):
    from bagflow.operators import groups

    monkeypatch.setattr(groups, "COMBINED", 3)
    r = from_frame(spark.range(1000).select((F.col("id") % 10).alias("k"), F.lit(1).alias("v"), F.lit("unread").alias("w")))
    got = map_reduce(r, lambda t: [(t["k"], t["v"])], lambda k, vs: [(k, sum(vs))], "k long, n long", key_type="long", combiner=lambda a, b: a + b, fields=["k", "v"])
    assert bag(got.to_frame()) == Counter((k, 100) for k in range(10))


def test_columns_form_of_algebraic_functions_is_partial(spark):
    from bagflow.functions import AlgebraicColumns

    df = spark.createDataFrame([(k % 3, float(k)) for k in range(30)], "k int, v double")
    mean = AlgebraicColumns(lambda v: {"n": F.count(v), "s": F.sum(v)}, lambda n, s: s / n)
    assert "partial_sum" in plan_of(mean.over(df, "k", "v")) and {r.k: r.value for r in mean.over(df, "k", "v").collect()} == {0: 13.5, 1: 14.5, 2: 15.5}


def test_text_and_binary_files(spark, tmp_path):
    (tmp_path / "a.txt").write_text("one\ntwo\n")
    assert {tuple(x) for x in read_bag(spark, str(tmp_path / "a.txt"), format="text").to_frame().collect()} == {("one",), ("two",)}
    assert read_bag(spark, str(tmp_path / "a.txt"), format="binary").to_frame().count() == 1


def test_placements_of_any_program_agree(spark, sf):
    from bagflow.plans.stages import placed
    from bagflow.views import table

    per = from_frame(table(spark, sf, "events"), "e").bundle("user_id").each(named("user_id").alias("u"), m=bcount("e")).named("per").keep(named("m") > 1)
    program = per.bundle("m").each(named("m").alias("m"), k=bcount("per"))
    assert bag(placed(program, "after")) == bag(placed(program, "before")) == bag(program.to_frame())
    with pytest.raises(ValueError):
        placed(program, "elsewhere")
