"""Programs, example data, streams, text front end, external functions, baselines."""

import pytest
from pyspark.sql import functions as F

from bagflow import baselines
from bagflow.exprs import BuildError, bcount, named
from bagflow.plans.program import Program
from bagflow.relation import equi, from_frame
from bagflow.sandbox.session import Sandbox, key_bucket_sample, naive_sandbox, sandbox, surfers
from bagflow.streaming import events as stream
from bagflow.views import table


@pytest.fixture(scope="module")
def box(spark, sf):
    return sandbox(surfers(spark, sf), k=3, seed=1)


def test_example_data_show_every_class(box):
    assert box.verify() and box.consistency() == 1.0
    assert box.completeness() == 1.0 and box.unreachable == []
    assert 0 < box.conciseness() <= 1 and box.realism() == 1.0 and box.value_realism() == 1.0
    assert sum(len(v) for v in box.sources.values()) <= 20
    text = box.show()
    assert "### high" in text and "| group | n | tenths |" in text


def test_naive_samples_show_less(spark, sf, box):
    assert naive_sandbox(surfers(spark, sf), 0.01, 3).completeness() < box.completeness()


def test_synthetic_tuples_fill_what_data_lack(spark):
    p = Program(t=from_frame(spark.createDataFrame([(k, "a") for k in range(5)], "k int, s string"), "t"))
    p.step("some", lambda e: e["t"].keep(named("s") == "b"))
    got = sandbox(p, k=2, seed=0)
    assert got.completeness() == 1.0 and len(got.synthetic) == 1 and 0 < got.realism() < 1 and got.value_realism() == 0.5


def test_programs_grow_and_freeze(spark):
    p = Program(t=from_frame(spark.createDataFrame([(k % 3, k) for k in range(9)], "k int, v int"), "t"))
    p.step("groups", lambda e: e["t"].bundle("k").each("group", m=bcount("t")))
    first = sandbox(p, k=2, seed=0)
    p.freeze("groups").step("large", lambda e: e["groups"].keep(named("m") > 1))
    second = first.update(p)
    assert isinstance(second, Sandbox) and second.verify() and second.completeness() == 1.0
    assert '"groups" -> "large"' in p.to_dot()
    with pytest.raises(BuildError):
        p.step("large", lambda e: e["t"])
    with pytest.raises(BuildError):
        p.step("wrong", lambda e: e["t"].each("nothing"))


def test_planted_bug_is_seen(spark):
    visits = spark.createDataFrame([("HTTP://a.org/X", 1), ("http://b.org/y", 2)], "url string, user int")
    pages = spark.createDataFrame([("a.org/x",), ("b.org/y",)], "url string")
    p = Program(visits=from_frame(visits, "visits"), pages=from_frame(pages, "pages"))
    p.step("met", lambda e: equi(e["visits"].by("url"), e["pages"].by("url")))  # urls were not made canonical
    got = sandbox(p, k=2, seed=0)
    assert ("met", "match") in got.unreachable and got.bags["met"] == []


def test_key_buckets_meet(spark, sf):
    o, li = table(spark, sf, "orders"), table(spark, sf, "lineitem")
    a = {r["o_orderkey"] for r in key_bucket_sample(o, ["o_orderkey"], 30, 64, 3, 0)}
    b = {r["l_orderkey"] for r in key_bucket_sample(li, ["l_orderkey"], 30, 64, 3, 0)}
    assert a & b


def test_stream_equals_batch(spark, sf, tmp_path):
    e = table(spark, sf, "events")
    e.repartition(3).write.parquet(str(tmp_path / "events"))
    rel = stream.stream_bag(spark, str(tmp_path / "events"), "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string", files_per_batch=1)
    got = stream.run_available(stream.session_counts(stream.checked(rel), "ts", "user_id", "6 hours", "40 days"), "sessions")
    assert got.count() == 585 and got.agg(F.sum("n")).first()[0] == 1000
    kept = stream.run_available(stream.checked(rel.keep(named("event_type") == "click").each("event_id")), "clicks", mode="append")
    assert kept.count() == e.where("event_type = 'click'").count()
    totals = stream.run_available(stream.running_totals(stream.checked(rel), "user_id", "value"), "totals", mode="update")
    assert totals.groupBy("user_id").agg(F.max("n").alias("n")).agg(F.sum("n")).first()[0] == 1000
    for endless in (rel.sort("ts"), rel.top(3, "ts")):
        with pytest.raises(BuildError):
            stream.checked(endless)


def test_baselines_answer_alike(spark, sf, tmp_path):
    o = table(spark, sf, "orders")
    bags = {r.o_custkey: r.n for r in baselines.materialized_groups(o, "o_custkey", "o_totalprice").collect()}
    block = {r.k: r.n for r in baselines.sql_block(spark, {"o": o}, "SELECT o_custkey AS k, count(*) AS n FROM {o} GROUP BY 1").collect()}
    assert bags == block
    ordered = [r[0] for r in baselines.single_reducer_sort(o.select("o_totalprice"), ["o_totalprice"]).collect()]
    assert ordered == sorted(ordered)
    p = surfers(spark, sf)
    assert baselines.run_prefixes(p.relations())["high"] == 4
    assert baselines.materialize_each_stage(spark, p).count() == 4
