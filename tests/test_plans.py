"""Kernels inside buckets against each other, the choice of a plan, cut lookup, and late events in several batches."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from chronoagg.operators import stepfn, sweep
from chronoagg.operators.model import avg, count, max_, min_, normalise, sum_
from chronoagg.plans import planner
from chronoagg.streaming import streams


def rows_of(seed, n=25):
    r = np.random.default_rng(seed)
    s = r.integers(0, 20, n)
    return s, s + r.integers(1, 15, n), r.integers(-5, 6, n)


def by_hand(s, e, v, op):
    grid = sorted({*s.tolist(), *e.tolist()})
    out = []
    for b, f in zip(grid, grid[1:]):
        own = v[(s <= b) & (e >= f)]
        if len(own):
            x = int(own.max() if op == "max" else own.sum())
            if out and out[-1][1] == b and out[-1][2] == x:
                out[-1] = (out[-1][0], f, x)
            else:
                out.append((b, f, x))
    return out


@pytest.mark.parametrize("op, name", [*(("max", k) for k in stepfn.KERNELS), *(("+", k) for k in stepfn.ADDING)])
def test_kernels_give_the_same_step_function(op, name):
    for seed in range(60):
        s, e, v = rows_of(seed)
        if name in ("paint", "two_heap"):
            got = stepfn.KERNELS[name](s, e, v)
        else:
            got = (stepfn.KERNELS if op == "max" else stepfn.ADDING)[name](s, e, v, op=op)
        assert list(zip(*(x.tolist() for x in got.rows()))) == by_hand(s, e, v, op)


def test_lookup_over_many_uneven_cuts(spark):
    cuts = sorted(np.random.default_rng(3).choice(5000, 300, replace=False).tolist())
    got = spark.range(-3, 5003).select("id", sweep.locate(F.col("id"), cuts).alias("b")).collect()
    assert [r.b for r in got] == np.searchsorted(cuts, [r.id for r in got], "right").tolist()


def frame(spark, n=400, groups=3, span=60):
    r = np.random.default_rng(5)
    s = r.integers(0, span, n)
    rows = [(int(a), int(a + b), int(c), int(g)) for a, b, c, g in zip(s, r.integers(1, 20, n), r.integers(-9, 10, n), r.integers(0, groups, n))]
    return spark.createDataFrame(rows, "s long, e long, v long, g long")


def test_every_plan_has_the_rows_of_the_tally(spark):
    df = frame(spark)
    aggs = [count(name="n"), sum_("v", "t"), avg("v", "m")]
    for by in ((), ("g",)):
        want = sorted(map(tuple, planner.temporal_aggregate(df, "s", "e", aggs, by, method="tally").collect()))
        for kw in ({}, {"large": 100}, {"method": "step_merge"}, {"method": "bucket", "inner": "point_tree", "n_buckets": 3}, {"method": "step_merge", "large": 100}):
            assert sorted(map(tuple, planner.temporal_aggregate(df, "s", "e", aggs, by, **kw).collect())) == want


def test_the_default_plan_is_the_one_explained(spark):
    few, many = frame(spark, 400, span=2_000), frame(spark, 3000, span=60)
    for df, aggs, want in ((few, [count(name="n")], "tally"), (many, [count(name="n")], "dense"), (few, [max_("v", "hi"), min_("v", "lo")], "step_merge")):
        rows, _ = normalise(df, "s", "e", aggs)
        assert planner.explain_choice(rows, aggs)["method"] == want
        other = "tally" if want != "step_merge" else "dyadic"
        got, same = (sorted(map(tuple, planner.temporal_aggregate(df, "s", "e", aggs, **kw).collect())) for kw in ({}, {"method": other}))
        assert got == same
    empty = few.filter("s < 0")
    assert planner.temporal_aggregate(empty, "s", "e", [count(name="n")]).count() == 0
    assert planner.temporal_aggregate(empty, "s", "e", [max_("v", "hi")], ["g"]).count() == 0


def test_step_merging_adds_whole_numbers_only(spark):
    df = frame(spark).withColumn("v", F.col("v") / 4.0)
    with pytest.raises(TypeError):
        planner.temporal_aggregate(df, "s", "e", [sum_("v", "t")], method="step_merge")


def test_dense_counters_refuse_too_many_groups(spark, monkeypatch):
    from chronoagg.operators import dense

    monkeypatch.setattr(dense, "MOST_INSTANTS", 150)
    with pytest.raises(ValueError):
        planner.temporal_aggregate(frame(spark), "s", "e", [count(name="n")], ["g"], method="dense", domain=(0, 100))


def test_late_events_find_their_place_in_live_states(spark, tmp_path):
    """Files are batches: an event half an hour late under a watermark of one hour splits the stretch it falls in."""
    day = 1_700_000_000_000_000
    minutes = lambda *at: [(i, 7, f"e{m}", day + m * 60_000_000) for i, m in enumerate(at)]
    import time

    for part, at in enumerate(((0, 300), (270, 310), (600,), (100, 610))):
        df = spark.createDataFrame(minutes(*at), "event_id long, user_id long, event_type string, ts long")
        df.select("event_id", "user_id", "event_type", F.timestamp_micros("ts").alias("at")).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
        time.sleep(1.1 if part < 3 else 0)
    source = spark.readStream.schema("event_id long, user_id long, event_type string, at timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events"))
    got = streams.replayed(streams.live_states(source), "late-states").collect()
    want = [(0, 270, "e0"), (270, 300, "e270"), (300, 310, "e300")]  # 100 is behind the watermark; 600 and 610 are not passed
    assert sorted(((r.begin - day) // 60_000_000, (r.end - day) // 60_000_000, r.event_type) for r in got) == want
