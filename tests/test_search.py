"""All searches give the exhaustive answer, whatever the cut, threshold or queue."""

import numpy as np
import pytest

from warpscan.functions import kernels as k
from warpscan.operators import portions, queue, search
from warpscan.operators.cascade import Cascade
from warpscan.plans import costmodel, metrics, planner


def frame(spark, x, name="s"):
    return spark.createDataFrame([(name, i + 1, float(v)) for i, v in enumerate(x)], "series_id string, pos long, x double")


def brute(x, q, **o):
    w = np.lib.stride_tricks.sliding_window_view(np.asarray(x, float), len(q))
    d = k.warp_batch(w, np.asarray(q, float), **o)
    i = int(np.argmin(d))
    return i + 1, float(d[i])


@pytest.fixture(scope="module")
def walk():
    rng = np.random.default_rng(5)
    x = np.round(np.cumsum(rng.normal(size=700)), 2)
    return x[:-24], x[-24:]


def first(result):
    (r,) = result.matches.collect()
    return r.start, pytest.approx(r.distance)


def test_every_method_agrees(spark, walk):
    x, q = walk
    want = brute(x, q)
    blocks = portions.blocks(frame(spark, x), 24, 100).cache()
    qs = [("q", q.tolist())]
    runs = [search.exhaustive(blocks, qs), search.serial(blocks, qs, chunk=7)]
    runs += [search.portioned(blocks, qs, bsf=b, round_size=30, chunk=16, wave_blocks=2) for b in ("private", "shared", "seeded", "rounds", "waves", None)]
    runs += [search.split(blocks, qs, a, chunk=50) for a in (0, 0.3, 1)] + [search.split(blocks, qs, 0.4, transfer_points=k) for k in (1, 30, 5000)]
    runs += [search.native(blocks, qs, workers=2, bsf="shared"), search.portioned(blocks, qs, program="diagonal", prefetch=True), search.portioned(blocks, qs, cascade=Cascade(early=True)), search.best(blocks, qs)]
    runs += [search.queued(blocks, qs, capacity=c, chunk=33) for c in (1, 10, 10**6)]
    runs += [search.queued(blocks, qs, refine="exchange", payload=p, max_candidates=20, capacity=8, queue_order="lb") for p in ("contrib", "points", "ref")]
    for on_full in ("inline", "wait", "spill"):
        for busy in (None, lambda wave: True, lambda wave: False):
            runs.append(search.queued(blocks, qs, refine="exchange", on_full=on_full, busy=busy, max_candidates=15, wave_blocks=2, chunk=40, seeds=0))
    for r in runs:
        assert first(r) == want, r.method
        s = {x.stage: x.windows for x in metrics.by_stage(r.stats).collect()}
        assert sum(s.get(e, 0) for e in metrics.ENDS) == len(x) - 23, (r.method, s)
        assert metrics.exact(r.matches, runs[0].matches).first().exact
        r.release()


def test_a_full_queue_and_a_busy_side(spark, walk):
    """The three policies differ in what they do and not in the answer."""
    x, q = walk
    blocks = portions.blocks(frame(spark, x), 24, 50).cache()
    got = {}
    for on_full in ("inline", "wait", "spill"):
        r = search.queued(blocks, [("q", q.tolist())], refine="exchange", on_full=on_full, busy=lambda wave: True, max_candidates=10, wave_blocks=4, chunk=20, seeds=0)
        got[on_full] = {s.stage: s.windows for s in metrics.by_stage(r.stats).collect()}
    assert got["inline"]["inline"] > 0 and got["inline"]["inline_batches"] > 0 and "waits" not in got["inline"]
    assert "inline" not in got["wait"] and got["wait"]["waits"] > 0 and got["wait"]["flushes"] > got["spill"]["flushes"]
    assert got["spill"]["spilled_batches"] > 0 and got["spill"]["flushes"] == 2 and "inline" not in got["spill"]


def test_queries_of_different_lengths(spark):
    rng = np.random.default_rng(8)
    x = np.round(rng.normal(size=300), 2)
    a, b = x[50:54], x[100:140]
    blocks = portions.blocks(frame(spark, x), 40, 64).cache()
    both = [("a", a.tolist()), ("b", b.tolist())]
    alone = search.local_best(blocks, both[:1], 1.5).collect()
    mixed = [r for r in search.local_best(blocks, both, 1.5).collect() if r.query_id == "a"]
    assert len(alone) > 1 and sorted(alone) == sorted(mixed)
    end = [("a", x[-4:].tolist()), ("b", b.tolist())]
    got = {r.query_id: r.start for r in search.exhaustive(blocks, end, last_window="drop").matches.collect()}
    assert got == {"a": brute(x[:-1], x[-4:])[0], "b": 101}
    assert {(r.query_id, r.start) for r in search.ties(blocks, both).collect()} == {("a", 51), ("b", 101)}


def test_many_series_need_no_driver(spark):
    rng = np.random.default_rng(3)
    rows = [(f"s{s}", i + 1, float(v)) for s in range(12) for i, v in enumerate(np.cumsum(rng.normal(size=40)))]
    blocks = portions.blocks(spark.createDataFrame(rows, "series_id string, pos long, x double"), 6, 16).cache()
    q = [("q", rng.normal(size=6).tolist())]
    want = sorted(map(tuple, search.exhaustive(blocks, q, scope="series").matches.collect()))
    for r in (search.portioned(blocks, q, scope="series"), search.portioned(blocks, q, scope="series", bsf="seeded"), search.queued(blocks, q, scope="series", refine="exchange", wave_blocks=1), search.queued(blocks, q, scope="series")):
        assert sorted(map(tuple, r.matches.collect())) == want


def test_transfer_pieces_cover_the_side(spark, walk):
    x, q = walk
    blocks = portions.blocks(frame(spark, x), 24, 100)
    pieces = portions.recut(blocks, 30, 23)
    assert sorted(r.first_pos for r in pieces.collect()) == sorted(a for b in range(0, len(x), 100) for a in range(b + 1, min(b + 100, len(x)) + 1, 30))
    sent = [metrics.by_stage(search.split(blocks, [("q", q.tolist())], 1, transfer_points=k).stats).where("stage = 'sent'").first().windows for k in (10, 50, 1000)]
    assert sent[0] > sent[1] > sent[2] >= len(x)  # short transfers send more overlap


def test_early_sums_stop_the_same_windows(spark, walk):
    x, q = walk
    blocks = portions.blocks(frame(spark, x), 24, 1000)
    counts = [sorted(map(tuple, metrics.by_stage(search.serial(blocks, [("q", q.tolist())], band=2, cascade=Cascade(early=e)).stats).collect())) for e in (False, True)]
    assert counts[0] == counts[1]


def test_workload_blocks_are_cut_once_and_lie_close(spark, sf, monkeypatch):
    """What a workload searches is what the target's own cutting gives, in no more partitions than blocks or cores need, from points made once."""
    from warpscan.plans import carriers, workloads

    for name in ("WALK", "SMOOTH", "REV"):
        points, made = workloads.SERIES[name](spark, sf), spark.sparkContext.accumulator(0)
        target, q = carriers.tail(points, 16)
        want = sorted(map(tuple, carriers.block_frame(target, 16).collect()))

        def counted(batches, made=made):
            for b in batches:
                made.add(b.num_rows)
                yield b

        monkeypatch.setitem(workloads.SERIES, name, lambda s, d, points=points, counted=counted: points.mapInArrow(counted, points.schema))
        blocks, queries = workloads.task(spark, sf, name, 16)
        assert queries == [("tail", q)] and sorted(map(tuple, blocks.select("series_id", "block_id", "first_pos", "n_own", "vals").collect())) == want
        assert blocks.rdd.getNumPartitions() <= 4
        assert made.value == carriers.size_of(points)
        blocks.unpersist()


def test_blocks_of_a_shorter_series(spark, walk):
    x, _ = walk
    blocks = portions.blocks(frame(spark, x), 24, 50)
    for last in (len(x), len(x) - 1, 101, 100, 60, 50, 1, 0, -3):
        want = portions.blocks(frame(spark, x).where(f"pos <= {last}"), 24, 50)
        got = portions.ended(portions.dealt(blocks, 7, 2), last)
        assert sorted(map(tuple, got.select(want.columns).collect())) == sorted(map(tuple, want.collect()))
    assert len({r.p for r in portions.dealt(blocks, 8, 2).selectExpr("spark_partition_id() p").collect()}) == 4


def test_workloads(spark, sf):
    from warpscan.plans import workloads

    rows = workloads.run(spark, sf, "W3", workloads.Grid((8,), 8, (10,), cores=2)).collect()
    assert {r.profile for r in rows} == {"plain", "banded"} and all(r.seconds > 0 and r.speedup > 0 for r in rows)
    for key in {(r.series, r.n, r.profile) for r in rows}:
        own = [r for r in rows if (r.series, r.n, r.profile) == key]
        assert len({(r.start, round(r.distance, 6), r.windows) for r in own}) == 1
        assert own[0].speedup == 1.0 and own[0].method == "portioned"
    for name in workloads.NAMES:
        assert len({(x.series, x.n, x.method, x.option) for x in workloads.cells(name)}) == len(workloads.cells(name))
    with pytest.raises(ValueError):
        workloads.cells("W0")


def test_portions_cover_each_start_once():
    for total in range(1, 30):
        for parts in range(1, 9):
            for n in range(1, total + 1):
                starts = [s for p in portions.plan(total, n, parts) for s in range(p.start, p.start + p.length - n + 1)]
                assert sorted(starts) == list(range(1, total - n + 2)), (total, parts, n)


def test_cut_matches_plan(spark):
    x = np.arange(50.0)
    for n, parts in ((4, 5), (12, 7), (1, 3)):
        got = {(r.block_id, r.first_pos, len(r.vals)) for r in portions.cut(frame(spark, x), n, parts).collect() if len(r.vals) >= n}
        assert got == {(p.k, p.start, p.length) for p in portions.plan(50, n, parts)}
        assert {tuple(r) for r in portions.plan_frame(spark, 50, n, parts).collect()} == got


def test_edges(spark):
    x = np.full(40, 3.0)
    blocks = portions.blocks(frame(spark, x), 40, 16)
    assert first(search.portioned(blocks, [("q", [3.0, 3.0])])) == (1, 0.0)  # ties: the first start
    assert search.ties(blocks, [("q", [3.0, 3.0])]).count() == 39
    assert first(search.queued(blocks, [("q", [5.0])])) == (1, 2.0)
    assert first(search.portioned(blocks, [("q", [3.0] * 40)])) == (1, 0.0)
    assert search.portioned(blocks, [("q", [3.0] * 41)]).matches.count() == 0
    assert first(search.portioned(blocks, [("q", [1.0, 2.0])], norm="z", cost="sq")) == (1, 2.0)
    empty = portions.blocks(frame(spark, []), 4, 16)
    for r in (search.exhaustive(empty, [("q", [1.0])]), search.portioned(empty, [("q", [1.0])], bsf="rounds"), search.queued(empty, [("q", [1.0])], refine="exchange"), search.split(empty, [("q", [1.0])], 0.5)):
        assert r.matches.count() == 0
    assert search.top_k(empty, [("q", [1.0])], 2).count() == 0


def test_top_k_within_local(spark, walk):
    x, q = walk
    w = np.lib.stride_tricks.sliding_window_view(x, 24)
    d = k.warp_batch(w, q)
    blocks = portions.blocks(frame(spark, x), 24, 128)
    left, want = d.copy(), []
    for _ in range(3):
        i = int(np.argmin(left))
        want.append((i + 1, round(float(left[i]), 6)))
        left[max(0, i - 23) : i + 24] = np.inf
    got = [(r.start, round(r.distance, 6)) for r in search.top_k(blocks, [("q", q.tolist())], 3, 23).orderBy("rank").collect()]
    assert got == want
    eps = float(np.sort(d)[20])
    assert {r.start for r in search.within(blocks, [("q", q.tolist())], eps).collect()} == set((np.flatnonzero(d <= eps) + 1).tolist())
    local = {i + 1 for i in np.flatnonzero(d < eps) if all((d[i], i) <= (d[j], j) for j in range(max(0, i - 23), min(len(d), i + 24)))}
    assert {r.start for r in search.local_best(blocks, [("q", q.tolist())], eps).collect()} == local


def test_cascade_refuses_unknown_bounds():
    with pytest.raises(ValueError):
        Cascade(("nonsense",))


def test_fixed_numbers():
    assert queue.capacity(61 - 1, 4, 10) == 2400
    assert costmodel.peak_total() == 1447.0
    assert round(costmodel.scale_runtime(1, 77.8, 1430), 4) == 0.0544
    assert round(costmodel.scale_runtime(1, 65, 990), 4) == 0.0657
    assert metrics.overlap(1000, 11, 5) == 0.04


def test_planner_keeps_blocks_longer_than_queries():
    c = planner.choose(10**9, 1024, 3, 64, 1 << 30, 0.01)
    assert c.block_points >= 10 * 1024 and c.refine == "fused" and c.queue == 2560
    assert planner.choose(5000, 128, 1, 8, 1 << 30, 0.9).block_points >= 1280
    assert [planner.choose(10**9, 64, 1, 8, 1 << 30, 0.0, blocks=b).bsf for b in (8, 100, 10_000)] == ["shared", "seeded", "waves"]


def test_queue_room():
    q = queue.LocalQueue(5)
    assert not q.push("a", 3) and q.room() == 2 and q.push("b", 2) and q.room() == 0
    assert q.drain() == ["a", "b"] and q.room() == 5


def test_plan_has_no_global_window_or_product(spark, sf):
    from warpscan import registry

    plan = registry.flagship(spark, sf)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    assert "ReadSchema: struct<event_id:bigint,ts:timestamp_ntz,value:double>" in plan


def test_rounds_take_few_jobs_and_keep_the_threshold_of_each_round(spark):
    from warpscan.sources import series

    blocks = portions.blocks(series.walk(spark, 6000, seed=5), 8, 1500).persist()
    q = [("a", [0.1 * i for i in range(8)]), ("b", [-3.0] * 8)]
    got = search.portioned(blocks, q, bsf="rounds", round_size=20, chunk=1)
    assert len(got.held) <= 5  # of 75 rounds
    # plain computation: a window's threshold is the least distance of its block before it and of all blocks' earlier rounds
    vals = {r.block_id: (r.first_pos, r.n_own, np.array(r.vals)) for r in blocks.collect()}
    for name, values in q:
        plan = k.prepare(name, values)
        w = {b: np.lib.stride_tricks.sliding_window_view(v, 8)[:own] for b, (_, own, v) in vals.items()}
        d = {b: k.warp_batch(x, plan.q, "abs", None) for b, x in w.items()}
        rounds = [min(x[r * 20 : (r + 1) * 20].min(initial=np.inf) for x in d.values()) for r in range(75)]
        counts = dict.fromkeys(("endpoints", "envelope", "swapped", "exact"), 0)
        for b, x in w.items():
            l1, l2 = k.endpoints(x, plan.q, "abs"), k.outside(x, plan.lower, plan.upper, "abs").sum(1)
            l3 = k.outside(plan.q, *k.Windows.of(vals[b][2], 8, len(vals[b][2]), "none").data_envelope(plan.r, np.arange(len(x))), "abs").sum(1)
            for i in range(len(x)):
                bar = k.slack(min([np.inf, *rounds[: i // 20], *d[b][i // 20 * 20 : i]]))
                counts["endpoints" if l1[i] > bar else "envelope" if l2[i] > bar else "swapped" if l3[i] > bar else "exact"] += 1
        assert {r.stage: r.w for r in got.stats.where(f"query_id = '{name}'").groupBy("stage").agg({"windows": "sum"}).withColumnRenamed("sum(windows)", "w").collect()} == counts
        assert abs(got.matches.where(f"query_id = '{name}'").first().distance - min(rounds)) < 1e-9
    blocks.unpersist()


def test_windows_looked_at_together_end_as_one_by_one():
    from warpscan.operators.cascade import exact

    rng = np.random.default_rng(3)
    vals = np.cumsum(rng.normal(size=700))
    for early, stages in ((False, ("endpoints", "envelope", "swapped")), (True, ("endpoints", "envelope", "swapped")), (False, ("swapped",)), (False, ())):
        cascade, plan = Cascade(stages, early=early), k.prepare("q", vals[300:316] + rng.normal(size=16), band=2)
        windows = k.Windows.of(vals, 16, 700, "none")
        limit, want, places = np.inf, dict.fromkeys(stages, 0), []
        for i in range(windows.count):
            at, _, _, _, stopped = cascade.run(windows, plan, i, i + 1, limit)
            want = {s: want[s] + stopped[s] for s in stages}
            places += at.tolist()
            limit = min([limit, *exact(windows, plan, at, limit)])
        at, d, counts = cascade.in_order(windows, plan, 0, windows.count, np.inf)
        assert (at.tolist(), counts, d.min()) == (places, want, limit)


def test_measured_bounds_are_those_of_the_native_forms(spark):
    from pyspark.sql import functions as F

    from warpscan.functions import bounds
    from warpscan.plans import carriers
    from warpscan.sources import series

    blocks = portions.blocks(series.walk(spark, 500), 12, 90)
    values = [float(i % 5) for i in range(12)]
    got = search.measured(blocks, [("q", values)], band=2)
    w, q = F.col("w"), carriers.as_array(values)
    native = carriers.windows(blocks, 12).select("start", bounds.endpoints(w, q).alias("a"), bounds.envelope_lb(w, q, 2).alias("b"), bounds.envelope_lb_swapped(w, q, 2).alias("c"))
    rows = got.join(native, "start").collect()
    assert len(rows) == 489
    for r in rows:
        assert np.allclose((r.endpoints, r.envelope, r.swapped), (r.a, r.b, r.c))
        assert max(r.endpoints, r.envelope, r.swapped) <= r.distance + 1e-9


def test_plans_do_not_grow_with_the_number_of_stops(spark):
    from warpscan.sources import series

    blocks = portions.blocks(series.walk(spark, 1500), 8, 500).persist()
    q = [("q", [50.0 + i for i in range(8)])]
    got = search.queued(blocks, q, refine="exchange", on_full="wait", max_candidates=4, chunk=100, seeds=0, wave_blocks=3)
    assert got.matches.first().distance == search.exhaustive(blocks, q).matches.first().distance
    assert len(got.held) > 6 and got.raw._jdf.queryExecution().analyzed().toString().count("LeftSemi") <= len(got.held)
    got.release()
    blocks.unpersist()


def test_waiting_for_full_queues_takes_few_jobs(spark):
    """Each chunk of noise fills a queue; what the pruner hands over, and the answer, are whole at any number of stops."""
    rng = np.random.default_rng(6)
    x = np.round(rng.uniform(0, 100, 900), 2)
    blocks = portions.dealt(portions.blocks(frame(spark, x), 8, 225), 4, 1).persist()
    qs = [("a", rng.uniform(0, 100, 8).tolist()), ("b", rng.uniform(0, 100, 8).tolist())]
    want = sorted(map(tuple, search.exhaustive(blocks, qs).matches.collect()))
    for payload in ("points", "ref"):
        got = search.queued(blocks, qs, refine="exchange", on_full="wait", payload=payload, max_candidates=4, chunk=10, seeds=0, wave_blocks=4)
        assert sorted(map(tuple, got.matches.collect())) == want
        for q in ("a", "b"):
            s = {r.stage: r.windows for r in metrics.by_stage(got.stats.where(f"query_id = '{q}'")).collect()}
            assert sum(s.get(e, 0) for e in metrics.ENDS) == 893 and "inline" not in s
            assert s["flushes"] > 60
        assert len(got.held) <= 16  # some 45 queues a task
        got.release()
    blocks.unpersist()


def test_a_waiting_pruner_puts_out_the_same_whichever_side_is_faster(monkeypatch):
    """Spark may make a task's rows again, and goes on where it stopped the first time."""
    import time

    import pyarrow as pa

    rng = np.random.default_rng(4)
    vals = rng.normal(size=900)
    batch = pa.RecordBatch.from_pylist([{"series_id": "s", "block_id": 0, "first_pos": 1, "n_own": 900, "vals": vals.tolist()}])
    scan = search.Scan([k.prepare("q", rng.normal(size=12))], chunk=20)
    quick, outs = search._Refiner.take, []
    for slow in (0, 0.02):
        monkeypatch.setattr(search._Refiner, "take", lambda self, b, slow=slow: (time.sleep(slow), quick(self, b))[1])
        outs.append([r for b in search._prune_waiting([batch], scan, "points", 10, 6) for r in b.to_pylist() if r["stage"] != "waits"])
    assert outs[0] == outs[1]
    (stop,) = [r["start"] for r in outs[0] if r["stage"] == "resume"]
    ends = [r["windows"] for r in outs[0] if r["stage"] in metrics.ENDS]
    assert sum(ends) + sum(r["lb"] is not None for r in outs[0]) == stop - 1  # all windows before the stop, and no other
