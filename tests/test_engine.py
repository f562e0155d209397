"""DataFrame forms: features, equivalence of the ways to detect, policies, scores, ranks, plans."""

import math
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from switchscan.config import DetectorConfig, FeatureConfig, ScoreConfig, WaitFraction, WaitK, WaitQuantile
from switchscan.operators import batch, contest, disorder, ranking, relational, scoring
from switchscan.operators.features import assign_w1, extract_features, merge_partials, partial_sums, restrict, with_powers
from switchscan.operators.joins import asof_join, band_join
from switchscan.streaming.live import LiveMeter

SF = "/root/testdata/sf0.001"
SF01 = "/root/testdata/sf0.01"
CFG = DetectorConfig()


def rows(df, *order):
    return [tuple(r) for r in df.orderBy(*order).collect()]


def test_power_by_hand(spark):
    same = [(0, i, 3.0, 3.0) for i in range(8)]
    shifted = [(1, i, math.sin(2 * math.pi * i / 8), math.sin(2 * math.pi * (i - 2) / 8)) for i in range(8)]
    f = {r.meter_id: r for r in extract_features(spark.createDataFrame(same + shifted, "meter_id int, i long, v double, c double"), FeatureConfig(size=8)).collect()}
    assert (f[0].p, f[0].s, f[0].q) == (9.0, 9.0, 0.0)
    assert f[1].p == pytest.approx(0, abs=1e-9) and f[1].q == pytest.approx(f[1].s)
    assert all(r.s >= abs(r.p) - 1e-9 and r.q >= 0 for r in f.values())


def test_partial_sums_merge(spark):
    from switchscan.operators.features import assign_w1

    df = assign_w1(spark.range(4000).select(F.lit(0).alias("meter_id"), F.col("id").alias("i"), (F.col("id") % 7).cast("double").alias("v"), (F.col("id") % 5).cast("double").alias("c")))
    whole = rows(with_powers(partial_sums(df)).select("w", "n", "p"), "w")
    merged = merge_partials(partial_sums(df.where("i % 3 = 0")), partial_sums(df.where("i % 3 <> 0")))
    assert rows(with_powers(merged).select("w", "n", "p"), "w") == whole


def test_tails_and_gaps(spark):
    df = spark.range(2500).where("id < 1000 or id >= 2000").select(F.lit(0).alias("meter_id"), F.col("id").alias("i"), F.lit(1.0).alias("v"), F.lit(1.0).alias("c"))
    assert rows(extract_features(df).select("w", "n"), "w") == [(0, 1000)]
    by_id = FeatureConfig(by="id")
    assert rows(extract_features(df, by_id).select("w", "n"), "w") == [(0, 1000), (2, 500)]
    assert rows(extract_features(df, by_id, with_empty=True).select("w", "n", "p"), "w") == [(0, 1000, 1.0), (1, 0, None), (2, 500, 1.0)]
    numbered = rows(extract_features(df, FeatureConfig(by="numbered", tail="emit")).select("w", "n"), "w")
    assert numbered == [(0, 1000), (1, 500)]


@pytest.fixture(scope="module")
def wave(spark):
    from switchscan.sources import fixtures as fx
    from switchscan.sources.scratch import materialize

    return materialize(fx.waveform(spark, SF01, 20), "wave")


@pytest.fixture(scope="module")
def late(spark):
    from switchscan.sources import fixtures as fx
    from switchscan.sources.scratch import materialize

    return materialize(fx.disordered(spark, SF01, 20), "late")


def test_flagship_finds_every_switch(spark):
    import __spark_entry__

    found = __spark_entry__.entry(spark).collect()
    assert len(found) == 10 and all(r.appliance for r in found)
    assert [r.s - r.event_s for r in found] == [2] * 10


def test_chunks_equal_one_run(spark, wave):
    f = extract_features(wave)
    want = rows(batch.detect(f, CFG), "s")
    for chunk in (7, 60, 500):
        assert rows(batch.detect_chunked(f, CFG, chunk), "s") == want


def test_chunks_with_sparse_windows(spark):
    rng = np.random.default_rng(1)
    w = sorted(rng.choice(3000, 400, replace=False).tolist())
    x = [(0, int(k), float(40 * (n // 37 % 2)) + float(rng.uniform(-1, 1)), 0.0) for n, k in enumerate(w)]
    f = spark.createDataFrame(x, "meter_id int, w long, p double, q double")
    cfg = DetectorConfig(scale=1)
    assert rows(batch.detect_chunked(f, cfg, 100), "s") == rows(batch.detect(f, cfg), "s")


def live(samples, policy, cuts):
    meter = LiveMeter(policy, CFG, FeatureConfig(by="id"))
    i, v, c = (np.array([r[k] for r in samples]) for k in range(3))
    out = []
    for part in np.array_split(np.arange(len(i)), cuts):
        meter = LiveMeter(policy, CFG, FeatureConfig(by="id"), state=meter.state())
        out += meter.push(i[part], v[part], c[part])
    return [(w, d, e) for w, d, e, _ in out + meter.finish()]


def test_live_equals_batch_for_any_cut(spark, late):
    samples = [tuple(r) for r in late.orderBy("pos").select("i", "v", "c").collect()]
    for policy in (WaitK(0), WaitK(5), WaitFraction(0.9, 20)):
        want = [r[1:] for r in rows(disorder.detect_disordered(late, policy, CFG), "s")]
        assert live(samples, policy, 1) == want
        assert live(samples, policy, 13) == want


def test_live_quantile_equals_batch(spark, late):
    """For any cut, also inside a step; the answers differ from waiting for the bound."""
    samples = [tuple(r) for r in late.orderBy("pos").select("i", "v", "c").collect()]
    for q, horizon in ((0.99, 5000), (0.95, 20_000)):
        policy = WaitQuantile(q, horizon)
        want = rows(disorder.emit_positions(late, policy).select("w", "frontier"), "w")
        assert want != rows(disorder.emit_positions(late, WaitK(20)).select("w", "frontier"), "w")
        detected = [r[1:] for r in rows(disorder.detect_disordered(late, policy, CFG), "s")]
        for cuts in (1, 13, 700):
            assert live(samples, policy, cuts) == detected
        meter = LiveMeter(policy, CFG, FeatureConfig(by="id"))
        i, v, c = (np.array([r[k] for r in samples]) for k in range(3))
        got = [(w, f) for part in np.array_split(np.arange(len(i)), 13) for w, _, _, f in meter.push(i[part], v[part], c[part])]
        assert got == want[: len(got)] and len(got) > 450 and len(meter.steps) <= horizon // 1000 + 1


def brute_live(samples, policy, cfg, late):
    """Sample by sample from the definition: windows are due when full or passed, late samples change windows still in W2, or are dropped."""
    from switchscan.operators import detector

    seen, w2, dropped, out, top, begin = {}, [], [], [], -1, None

    def power(rows):
        v, c = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
        p, s = (v * c).mean(), np.sqrt((v * v).mean()) * np.sqrt((c * c).mean())
        return [p / cfg.scale, np.sqrt(max(s * s - p * p, 0)) / cfg.scale]

    def answer(w):
        event = None
        if w in seen:
            w2.append(w)
            start, event, _ = detector.step(np.array([power(seen[k]) for k in w2]), 0, len(w2) - 1, cfg)
            event = None if event is None else w2[event.position(cfg.event_pos)]
            del w2[:start]
        out.append((w, event is not None, event))

    for i, v, c in samples:
        w, top = i // 1000, max(top, i)
        low = begin if begin is not None else min([*seen, w])
        if w >= low or begin is None or (late == "repair" and w in w2):
            seen.setdefault(w, []).append((v, c))
        while True:
            low = begin if begin is not None else min(seen)
            if not (len(seen.get(low, [])) >= 1000 or low < top // 1000 - policy.k):
                break
            answer(low)
            begin = low + 1
    for w in range(begin if begin is not None else min(seen), top // 1000 + 1):
        answer(w)
    return out


@pytest.mark.parametrize("late", ["drop", "repair"])
def test_late_samples_by_brute_force(spark, late):
    """Also for a stream that begins far from 0, with samples before its first one, cut anywhere."""
    rng = np.random.default_rng(4)
    ids = np.arange(5_003_500, 5_063_000)
    ids = ids[(ids // 1000 % 9 != 4) & (rng.random(len(ids)) > 0.01)]
    order = np.argsort(ids + np.where(ids // 100 % 7 == 0, rng.integers(0, 6000, len(ids)), 0), kind="stable")
    level = np.array([0, 400, 900, 150, 650])[ids // 13_000 % 5]
    samples = [(int(i), float(v), float(v + x)) for i, v, x in zip(ids[order], 1000 + ids[order] % 10, level[order])]
    cfg = DetectorConfig(scale=20_000)
    for policy in (WaitK(0), WaitK(3)):
        want = brute_live(samples, policy, cfg, late)
        assert sum(d for _, d, _ in want) > 0 and want[0][0] >= 5000
        for cuts in (1, 17):
            meter = LiveMeter(policy, cfg, FeatureConfig(by="id"), late)
            i, v, c = (np.array([r[k] for r in samples]) for k in range(3))
            got = []
            for part in np.array_split(np.arange(len(i)), cuts):
                meter = LiveMeter(policy, cfg, FeatureConfig(by="id"), late, meter.state())
                got += meter.push(i[part], v[part], c[part])
            assert [r[:3] for r in got + meter.finish()] == want
        if late == "drop":
            df = spark.createDataFrame([(0, *r, pos) for pos, r in enumerate(samples)], "meter_id int, i long, v double, c double, pos long")
            assert [r[1:] for r in rows(disorder.detect_disordered(df, policy, cfg), "s")] == want
            at = FeatureConfig(by="id", origin=5_000_000)
            assert [r[1:] for r in rows(disorder.detect_disordered(df, policy, cfg, at, 13), "s")] == [(w - 5000, d, None if e is None else e - 5000) for w, d, e in want]


def test_idle_meter_ends_its_stream(spark, tmp_path):
    """Nothing more comes from a meter: after the idle time what is left is answered, once."""
    import time

    from switchscan.streaming.live import detect_disordered_stream

    part = lambda k, m: spark.range(2500).select(F.lit(m).alias("meter_id"), F.col("id").alias("i"), F.lit(1.0).alias("v"), F.lit(1.0).alias("c"), F.col("id").alias("pos")).coalesce(1).write.parquet(f"{tmp_path}/in/p{k}")
    part(0, 0)
    schema = "meter_id int, i long, v double, c double, pos long"
    stream = spark.readStream.schema(schema).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    out = detect_disordered_stream(stream, WaitK(20), CFG, idle_ms=1000)
    query = out.writeStream.format("memory").queryName("idle_answers").option("checkpointLocation", f"{tmp_path}/state").start()
    got, until = [], time.time() + 60
    while len(got) < 3 and time.time() < until:
        time.sleep(1)
        got = rows(spark.table("idle_answers").select("meter_id", "s"), "s")
    query.stop()
    assert got == [(0, 0), (0, 1), (0, 2)]


def test_waiting_long_enough_loses_nothing(spark, wave):
    from switchscan.sources import fixtures as fx

    only_late = fx.disordered(spark, SF01, 20, missing=False)
    assert rows(disorder.detect_disordered(only_late, WaitK(20), CFG), "s") == rows(batch.detect(extract_features(wave), CFG), "s")


def test_more_waiting_finds_more_and_answers_later(spark, late, wave):
    ref = batch.detect(extract_features(wave), CFG)
    timely, exact = [], []
    for k in (0, 5, 20):
        emit = disorder.emit_positions(late, WaitK(k))
        out = batch.detect(disorder.features_at(late, emit), CFG)
        timely.append(scoring.timeliness(emit, ScoreConfig(unit="window", scale=20)).agg(F.avg("score")).first()[0])
        exact.append(scoring.accuracy(out, ref, emit).agg(F.avg("score")).first()[0] or 0)
        assert scoring.audit_outputs(out).first().complete
    assert timely[0] > timely[1] > timely[2]
    assert exact[2] > exact[0]


def test_late_exactly_at_the_bound_is_in_time(spark):
    # window 0 lacks id 5, which comes when the frontier is exactly 20,000 ids past it
    ids = [i for i in range(20_006) if i != 5] + [5] + list(range(20_006, 24_000))
    df = spark.createDataFrame([(0, i, 1.0, 1.0, pos) for pos, i in enumerate(ids)], "meter_id int, i long, v double, c double, pos long")
    emit = {r.w: r.emit_pos for r in disorder.emit_positions(df, WaitK(20)).collect()}
    assert emit[0] == 20_005
    assert disorder.classify_absent(df).where("class = 'missing'").count() == 0


def test_scores_by_hand(spark):
    emit = spark.createDataFrame([(0, 0, 999), (0, 1, 2499), (0, 2, 3999), (0, 3, 8999)], "meter_id int, w long, frontier long")
    assert [r.score for r in scoring.timeliness(emit).orderBy("w").collect()] == pytest.approx([1, 0.5, 0, 0])
    assert [r.score for r in scoring.timeliness(emit, ScoreConfig(timeliness="literal")).orderBy("w").collect()] == pytest.approx([0.1, -0.4, -0.9, -4.9])
    ref = spark.createDataFrame([(0, 0, True, 0), (0, 1, True, 1), (0, 2, False, None)], "meter_id int, s long, d boolean, event_s long")
    out = spark.createDataFrame([(0, 0, True, 0), (0, 1, False, None), (0, 2, True, 2)], "meter_id int, s long, d boolean, event_s long")
    assert [r.score for r in scoring.accuracy(out, ref, emit).orderBy("s").collect()] == [1.0, 0.0]


def test_ranks(spark):
    df = spark.createDataFrame([(1, True, 1.0, 5.0, 0.9, 0.9, 3.0), (2, True, 1.0, 4.0, 0.8, 0.9, 4.0), (3, True, 2.0, 6.0, 0.7, 0.1, 9.0), (4, False, 0.0, 0.0, 1.0, 1.0, 9.0)], "solution int, valid boolean, k0 double, k1 double, k3 double, k4 double, paper_score double")
    got = {r.solution: r for r in ranking.overall_rank(df).collect()}
    assert {k: (r.r_k0, r.total, r.place) for k, r in got.items()} == {1: (1, 5, 2), 2: (1, 5, 1), 3: (3, 12, 3)}
    assert {r.solution: r.r_k0 for r in ranking.rank_measures(df, ties="dense").collect()}[3] == 2


def test_levels_of_blocks_by_brute_force(spark):
    from switchscan.sources import fixtures as fx

    sched = fx.schedule(spark, "/root/testdata/sf0.01", 70, meters=2).cache()
    flips, names = [tuple(r) for r in sched.select("meter_id", "w0", "appliance").collect()], [a for a, _, _ in fx.APPLIANCES]
    want = []
    for m in (0, 1):
        mine = [f for f in flips if f[0] == m]
        for w in range(len(mine) * fx.GAP + fx.GAP):
            want.append((m, w, *[sum(1 for _, w0, a in mine if a == name and w0 <= w) % 2 * amp for name, amp, _ in fx.APPLIANCES]))
    got = fx._levels(spark, sched).select("meter_id", "w", *names)
    assert len(want) > 2 * fx.BLOCK and sorted(map(tuple, got.collect())) == want


def test_generated_samples_are_not_broadcast(spark):
    import re

    from switchscan.operators.disorder import classify_absent
    from switchscan.operators.features import impute_phase

    ids = spark.range(2).select(F.lit(0).alias("meter_id"), F.explode(F.expr("sequence(id * 70000, id * 70000 + 69000)")).alias("i"))
    arrivals = ids.select("meter_id", "i", F.lit(1.0).alias("v"), F.lit(2.0).alias("c"), F.col("i").alias("pos"))
    for out in (classify_absent(arrivals), impute_phase(arrivals, 1000)):
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" in plan and not re.search("BroadcastHashJoin.*LeftOuter", plan)
    found = {tuple(r) for r in classify_absent(arrivals).groupBy("class").count().collect()}
    assert found == {("on_time", 138_002), ("missing", 999)}


def test_pulls_several_batches_a_trigger(tmp_path):
    import json

    from switchscan.sources.meter import _Puller

    lines = [json.dumps({"meter_id": 0, "payload": [{"i": 2 * k + j, "v": 1.0, "c": 2.0} for j in range(2)]}) for k in range(10)]
    (tmp_path / "b").write_text("\n".join(lines))
    for most, pulls in ((1, 10), (4, 3), (64, 1)):
        puller = _Puller({"path": str(tmp_path / "b"), "rows": "2", "batchespertrigger": str(most)})
        at, ids, n = puller.initialOffset(), [], 0
        while True:
            rows, end = puller.read(at)
            rows = list(rows)
            if not rows:
                break
            assert rows == list(puller.readBetweenOffsets(at, end))
            ids, at, n = ids + [r[1] for r in rows], end, n + 1
        assert ids == list(range(20)) and n == pulls


def test_measures_are_rounded_as_in_sql(spark, tmp_path):
    import duckdb

    from switchscan.sources import fixtures as fx

    cents = [6] * 31 + [15]  # 201 / 32 / 100 lies between two values of six places
    lines = ", ".join(f"(7, 3.0, CAST({c / 100} AS DOUBLE), CAST({c / 100} AS DOUBLE), 'R')" for c in cents)
    con = duckdb.connect()
    con.execute(f"CREATE TABLE lineitem AS SELECT * FROM (VALUES {lines}) t(l_suppkey, l_quantity, l_tax, l_discount, l_returnflag)")
    con.execute("CREATE TABLE supplier AS SELECT 7 AS s_suppkey, 1.5 AS s_acctbal")
    for t in ("lineitem", "supplier"):
        con.execute(f"COPY {t} TO '{tmp_path}/{t}.parquet'")
    want = con.execute(f"SELECT k1, k3, k4 FROM ({fx.CONTEST})").fetchall()
    assert [tuple(r) for r in fx.contest(spark, str(tmp_path)).select("k1", "k3", "k4").collect()] == want == [(0.062812, 0.062812, 1.0)]


def test_run_solution_checks_answers(spark, wave):
    ref = batch.detect(extract_features(wave), CFG)
    assert contest.run_solution(lambda df: batch.detect(extract_features(df), CFG), wave, ref)["valid"]
    assert not contest.run_solution(lambda df: batch.detect(extract_features(df), DetectorConfig(min_pts=1)), wave, ref)["valid"]


def test_manager_store_and_poll(spark, wave, tmp_path):
    ref = batch.detect(extract_features(wave), CFG)
    store = contest.Store(spark, str(tmp_path / "store"))
    stopped = []

    class Solution:
        def __init__(self, cfg):
            self.cfg = cfg

        def answer(self, samples):
            if self.cfg is None:
                raise ValueError("broken")
            return batch.detect(extract_features(samples), self.cfg)

        def stop(self):
            stopped.append(self.cfg)

    digests = {1: "a", 2: "b", 3: "c"}
    configs = {1: CFG, 2: DetectorConfig(min_pts=1), 3: None}
    ran = []

    def images():
        return spark.createDataFrame(list(digests.items()), "image long, digest string")

    def start(todo):
        for r in todo.collect():
            ran.append((r.image, r.reason))
            contest.run_once(store, r.image, len(ran), lambda i=r.image: Solution(configs[i]), wave, ref, 0.5, 0.5, 1.0)

    assert contest.poll(images, store, start) == 3 and len(stopped) == 3
    assert contest.poll(images, store, start) == 0
    digests[2], configs[2] = "b2", CFG
    assert contest.poll(images, store, start) == 1 and sorted(ran) == [(1, "new"), (2, "changed"), (2, "new"), (3, "new")]
    assert {(r.solution, r.state) for r in store.states().collect()} == {(1, "done"), (2, "done"), (3, "failed")} and store.states().count() == 4
    board = contest.leaderboard(store.table("results")).collect()
    assert {r.solution for r in board} == {1, 2} and all(r.valid for r in board)
    assert store.states().where("state = 'failed'").first().detail == "ValueError: broken"


def test_batch_server_with_a_live_client(spark, late, tmp_path):
    """The live detector as a client of the server gives the batch answers; batches are read ahead and once."""
    import json

    from switchscan.sources.server import BatchLines, BatchServer, pull

    samples = [tuple(r) for r in late.orderBy("pos").select("i", "v", "c").collect()]
    path = tmp_path / "batches.jsonl"
    path.write_text("".join(json.dumps({"meter_id": 0, "payload": [{"i": i, "v": v, "c": c} for i, v, c in samples[k : k + 1000]]}) + "\n" for k in range(0, len(samples), 1000)))
    meter = LiveMeter(WaitK(5), CFG, FeatureConfig(by="id"))

    def solution(batch_):
        rows_ = batch_["payload"]
        return [r[:3] for r in meter.push(*[np.array([r[k] for r in rows_]) for k in ("i", "v", "c")])]

    server = BatchServer(str(path), ahead=3)
    try:
        n = pull(server.url, solution, lambda: [r[:3] for r in meter.finish()])
        got = [a[:3] for a in server.answers]
        measures = server.measures()
    finally:
        server.close()
    assert n == -(-len(samples) // 1000) and got == [r[1:] for r in rows(disorder.detect_disordered(late, WaitK(5), CFG), "s")]
    assert measures["n_outputs"] == len(got) and measures["k0"] > 0
    lines = BatchLines(str(path))
    assert [json.loads(x)["payload"][0]["i"] for x in lines.read(2, 2)] == [samples[2000][0], samples[3000][0]]
    assert lines.read(0, 1)[0] == path.read_text().splitlines(keepends=True)[0] and lines.read(10**6, 3) == [] and len(lines.begin) == n + 1


def test_stream_goes_on_where_it_stopped(spark, wave, tmp_path):
    """A second start from the same checkpoint answers what is left, each window once."""
    from switchscan.streaming.live import detect_disordered_stream

    top = wave.agg(F.max("i")).first()[0] + 1
    schema = "meter_id int, i long, v double, c double, pos long"
    end = spark.createDataFrame([(0, None, None, None, None)], schema)

    def deliver(k, df):
        df.select("meter_id", F.col("i").cast("long").alias("i"), "v", "c", F.col("i").cast("long").alias("pos")).coalesce(1).write.parquet(f"{tmp_path}/in/p{k}")

    def start():
        stream = spark.readStream.schema(schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
        out = detect_disordered_stream(stream, WaitK(0), CFG)
        out.writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start().awaitTermination()

    for k in range(2):
        deliver(k, wave.where(F.col("i").between(k * top // 4, (k + 1) * top // 4 - 1)))
    start()
    first = spark.read.parquet(f"{tmp_path}/out").count()
    for k in range(2, 4):
        deliver(k, wave.where(F.col("i").between(k * top // 4, (k + 1) * top // 4 - 1)))
    deliver(4, end)
    start()
    got = rows(spark.read.parquet(f"{tmp_path}/out").select("meter_id", "s", "d", "event_s"), "s")
    assert 0 < first < len(got) and got == rows(batch.detect(extract_features(wave), CFG), "s")


def test_joins(spark):
    a = spark.createDataFrame([(0, 1), (0, 5), (1, 5)], "m int, t int")
    b = spark.createDataFrame([(0, 3, "x"), (0, 4, "y"), (1, 9, "z")], "m int, u int, name string")
    assert rows(band_join(a, b, "t", "u", 2, "m").select("m", "t", "u"), "t", "u") == [(0, 1, 3), (0, 5, 3), (0, 5, 4)]
    assert rows(asof_join(a, b.withColumnRenamed("u", "t"), "t", "m"), "m", "t") == [(0, 1, None), (0, 5, "y"), (1, 5, None)]


def test_plans(spark, tmp_path):
    spark.range(10_000).select(F.lit(0).alias("meter_id"), F.col("id").alias("i"), F.lit(1.0).alias("v"), F.lit(2.0).alias("c"), F.lit("x").alias("unused")).write.parquet(str(tmp_path / "m"))
    df = extract_features(restrict(spark.read.parquet(str(tmp_path / "m")), 2, 4))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(i,2000)" in plan and "unused" not in plan and "CartesianProduct" not in plan
    assert plan.index("partial_sum") > plan.index("Exchange")  # printed top down: partial sums below the exchange


def test_some_queries_against_duckdb(spark):
    import duckdb

    import __spark_entry__

    con = duckdb.connect()
    for t in ("events", "lineitem", "supplier", "part", "conversations", "documents"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    q, o = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    for name in ("feat_waveform", "q1_detect", "q1_stats", "q2_wait20", "q2_quantile_w30", "q2_origin", "rank_overall", "images_new", "json_batches", "dbscan_part"):
        got = q[name](spark, SF)
        cur = con.execute(o[name])
        cols = [c[0] for c in cur.description]
        assert sorted(got.columns) == sorted(cols)
        assert sorted(map(repr, map(tuple, got.select(*cols).collect()))) == sorted(map(repr, cur.fetchall())), name


def test_queries_can_be_listed_without_a_session():
    import subprocess
    import sys
    from pathlib import Path

    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert set(o) <= set(q); print(len(q))"
    done = subprocess.run([sys.executable, "-c", code], cwd=Path(__file__).parents[1], capture_output=True, text=True)
    assert done.returncode == 0 and int(done.stdout.split()[-1]) > 100, done.stderr[-500:]


ARRIVAL = "meter_id int, i long, v double, c double, pos long"


def test_repeats_fill_a_window_as_they_do_live(spark):
    """A window is full at its 10th arrival, also where an id came twice, and where two windows arrive by turns."""
    ids = [0, 1, 2, 3, 3, 4, 12, 5, 13, 6, 14, 7, 8, 9, 10, 11, 15, 16, 17, 18, 19, 20]
    df = spark.createDataFrame([(0, i, 1.0, 2.0, pos) for pos, i in enumerate(ids)], ARRIVAL)
    for policy in (WaitK(20), WaitFraction(0.8, 20), WaitQuantile(0.99, 10, 2)):
        meter = LiveMeter(policy, CFG, FeatureConfig(by="id", size=10))
        want, at = [], {}
        for pos, i in enumerate(ids):
            for w, *_, front in meter.push(np.array([i]), np.ones(1), np.ones(1), np.array([pos])):
                at[w] = (pos, front)
        at |= {w: (len(ids) - 1, front) for w, *_, front in meter.finish()}
        want = [(w, *at[w]) for w in sorted(at)]
        assert [tuple(r) for r in disorder.emit_positions(df, policy, 10).select("w", "emit_pos", "frontier").orderBy("w").collect()] == want


def test_answers_of_many_windows_take_no_square_of_time(spark):
    df = spark.createDataFrame([(0, 0, 1.0, 1.0, 0), (0, 400_000_999, 1.0, 1.0, 1)], ARRIVAL)
    began = time.monotonic()
    row = disorder.emit_positions(df, WaitK(5)).agg(F.count("*"), F.min("emit_pos"), F.sum("emit_pos")).first()
    assert tuple(row) == (400_001, 1, 400_001) and time.monotonic() - began < 60


@pytest.mark.parametrize("repeated", [False, True])
def test_numbered_windows_without_a_sort_of_the_meter(spark, repeated):
    """Positions in id order, with gaps, negative, repeated and missing ids, and a null meter; samples without repeats are neither sorted nor numbered one by one."""
    rows = [(m, (7919 * k) % 2503 * 3 - 2000, float(k), 1.0) for m in (None, 0, 1) for k in range(1500)]
    rows += [(0, 4, 1.0, 1.0)] * 30 + [(0, None, 2.0, 1.0)] * 3 if repeated else []
    df = spark.createDataFrame(rows, "meter_id int, i long, v double, c double").repartition(3)
    for size in (1, 64, 1000):
        out = extract_features(df, FeatureConfig(by="numbered", size=size, tail="emit"))
        want = {}
        for m in (None, 0, 1):
            for at, r in enumerate(sorted((r for r in rows if r[0] == m), key=lambda r: (r[1] is not None, r[1]))):
                n, held = want.get((m, at // size), (0, 0.0))
                want[m, at // size] = n + 1, held + (-1 if r[1] is None else r[1])
        assert {(r.meter_id, r.w): r.n for r in out.select("meter_id", "w", "n").collect()} == {k: n for k, (n, _) in want.items()}
        ids = assign_w1(df, FeatureConfig(by="numbered", size=size)).groupBy("meter_id", "w").agg(F.sum(F.coalesce("i", F.lit(-1))).alias("ids"))
        assert {(r.meter_id, r.w): r.ids for r in ids.collect()} == {k: held for k, (_, held) in want.items()}
        assert repeated or "row_number" not in out._jdf.queryExecution().optimizedPlan().toString()


def test_layout_moves_windows_alone(spark, tmp_path, monkeypatch):
    """Samples are made by the tasks that write them: one exchange, of windows, and no sort of samples; a file's ids ascend."""
    from switchscan.sources import fixtures as fx
    from switchscan.sources import meter

    before = spark.conf.get(meter.WRITERS)
    level = fx.windows(spark, SF, toggles=4, meters=2)
    path, made = str(tmp_path / "layout"), []
    meter.write_layout(level, path, 50_000, samples=lambda w: made.append(w) or fx.samples_of(w))
    assert "i" not in made[0].columns and spark.conf.get(meter.WRITERS) == before
    files = meter.read_meter(spark, path).groupBy("meter_id", F.input_file_name().alias("file")).agg(F.count("*").alias("n"), (F.max("i") - F.min("i")).alias("reach"), F.collect_list("i").alias("ids"))
    got = files.collect()
    assert len(got) >= 2 and all(r.ids == sorted(r.ids) for r in got)
    whole = fx.samples_of(level)
    cols = ["meter_id", "i", "v", "c"]
    assert meter.read_meter(spark, path).select(cols).exceptAll(whole.select(cols)).count() == 0 and sum(r.n for r in got) == whole.count()


@pytest.mark.parametrize("change", [{}, {"backward": False, "after_event": "clear", "event_pos": "midpoint"}, {"metric": "cityblock", "min_pts": 2, "max_w2": 25}])
def test_relational_form_writes_no_pairs_of_windows(spark, monkeypatch, change):
    cfg = DetectorConfig(**{"max_w2": 12} | change)
    rng = np.random.default_rng(7)
    points, level = [], np.zeros(2)
    for meter in range(2):
        w = 0
        for _ in range(150):
            if rng.random() < 0.12:
                level = rng.integers(-3, 4, 2) * rng.choice([4.0, 8.0])
            w += 1 if rng.random() < 0.9 else int(rng.integers(2, 90))
            x = (level + rng.normal(0, 1.3, 2)) * cfg.scale
            points.append((meter, w, float(x[0]), float(x[1])))
    features = spark.createDataFrame(points, "meter_id int, w long, p double, q double")
    written, write = [], relational.materialize
    monkeypatch.setattr(relational, "materialize", lambda df, name: written.append(write(df, name)) or written[-1])
    monkeypatch.setattr(relational, "BLOCK", 30, raising=False)  # smaller blocks and chunks than meters
    out = rows(relational.detect_relational(features, cfg), "meter_id", "s")
    assert out == rows(batch.detect(features, cfg), "meter_id", "s")
    assert sum(d for _, _, d, _ in out) > 10
    # windows twice, and segments with an event; not all pairs of windows in all segments, hundreds of rows a window
    counts = [df.count() for df in written]
    assert sum(counts) <= (cfg.max_w2 + 3) * len(points), counts


def test_lateness_is_told_from_stretches(spark):
    """Stretches, classes and quantile waits of two meters in any order of rows, with ids lost, late and sent twice, against each arrival by itself."""
    rng, arrivals = np.random.default_rng(8), []
    for m in (0, 1):
        ids = [i for i in range(-500, 3000) if not 700 <= i < 900 and rng.random() > 0.05]
        ids = sorted(ids + ids[40:60], key=lambda i: i + (int(rng.integers(0, 400)) if i // 50 % 4 == 0 else 0))
        arrivals += [(m, i, 1.0, 1.0, pos) for pos, i in enumerate(ids)]
    apart = [arrivals[k] for k in rng.permutation(len(arrivals))]
    before, counts, want = {}, {}, []
    for m, i, _, _, pos in arrivals:
        top = max(before.get(m, i), i)
        before[m] = top
        counts.setdefault((m, pos // 10), []).append(min((top - i + 9) // 10, 4))
        want.append((m, i, "late" if top > i else "on_time"))
    for m in (0, 1):
        have = {i for k, i, *_ in arrivals if k == m}
        want += [(m, i, "missing" if max(have) > i + 100 else "undecided") for i in range(min(have), max(have)) if i not in have]
    for rows_ in (arrivals, apart):
        df = spark.createDataFrame(rows_, ARRIVAL).repartition(3) if rows_ is apart else spark.createDataFrame(rows_, ARRIVAL).coalesce(1)
        assert sorted(map(tuple, disorder.classify_absent(df, 100).collect())) == sorted(want)
    runs = disorder.stretches(spark.createDataFrame(arrivals, ARRIVAL).coalesce(1), 10)
    assert runs.agg(F.sum("n")).first()[0] == len(arrivals) > 2 * runs.count()
    # waits of each step, by the definition
    turns = {}
    for (m, step), _ in sorted(counts.items()):
        told = [x for s in sorted(s for k, s in counts if k == m and s < step)[-3:] for x in counts[m, s]]
        turns[m, step] = sum(sum(x <= b for x in told) < 0.9 * len(told) for b in range(5))
    got = disorder._quantile_turns(df, disorder._windows(df, 10, 0), WaitQuantile(0.9, 30, 4), 10)
    assert len(set(turns.values())) > 2
    tops = {}
    for m, i, _, _, pos in arrivals:
        tops[m] = max(tops.get(m, i), i)
        counts[m, pos // 10, "top"] = counts.get((m, pos // 10, "top"), tops[m])
    begins = {(m, int(counts[m, s, "top"] / 10) - wait, s * 10) for (m, s), wait in turns.items()}
    assert begins <= {tuple(r) for r in got.select("meter_id", "w", "at").collect()}


@pytest.mark.parametrize("twice", [False, True])
def test_phases_are_filled_without_sorting_what_is_there(spark, monkeypatch, twice):
    """Lost samples, windows and cells, phases that no earlier window has, two meters; only samples sent twice or without a value are sorted."""
    from switchscan.operators import features

    rng, sorted_ = np.random.default_rng(3), []
    whole = features._imputed_in_order
    monkeypatch.setattr(features, "_imputed_in_order", lambda *a: sorted_.append(1) or whole(*a))
    rows_ = [(m, i, float(i * 7 % 1009), float(i + m)) for m in (0, 1) for i in range(300 * m, 2640) if not 500 <= i < 700 and i % 120 not in (7, 60 + i // 240) and rng.random() > 0.1]
    rows_ += [(0, 37, None, 1.0), (1, 400, 5.0, None)] if twice else []
    rows_ = [r for k, r in enumerate(rows_) if r[:2] not in ((0, 37), (1, 400)) or k >= len(rows_) - 2] if twice else rows_
    df = spark.createDataFrame(rows_, "meter_id int, i long, v double, c double").repartition(3)
    want, have = [], {(m, i): (v, c) for m, i, v, c in rows_}
    for m in (0, 1):
        ids = [i for k, i in have if k == m]
        for phase in range(120):
            v = c = None
            for w in range(min(ids) // 120, max(ids) // 120 + 1):
                x, y = have.get((m, w * 120 + phase), (None, None))
                v, c = v if x is None else x, c if y is None else y
                want += [] if v is None else [(m, w * 120 + phase, v, c)]
    got = features.impute_phase(df, 120).collect()
    key = lambda r: r[:2]
    assert sorted((tuple(r) for r in got), key=key) == sorted(want, key=key)
    assert len(want) > len(rows_) + 500 and bool(sorted_) == twice


def test_a_stream_of_windows_moves_no_samples(spark, monkeypatch):
    """The files of a stream in order hold what they did; windows are moved, samples are made where they are written."""
    from switchscan.plans import workloads
    from switchscan.sources import fixtures as fx

    levels, moved = fx.windows(spark, "/root/testdata/sf0.001", 10), []
    monkeypatch.setattr(workloads, "BATCH", 50_000)
    want = rows(batch.detect(extract_features(fx.samples_of(levels)), CFG), "s")
    made = lambda w: moved.append(w._jdf.queryExecution().optimizedPlan().toString()) or fx.samples_of(w, "piece").withColumn("pos", F.col("i"))
    out = workloads.streamed(spark, levels, WaitK(0), CFG, samples=made)
    assert rows(out, "s") == want and len(want) == 264
    assert len(moved) == 1 and "piece" in moved[0]
