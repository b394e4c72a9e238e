"""Capture, packing, retrieval, store, codec and streams on small made-up flows."""

import functools
import itertools
import operator
import random

import pytest
from pyspark.sql import functions as F

from flowengine import measures
from flowengine.functions.addresses import cidr_bounds
from flowengine.operators import baselines, capture, criteria, flowset, ipset, model, packing, stats, store, timeline
from flowengine.sources import flowbin, rowcodec
from flowengine.streaming import flows as streaming

OUT, IN, NONE, ELSE = 64 << 24, 10 << 24, 240 << 24, 200 << 24


def flows(spark, rows, **fixed):
    base = {"flow_id": 0, "start_ms": 0, "dur_ms": 0, "proto": 6, "sensor": 0, "src_ip": IN, "dst_ip": OUT, "src_port": 1024, "dst_port": 5000, "in_if": 0, "out_if": 0, "packets": 2, "bytes": 100, "flags_all": 0, "flags_first": 0, "flags_rest": 0, "attrs": 0, "app": 0, "next_hop": 0} | fixed
    rows = [base | {"flow_id": i} | r for i, r in enumerate(rows)]
    return spark.createDataFrame([tuple(r.values()) for r in rows], ", ".join(f"{k} long" for k in base))


def test_packing_truth_table(spark):
    policy = packing.default_policy()
    places = {"out": OUT, "in": IN, "null": NONE, "else": ELSE}
    services = {"": (6, 5000), "icmp": (1, 0), "web": (6, 443)}
    cases, want = [], []
    for (s, sip), (d, dip), (v, (proto, port)) in itertools.product(places.items(), places.items(), services.items()):
        cases.append({"src_ip": sip, "dst_ip": dip, "proto": proto, "dst_port": port})
        if s == "out":
            want.append({"null": "innull", "in": "in" + v, "out": "ext2ext", "else": "other"}[d])
        elif s == "in":
            want.append({"null": "outnull", "out": "out" + v, "in": "int2int", "else": "other"}[d])
        else:
            want.append("other")
    got = packing.classify(flows(spark, cases), policy).orderBy("flow_id").collect()
    assert [r.flow_type for r in got] == want
    assert set(want) == set(packing.CATEGORIES)


def test_overlapping_evidence(spark):
    both = packing.Side(("10.0.0.0/8",))
    policy = packing.PackingPolicy(source_external=both, source_internal=both, dest_null=both, dest_internal=both, dest_external=both, discard="bytes = 0")
    rows = flows(spark, [{"dst_ip": IN}, {"dst_ip": IN, "bytes": 0}, {"src_ip": None}])
    assert [r.flow_type for r in packing.classify(rows, policy).orderBy("flow_id").collect()] == ["innull", "other"]
    inside = packing.PackingPolicy(source_internal=both, dest_internal=both, dest_external=both)
    assert packing.classify(rows.where("flow_id = 0"), inside).first()["flow_type"] == "out"  # an inside source asks for external first
    plan = packing.classify(rows, policy)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_partition_is_complete_with_nulls(spark, tmp_path):
    rows = flows(spark, [{"bytes": 1}, {"bytes": None}, {"bytes": 500}])
    split = flowset.FlowSet(rows, ("made",)).partition(F.col("bytes") > 10, "big")
    assert [r.flow_id for r in split.passed.df.collect()] == [2]
    assert sorted(r.flow_id for r in split.failed.df.collect()) == [0, 1]
    assert {r.verdict: r.records for r in split.counts().collect()} == {"pass": 1, "fail": 2}
    split.write(str(tmp_path / "both"))
    assert spark.read.parquet(str(tmp_path / "both")).count() == 3
    split.write(str(tmp_path / "one"), ("pass",))
    assert spark.read.parquet(str(tmp_path / "one")).count() == 1
    again = split.failed.partition(F.col("flow_id") == 0, "zero").passed
    again.write(str(tmp_path / "refined"))
    found = flowset.read(spark, str(tmp_path / "refined"))
    assert found.history == ("made", "fail: big", "pass: zero")
    assert found.partition(F.lit(True), "all").passed.history[-1] == "pass: all"
    assert found.limit(0).df.count() == 0


def test_criteria_reach_the_scan(spark, tmp_path):
    path = str(tmp_path / "flows")
    flows(spark, [{}, {"src_ip": OUT}]).write.parquet(path)
    plan = spark.read.parquet(path).where(criteria.ip_in("src", "10.0.0.0/8") & criteria.started_in(0, 10)).select("flow_id")._jdf.queryExecution().executedPlan().toString()
    assert f"GreaterThanOrEqual(src_ip,{cidr_bounds('10.0.0.0/8')[0]})" in plan
    assert "ReadSchema: struct<flow_id:bigint,start_ms:bigint,src_ip:bigint>" in plan


def packets(spark, rows):
    return spark.createDataFrame([(i, t, 6, 1, 2, 3, 4, 10, f) for i, (t, f) in enumerate(rows)], "packet_id long, ts_ms long, proto long, src_ip long, dst_ip long, src_port long, dst_port long, size long, flags long")


def test_assembly_idle_edges(spark):
    p = packets(spark, [(0, 2), (100, 16), (200, 1), (301, 4)])
    got = sorted(capture.assemble_flows(p, 100).collect(), key=lambda r: r.start_ms)
    assert [(r.start_ms, r.dur_ms, r.packets, r.flags_all, r.flags_first, r.flags_rest) for r in got] == [(0, 200, 3, 19, 2, 17), (301, 0, 1, 4, 4, 0)]
    session = sorted(capture.assemble_flows_session(p, 100).collect(), key=lambda r: r.start_ms)
    assert [(r.start_ms, r.dur_ms, r.packets) for r in session] == [(0, 200, 3), (301, 0, 1)]


def test_active_timeouts(spark):
    p = packets(spark, [(t, 1) for t in (0, 40, 90, 130, 180, 229)])
    cut = sorted((r.start_ms, r.packets) for r in capture.assemble_flows(p, 1000, active_ms=100).collect())
    assert cut == [(0, 3), (130, 2), (229, 1)]  # stretches of 100 ms from the first packet
    greedy = sorted((r.start_ms, r.packets, r.flags_all) for r in capture.assemble_flows_greedy(p, 1000, 100).collect())
    assert greedy == [(0, 3, 1), (130, 3, 1)]  # restarts with the first packet behind a cut


def test_pairing_prefers_nearest(spark):
    rows = flows(spark, [{"start_ms": 0}, {"start_ms": 50, "src_ip": OUT, "dst_ip": IN, "src_port": 5000, "dst_port": 1024}, {"start_ms": 20, "src_ip": OUT, "dst_ip": IN, "src_port": 5000, "dst_port": 1024}])
    assert [tuple(r) for r in capture.pair_flows(rows, 100).where("flow_id = 0").collect()] == [(0, 2, 20)]
    assert capture.pair_flows(rows, 10).count() == 0


def test_record_widths_and_round_trips(spark):
    assert rowcodec.width(4) == 52 and rowcodec.width(6) == 88
    assert rowcodec.width(4, model.SELDOM_USED) == 44
    assert 28_107_300 * rowcodec.width(4) == pytest.approx(1_461_583_708, rel=1e-5)
    assert 28_107_300 * rowcodec.width(6) == pytest.approx(2_473_449_352, rel=1e-5)
    rows = flows(spark, [{"start_ms": 1704067200123, "dur_ms": (1 << 32) - 1, "src_ip": (1 << 32) - 1, "flags_all": 255}, {"bytes": None}])
    back = rowcodec.decode(rowcodec.encode(rows).select("flow_id", "record")).orderBy("flow_id").collect()
    assert (back[0].start_ms, back[0].dur_ms, back[0].src_ip, back[0].flags_all) == (1704067200123, (1 << 32) - 1, (1 << 32) - 1, 255)
    from flowengine.functions.addresses import to_v6

    six = rows.where("flow_id = 0").withColumns({c: to_v6(c) for c in rowcodec.ADDRESSES})
    record = rowcodec.encode(six, 6).select("record")
    assert len(record.first()["record"]) == 88
    assert rowcodec.decode(record, 6).first()["src_ip"] == six.first()["src_ip"]


def test_binary_source(spark, tmp_path):
    flowbin.register(spark)
    rows = flows(spark, [{"start_ms": i, "src_ip": i} for i in range(500)]).select(*flowbin.struct_of(4)[1][:5], *[F.lit(0).cast("long").alias("type_code")], *[c for c in flowbin.struct_of(4)[1][6:]])
    path = str(tmp_path / "bin")
    rows.repartition(3).write.format("flowbin").option("path", path).mode("append").save()
    back = spark.read.format("flowbin").option("path", path).option("split_bytes", 52 * 50).load()
    assert back.count() == 500 and back.agg(F.sum("src_ip")).first()[0] == sum(range(500))
    assert measures.store_bytes(spark, path) == 500 * 52
    rows.limit(5).write.format("flowbin").option("path", path).mode("overwrite").save()
    assert spark.read.format("flowbin").option("path", path).load().count() == 5


def test_store_pruning_and_late_flows(spark, tmp_path):
    hour = 3_600_000
    rows = packing.classify(flows(spark, [{"start_ms": h * hour, "src_ip": IN + h} for h in range(24)]), packing.default_policy())
    path = str(tmp_path / "store")
    store.write_store(rows, path)
    late = packing.classify(flows(spark, [{"start_ms": 5, "src_ip": IN + 99}]), packing.default_policy())
    store.write_store(late, path)
    assert store.open_store(spark, path, ["out"], "1970-01-01", "1970-01-01", [0]).count() == 2
    opened = store.open_store(spark, path)
    probe = ipset.ipset_from(spark.createDataFrame([(IN + 7,)], "ip long"), "ip")
    index = store.build_hour_index(opened)
    pruned = store.prune_hours(opened, index, probe)
    assert store.files_touched(pruned) == 1 < store.files_touched(opened)
    assert [r.src_ip for r in ipset.match_ipset(pruned, probe).collect()] == [IN + 7]
    assert store.prune_hours(opened, index, ipset.ipset_from(spark.createDataFrame([(5,)], "ip long"), "ip")).count() == 0
    store.compact(spark, path, "out", "1970-01-01", 0, str(tmp_path / "closed"))
    assert store.files_touched(spark.read.parquet(str(tmp_path / "closed"))) == 1
    assert store.retention_days(52, 1e10, 1e14) == pytest.approx(192.3, abs=0.1)
    assert store.retention_days(52, 1e10, 1e14, 2) == pytest.approx(96.2, abs=0.1)


@pytest.mark.parametrize("codec", ["none", "snappy", "gzip", "lz4", "zstd"])
def test_codecs(spark, tmp_path, codec):
    store.write_store(flows(spark, [{}]).withColumn("flow_type", F.lit("out")), str(tmp_path / codec), store.Layout(codec=codec))
    assert store.open_store(spark, str(tmp_path / codec)).count() == 1


def test_stream_packing_repeats_nothing(spark, tmp_path):
    rows = flows(spark, [{"start_ms": i * 1000} for i in range(100)])
    stream = streaming.replay(spark, rows, str(tmp_path / "in"), order="start_ms")
    run = lambda: streaming.pack_stream(stream, packing.default_policy(), str(tmp_path / "out"), str(tmp_path / "cp"), str(tmp_path / "idx")).awaitTermination()
    run()
    run()  # a restart from the checkpoint finds nothing new
    assert spark.read.parquet(str(tmp_path / "out")).count() == 100
    assert spark.read.parquet(str(tmp_path / "idx")).where("side = 'src'").agg(F.sum(ipset.members_in_block())).first()[0] >= 1


def test_stream_assembly_with_active_timeout_equals_the_fold(spark, tmp_path):
    times = [0, 40, 90, 130, 180, 229, 1000, 1050, 5000, 5001, 9000, 9001]
    p = packets(spark, [(10**6 + t * 1000, 1 << (i % 5)) for i, t in enumerate(times)])  # a first watermark of zero makes the epoch itself late
    flush = packets(spark, [(10**10, 0)]).withColumn("src_ip", F.lit(99).cast("long"))
    timed = p.unionByName(flush).withColumn("ts", F.timestamp_millis("ts_ms"))
    stream = streaming.assemble_flows_stateful(streaming.replay(spark, timed, str(tmp_path / "in"), 3), 300_000, 100_000, "1 second")
    got = streaming.drain(stream, "stateful_flows", str(tmp_path / "cp")).where("src_ip <> 99").drop("proto", "src_ip", "dst_ip", "src_port", "dst_port")
    want = capture.assemble_flows_greedy(p, 300_000, 100_000).select(*got.columns)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and want.count() == 5


def test_stateful_assembly_of_many_keys(spark, tmp_path):
    """Many keys in few entries of state, a null one among them, against the fold; calls are for groups and not for keys."""
    rng = random.Random(11)
    rows = [(6, rng.choice([0, *range(1, 60), None]), 2, 3, 4, 10**6 + rng.randrange(3000) * 100, rng.randrange(40, 90), rng.choice([1, 2, 16]), i) for i in range(600)]
    fields = "proto long, src_ip long, dst_ip long, src_port long, dst_port long, ts_ms long, size long, flags long, packet_id long"
    p, flush = spark.createDataFrame(rows, fields), spark.createDataFrame([(6, 99, 2, 3, 4, 10**10, 0, 0, -1)], fields)
    timed = p.unionByName(flush).withColumn("ts", F.timestamp_millis("ts_ms"))
    stream = streaming.assemble_flows_stateful(streaming.replay(spark, timed, str(tmp_path / "in"), 3), 20_000, 50_000, "1 second", groups=5)
    assert "[_group#" in next(line for line in stream._jdf.queryExecution().analyzed().toString().splitlines() if "FlatMapGroupsInPandasWithState" in line)
    got = streaming.drain(stream, "many_keys", str(tmp_path / "cp")).where("NOT src_ip <=> 99")
    want = {}
    for r in sorted(rows, key=lambda r: (r[5], r[8])):
        found = want.setdefault(r[1], [])
        if not found or r[5] - found[-1][1] > 20_000 or r[5] - found[-1][0] >= 50_000:
            found.append([r[5], r[5], 0, 0, 0])
        found[-1][1:] = [r[5], found[-1][2] + 1, found[-1][3] + r[6], found[-1][4] | r[7]]
    plain = {(6, k, 2, 3, 4, a, b - a, n, s, f) for k, found in want.items() for a, b, n, s, f in found}
    rows = list(map(tuple, got.collect()))
    assert len(rows) == len(plain) and set(rows) == plain


def test_drained_rows_stay_in_files(spark, tmp_path):
    """Rows of a drained stream lie below its checkpoint, not on the driver; a stream without input has none."""
    rows = packets(spark, [(i * 1000, 2) for i in range(20)])
    stream = streaming.replay(spark, rows, str(tmp_path / "in"))
    got = streaming.drain(stream, "drained", str(tmp_path / "cp"))
    assert got.inputFiles() and all(str(tmp_path / "cp") in f for f in got.inputFiles())
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, rows.collect())) and got.schema == rows.schema
    (tmp_path / "none").mkdir()
    none = streaming.drain(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "none")), "nothing", str(tmp_path / "cp0"))
    assert none.count() == 0 and none.columns == rows.columns


def test_stream_dedup_counts_from_files(spark):
    from flowengine import workloads

    d = "/root/testdata/sf0.001"
    got = workloads.queries()["q_stream_dedup"](spark, d)
    assert got.inputFiles()  # the memory table of a stream has none
    assert {r.event_type: r.packets for r in got.collect()} == {r.event_type: r["count"] for r in spark.read.parquet(f"{d}/events.parquet").groupBy("event_type").count().collect()}


def test_stream_dedup_sends_no_rows_to_the_driver(spark):
    """Ten times the rows give the driver no more bytes of results, where the rows of the larger input are far more."""
    from flowengine import workloads

    context = spark.sparkContext._jsc.sc()

    def stages():
        context.listenerBus().waitUntilEmpty(30_000)
        found = context.statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
        return {found.apply(i).stageId(): found.apply(i) for i in range(found.size())}

    sent = []
    for d in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        before = set(stages())
        got = {r.event_type: r.packets for r in workloads.queries()["q_stream_dedup"](spark, d).collect()}
        assert got == {r.event_type: r["count"] for r in spark.read.parquet(f"{d}/events.parquet").groupBy("event_type").count().collect()}
        sent.append(sum(x.resultSize() for k, x in stages().items() if k not in before))
    assert sum(got.values()) == 10_000 and sent[1] < sent[0] + 300_000, sent  # a row is over 100 bytes


def test_top_stats_ties_and_shares(spark):
    rows = flows(spark, [{"src_ip": 3, "bytes": 5}, {"src_ip": 1, "bytes": 5}, {"src_ip": 2, "bytes": 90}])
    top = stats.top_stats(rows, ["src_ip"], "bytes", 2).orderBy("rank").collect()
    assert [(r.src_ip, r.value, r.share, r.running_share) for r in top] == [(2, 90, 0.9, 0.9), (1, 5, 0.05, 0.95)]
    assert stats.top_stats(rows.where("false"), ["src_ip"]).count() == 0


def test_overlap_join_counts_pairs_once(spark):
    a = flows(spark, [{"start_ms": 0, "dur_ms": 1000}])
    b = flows(spark, [{"start_ms": 900, "dur_ms": 5000}, {"start_ms": 1001}, {"start_ms": 0, "dur_ms": 0}])
    for bucket in (10, 300, 100_000):
        assert sorted(r.right_id for r in stats.overlapping(a, b, ["proto"], bucket).collect()) == [0, 2]


def test_sampling_misses_hosts(spark):
    rows = flows(spark, [{"dst_ip": i} for i in range(2000)])
    got = {r.rate: r for r in baselines.sampling_recall(rows).collect()}
    assert got[10].host_recall > got[100].host_recall > got[1000].host_recall
    assert got[10].flow_recall == pytest.approx(0.1, abs=0.02)


def test_measures():
    assert measures.bytes_per_second(662_272_502, 6.622) == pytest.approx(100_010_949, abs=1)
    assert measures.speedup(818, 2.8) == pytest.approx(292, abs=1)
    assert measures.speedup(71_242, 433) == pytest.approx(164.5, abs=0.1)
    assert measures.spread([2.0, 2.2, 2.1]) == pytest.approx(1.1)
    assert set(measures.timed(lambda: None, 3)) == {"mean", "median", "min", "max"}


def test_entry_registers_queries():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert len([n for n in e.queries() if n.startswith("q_")]) > 150


def test_busy_partitions_are_dealt_to_several_tasks(spark):
    rows = flows(spark, [{"start_ms": 1000 * i, "src_ip": i} for i in range(900)] + [{"start_ms": 7_200_000 + i} for i in range(100)]).withColumn("flow_type", F.lit("in"))
    ready = store.deal(store.with_partitions(rows), store.Layout(rows_per_task=50))
    held = [r.n for r in ready.groupBy(F.spark_partition_id()).agg(F.count(F.lit(1)).alias("n")).collect()]
    assert sum(held) == 1000 and len(held) > 2 and max(held) < 700
    assert ready.columns == store.with_partitions(rows).columns


def test_files_by_sensor(spark, tmp_path):
    rows = flows(spark, [{"sensor": i % 3, "start_ms": i} for i in range(60)]).withColumn("flow_type", F.lit("in"))
    store.write_store(rows, str(tmp_path / "s"), store.SENSOR_FILES)
    assert len(list((tmp_path / "s").glob("flow_type=in/flow_date=*/flow_hour=0/sensor=*/*.parquet"))) == 3
    assert store.open_store(spark, str(tmp_path / "s"), sensors=[1]).count() == 20


def test_greedy_fold_carries_over_batches(spark):
    """Many keys and one busy key, in small batches, against a plain fold."""
    rng = random.Random(3)
    rows = [(17, 1, 2, 3, 4 if rng.random() < 0.7 else rng.randrange(5, 9), rng.randrange(4000), rng.randrange(40, 90), rng.choice([1, 2, 16]), i) for i in range(500)]
    packets = spark.createDataFrame(rows, "proto long, src_ip long, dst_ip long, src_port long, dst_port long, ts_ms long, size long, flags long, packet_id long")
    want, held = [], None
    for *key, t, size, flags, _ in sorted(rows, key=lambda r: (*r[:6], r[8])):
        if held is None or held[0] != key or t - held[2] > 50 or t - held[1] >= 120:
            held = [key, t, t, 0, 0, 0]
            want.append(held)
        held[2:] = [t, held[3] + 1, held[4] + size, held[5] | flags]
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = capture.assemble_flows_greedy(packets, 50, 120).collect()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert sorted(tuple(r) for r in got) == sorted((*k, a, b - a, n, s, f) for k, a, b, n, s, f in want)


def test_approximate_queries_stay_within_bounds(spark):
    from flowengine import workloads
    from flowengine.workloads.base import evt

    d = "/root/testdata/sf0.01"
    exact = {r.sensor: r for r in evt(spark, d).groupBy("sensor").agg(F.count_distinct("src_ip").alias("s"), F.count_distinct("dst_ip").alias("t")).collect()}
    about = workloads.queries()["q_hll_hosts"](spark, d).collect()
    assert len(about) == len(exact)
    for r in about:
        assert abs(r.about_sources - exact[r.sensor].s) <= 0.1 * exact[r.sensor].s + 2  # sketches of 2^12 cells: 1.6 % is a standard deviation
        assert abs(r.about_targets - exact[r.sensor].t) <= 0.2 * exact[r.sensor].t + 2
    n = evt(spark, d).count()
    sampled = workloads.queries()["q_base_bernoulli"](spark, d).first().flows
    assert abs(sampled - n / 10) <= 6 * (n * 0.09) ** 0.5


@pytest.mark.parametrize("bucket", [7, 100, 10**9])
def test_assembly_does_not_depend_on_where_time_is_cut(spark, bucket):
    """One busy key, a few quiet ones and a null one, with ties, against a plain pass over sorted packets."""
    rng = random.Random(bucket)
    rows = [(6, rng.choice([1, 1, 1, 1, 2, 3, None]), 2, 3, 4, rng.randrange(6000), rng.randrange(40, 90), rng.choice([1, 2, 16]), i) for i in range(400)]
    p = spark.createDataFrame(rows, "proto long, src_ip long, dst_ip long, src_port long, dst_port long, ts_ms long, size long, flags long, packet_id long")
    want, held = {}, (object(), 0, 0, 0)
    for r in sorted(rows, key=lambda r: (r[1] is None, r[1] or 0, r[5], r[8])):
        key, last, begin, no = held
        if key != r[1]:
            begin, no = r[5], 0
        elif r[5] - last > 40:
            begin, no = r[5], no + 1
        held = (r[1], r[5], begin, no)
        want.setdefault((r[1], no, (r[5] - begin) // 60), []).append(r)
    got = {(r.src_ip, r.flow_no, r.segment): (r.start_ms, r.dur_ms, r.packets, r.bytes, r.flags_first, r.flags_rest) for r in capture.assemble_flows(p, 40, active_ms=60, bucket_ms=bucket).collect()}
    either = lambda flags: functools.reduce(operator.or_, flags, 0)
    assert got == {k: (v[0][5], v[-1][5] - v[0][5], len(v), sum(r[6] for r in v), v[0][7], either(r[7] for r in v[1:])) for k, v in want.items()}


@pytest.mark.parametrize("bucket", [7, 10**9])
def test_previous_flow_does_not_depend_on_where_time_is_cut(spark, bucket):
    rng = random.Random(5)
    rows = [(i, rng.randrange(300), rng.choice([1, 1, 1, 2, None])) for i in range(200)]
    got = {r.flow_id: (r.previous_id, r.idle_ms) for r in stats.previous_flow(spark.createDataFrame(rows, "flow_id long, start_ms long, src_ip long"), bucket_ms=bucket).collect()}
    want, held = {}, {}
    for i, t, host in sorted(rows, key=lambda r: (r[1], r[0])):
        want[i] = (held[host][0], t - held[host][1]) if host in held else (None, None)
        held[host] = (i, t)
    assert got == want


@pytest.mark.parametrize("bucket", [7, 50, 10**9])
def test_trailing_frames_do_not_depend_on_where_time_is_cut(spark, bucket):
    """A sum over a span of time and the first of the last rows, with ties, nulls and gaps, against plain loops."""
    rng = random.Random(bucket)
    rows = [(i, rng.choice([None, *range(600)]) if i % 9 else None, rng.choice([1, 1, 1, 2, None]), rng.choice([None, *range(-5, 90)])) for i in range(300)]
    rows += [(300 + i, 5000 + i // 3, 3, None if i < 4 else i) for i in range(12)]
    df = spark.createDataFrame(rows, "flow_id long, start_ms long, sensor long, bytes long")
    summed = timeline.trailing_sum(df, ("sensor",), "start_ms", "bytes", 40, "s", bucket)
    got = {r.flow_id: (r.s, r.f) for r in timeline.first_of_last(summed, ("sensor",), "start_ms", "flow_id", 6, "f", bucket).collect()}
    want = {}
    for i, t, key, _ in rows:
        same = sorted((r for r in rows if r[2] == key), key=lambda r: (r[1] is None, r[1] or 0, r[0]))
        near = [r[3] for r in same if r[3] is not None and (r[1] is None if t is None else r[1] is not None and t - 40 <= r[1] <= t)]
        at = [r[0] for r in same].index(i)
        want[i] = (sum(near) if near else None, same[max(0, at - 5)][0])
    assert got == want and len(got) == 312


def test_trailing_frames_share_a_busy_sensor(spark):
    """No window over all rows of a sensor: only summaries of its hours meet."""
    from flowengine import workloads

    plan = workloads.queries()["q_win_range"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    windows = [line for line in plan.splitlines() if "Window [" in line and ("flow_id" in line.split("], [")[0] or "_when" in line)]
    assert windows and all("_bucket" in line.split("], [")[1] for line in windows)


def test_assembly_shuffles_packets_once_before_the_flows(spark):
    """No window over a whole five-tuple: packets move by key and bucket, only summaries and flows by key."""
    p = packets(spark, [(0, 2), (100, 16)])
    plan = capture.mark_flows(p, 100)._jdf.queryExecution().optimizedPlan().toString()
    windows = [line for line in plan.splitlines() if "Window [" in line and "ts_ms" in line]
    assert windows and all("_bucket" in line.split("], [")[1] for line in windows)


def test_wide_blocks_reach_the_scan(spark, tmp_path):
    path = str(tmp_path / "wide")
    model.conform(spark.createDataFrame([(bytearray(bytes.fromhex("20010db8" + "00" * 11 + "07")), 1)], "src_ip binary, flow_id long"), schema=model.FLOW6).write.parquet(path)
    found = spark.read.parquet(path).where(criteria.ip_in("src", "2001:db8::/64"))
    plan = found.select("flow_id")._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(src_ip" in plan and "LessThanOrEqual(src_ip" in plan
    assert found.count() == 1 and spark.read.parquet(path).where(criteria.ip_in("any", "2001:db9::/32", "::1/128")).count() == 0
    assert found.first().next_hop == bytearray(16)
