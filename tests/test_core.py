"""Worked examples, goldens and invariants of the core library."""

import datetime
import io
import json
import os
import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from meshlake.functions import sfc
from meshlake.operators import amr, coalesce, costmodel, layout, lookup, mapping, measures
from meshlake.plans import queries as registered
from meshlake.plans.workloads import Setting
from meshlake.sources import sqlapi, store
from meshlake.sources.source import register

SF = "/root/testdata/sf0.001"

# The published construction's table, entry at 8 * state + octant = 16 * digit + next state.
TABLE = (
    1, 114, 19, 100, 53, 69, 35, 84, 3, 54, 119, 70, 16, 32, 104, 88, 73, 116, 57, 10, 80, 96, 40, 24,
    0, 17, 58, 33, 123, 105, 74, 89, 98, 112, 82, 71, 22, 11, 38, 55, 39, 90, 48, 64, 23, 106, 9, 118,
    43, 27, 85, 101, 49, 4, 65, 122, 68, 81, 120, 97, 52, 41, 5, 25, 103, 26, 113, 2, 87, 42, 75, 59,
    107, 91, 21, 37, 115, 66, 7, 50, 34, 51, 18, 8, 86, 67, 102, 117, 72, 56, 83, 36, 121, 6, 99, 20,
)


def plain_encode(x, y, z, bits):
    out = state = 0
    for i in range(bits - 1, -1, -1):
        e = sfc.tables()[0][8 * state + (x >> i & 1) + 2 * (y >> i & 1) + 4 * (z >> i & 1)]
        out, state = out * 8 + (e >> 4), e & 15
    return out


def test_curve_walks_neighbours_and_matches_its_prefixes():
    n = 3
    order = sorted((plain_encode(x, y, z, n), x, y, z) for x in range(8) for y in range(8) for z in range(8))
    assert [p for p, *_ in order] == list(range(512))
    assert all(sum(abs(a - b) for a, b in zip(p[1:], q[1:], strict=True)) == 1 for p, q in zip(order, order[1:], strict=False))
    assert [o[1:] for o in sorted((plain_encode(x, y, z, 1), x, y, z) for x in (0, 1) for y in (0, 1) for z in (0, 1))] == [(0, 0, 0), (0, 1, 0), (0, 1, 1), (0, 0, 1), (1, 0, 1), (1, 1, 1), (1, 1, 0), (1, 0, 0)]
    assert order[-1][1:] == (7, 0, 0)
    assert sfc.tables()[0] == TABLE


def test_long_curves_fold(spark):
    rng = random.Random(1)
    rows = [tuple(rng.randrange(1 << 20) for _ in range(3)) for _ in range(50)]
    df = spark.createDataFrame(rows, "x int, y int, z int").withColumn("s", sfc.hilbert_encode(F.col("x"), F.col("y"), F.col("z"), 20))
    df = df.withColumn("b", sfc.hilbert_decode(F.col("s"), 20))
    for r in df.collect():
        assert r.s == plain_encode(r.x, r.y, r.z, 20) and tuple(r.b) == (r.x, r.y, r.z)


def test_box_cover():
    for box in ((0, 0, 0, 8, 8, 8), (1, 2, 3, 5, 6, 7), (3, 3, 3, 4, 4, 4)):
        cells = {plain_encode(x, y, z, 3) for x in range(box[0], box[3]) for y in range(box[1], box[4]) for z in range(box[2], box[5])}
        exact = lookup.box_cover(box, 3)
        assert {s for a, b in exact for s in range(a, b)} == cells
        assert all(a[1] < b[0] for a, b in zip(exact, exact[1:], strict=False))
        coarse = lookup.box_cover(box, 3, 2)
        assert len(coarse) <= 2 and cells <= {s for a, b in coarse for s in range(a, b)}


def test_goldens(spark):
    s = Setting(spark, SF)
    assert lookup.find_file_local([0, 25, 25, 50], [25, 0, 25, 50], 25) == 2
    assert lookup.find_file_local([0, 25], [25, 0], 25) is None
    rows = {r.level: r for r in amr.level_stats(amr.refine(*points_at(s, "lineitem", 2))).collect()}
    assert [rows[i].refined for i in range(4)] == [64, 506, 67, 0]
    trees = layout.sized_trees(amr.refine(*points_at(s, "lineitem", 2)))
    assert trees.agg(F.sum("bytes")).first()[0] == 171140
    _, _, groups = mapping.snapshot_groups(spark, 64, 16, 8)
    files = {r.file_id: r.b for r in mapping.second_level(trees, groups).groupBy("file_id").agg(F.sum("bytes").alias("b")).collect()}
    assert [files[i] for i in range(8)] == [21228, 20960, 21756, 22020, 22292, 21488, 19900, 21496]
    trace = layout.request_trace(trees, mapping.second_level(trees, groups))
    assert trace.count() == 5925 and layout.request_trace(trees, mapping.second_level(trees, groups), granularity="node").count() == 1466
    assert [coalesce.write_behind(trace, b).count() for b in (256, 4096, 65536)] == [677, 48, 16]


def points_at(s, table, bits):
    from meshlake.functions.domain import points

    return points(s.spark, s.sf_dir, table, bits, 4)


def test_parents_sum_over_children(spark):
    cells = Setting(spark, SF).cells("lineitem")
    up = cells.where("level > 0").selectExpr("sfc", "level - 1 as level", "shiftright(path, 3) as path", "v2").groupBy("sfc", "level", "path").agg(F.sum("v2").alias("below"))
    assert cells.where("refined = 1").join(up, ["sfc", "level", "path"]).where("below <> v2").count() == 0
    d = Setting(spark, SF).domain("lineitem")
    one = amr.refine_by(Setting(spark, SF).points("lineitem")[0], d, lambda c: c.where("n > 4"))
    assert one.exceptAll(cells).count() == 0 and cells.exceptAll(one).count() == 0


def test_overlaps_by_blocks_equal_the_nested_loop(spark):
    rng = random.Random(3)

    def ranges(n, prefix):
        cuts = sorted(rng.randrange(1000) for _ in range(n - 1))
        return spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(zip([0, *cuts], [*cuts, 1000], strict=True))], f"{prefix} int, {prefix}_lo long, {prefix}_hi long")

    a, b = ranges(17, "a"), ranges(23, "b")
    want = sorted(tuple(r) for r in mapping.overlaps(a, b, 0).select("a", "b", "lo", "hi").collect())
    assert want == sorted(tuple(r) for r in mapping.overlaps(a, b, mapping.NESTED_PAIRS + 1).select("a", "b", "lo", "hi").collect())


def test_stores(spark, tmp_path):
    s = Setting(spark, SF)
    cells = s.cells("events").cache()
    procs, first, groups = s.mapping()
    names = ["v1", "v2", "v3", "v4"]
    m = store.Manifest(8, 512, (3, 3, 3), 4, variables=[{"name": v, "type": "double", "width": 8, "position": i, "unit": ""} for i, v in enumerate(names)])
    where = f"file://{tmp_path}/columnar"
    store.write_columnar(cells, first, where, m)
    back, first_back, got = store.open_columnar(spark, where)
    assert got == m and back.drop("file_id").select(cells.columns).exceptAll(cells).count() == 0 and back.count() == cells.count()
    assert lookup.get_box(back, first_back, (0, 0, 0, 4, 4, 4), 3).count() == cells.where(lookup.in_box((0, 0, 0, 4, 4, 4))).count()
    sqlapi.register(spark, where)
    assert spark.sql("select count(*) from octree_cells c join box_ranges(0, 0, 0, 4, 4, 4, 3) r on c.sfc >= r.lo and c.sfc < r.hi").first()[0] == cells.where(lookup.in_box((0, 0, 0, 4, 4, 4))).count()
    where = f"file://{tmp_path}/packed"
    files = store.write_packed(cells, groups, first, where, m, names, 4096)
    want = {r.sfc: bytes(r.data) for r in layout.pack(layout.nest(cells, names)).collect()}
    assert files.agg(F.sum("bytes")).first()[0] == sum(map(len, want.values())) and files.agg(F.sum("trees")).first()[0] == 512
    assert {r.sfc: bytes(r.data) for r in store.read_packed(spark, where).collect()} == want
    assert {r.sfc for r in store.read_packed(spark, where, spark.createDataFrame([(5,), (77,)], "sfc long")).collect()} == {5, 77}
    register(spark)
    rows = spark.read.format("octree_store").option("path", where).load().where("sfc between 60 and 70").collect()
    assert {r.sfc: bytes(r.data) for r in rows} == {k: v for k, v in want.items() if 60 <= k <= 70}


def test_eight_processes_four_files_hundred_trees(spark):
    """The worked example of both strategies: fixed values."""
    procs = mapping.partition_given(spark, [0, 12, 24, 36, 48, 60, 72, 86], 100)
    want = {
        "object": ([(0, 0, 25, 0), (1, 25, 50, 2), (2, 50, 75, 4), (3, 75, 100, 6)], {0: [0, 1, 2], 1: [2, 3, 4], 2: [4, 5, 6], 3: [6, 7]}, (7, 3)),
        "process": ([(0, 0, 24, 0), (1, 24, 48, 2), (2, 48, 72, 4), (3, 72, 100, 6)], {0: [0, 1], 1: [2, 3], 2: [4, 5], 3: [6, 7]}, (4, 2)),
    }
    for strategy, (files, members, (total, chain)) in want.items():
        first = mapping.first_level(procs, 100, 4, 8, strategy)
        assert sorted(tuple(r) for r in first.collect()) == files
        groups = mapping.process_groups(first, procs)
        got = {}
        for r in groups.orderBy("file_id", "proc").collect():
            got.setdefault(r.file_id, []).append(r.proc)
        assert got == members
        h = mapping.handoffs(groups).first()
        assert (h.total, h.chain) == (total, chain)
        assert [(r.file_id, r.sfc_lo, r.sfc_hi) for r in mapping.files_of(groups, 2).orderBy("file_id").collect()] == ([(0, 24, 25), (1, 25, 36)] if strategy == "object" else [(1, 24, 36)])


def test_a_tree_of_six_levels(spark):
    """The worked example of the layout: one node, whose fourth and seventh child are refined, then two nodes, then one a level; k variables."""
    k, tags = 3, [[[3, 6]], [[0], []], [[0]], [[0]], [[0]], [[]]]
    level = lambda nodes: [{"vars": list(range(8 * k)), "tags": [int(o in on) for o in range(8)]} for on in nodes]
    data = layout.pack_tree([1.0, 2.0, 3.0], [level(n) for n in tags])
    assert len(data) == 8 * k + 4 + 24 + 7 * (64 * k + 8)
    assert np.frombuffer(data, "<i4", 7, 8 * k).tolist() == [6, 1, 2, 1, 1, 1, 1]
    assert np.frombuffer(data, "<i1", 8, 8 * k + 28 + 64 * k).tolist() == [0, 0, 0, 1, 0, 0, 1, 0]
    cells = layout.unfold(data, k)
    assert len(cells) == 1 + 7 * 8 and [sum(c[0] == n for c in cells) for n in range(7)] == [1, 8, 16, 8, 8, 8, 8]
    assert [c[1] for c in cells if c[0] == 1 and c[5]] == [3, 6] and sorted({c[1] >> 3 for c in cells if c[0] == 2}) == [3, 6]
    for damaged in (data[:-1], data + b"x", data[: 8 * k] + b"\x05" + data[8 * k + 1 :], data[:-1] + b"\x01", data[: 8 * k + 28 + 64 * k + 3] + b"\0" + data[8 * k + 28 + 64 * k + 4 :]):
        with pytest.raises(ValueError):
            layout.unfold(damaged, k)
    df = spark.createDataFrame([(0, data)], "sfc long, data binary")
    rows = layout.unpack(df, k).withColumn("child", F.col("path").bitwiseAND(7))
    assert layout.validate(rows).count() == 0
    assert {r.kind for r in layout.validate(rows.where("not (level = 3 and path = 0)")).collect()} <= {"node count", "no refined parent"} and layout.validate(rows.where("level <> 4")).count() > 0


def test_look_ups_prune_the_stored_snapshot(spark, capsys):
    s = Setting(spark, SF)
    for name, files in (("get_tree", 1), ("get_range", 3), ("get_box", None), ("get_box_64th", None)):
        registered.queries()[name](spark, SF).explain("formatted")
        plan = capsys.readouterr().out
        scan = plan[plan.index("Scan parquet") :]
        assert "PartitionFilters: [" in scan and "file_id" in scan.split("PartitionFilters: [")[1].split("\n")[0], name
        assert "sfc" in scan.split("PushedFilters: [")[1].split("\n")[0], name
    registered.queries()["project_variables"](spark, SF).explain("formatted")
    assert "v1" not in capsys.readouterr().out.split("ReadSchema:")[1].split("\n")[0]
    cells, first, m = store.open_columnar(spark, s.columnar("lineitem"))
    newer = store.open_columnar(spark, s.columnar("lineitem"), cells.schema.add("v5", "long"))[0]
    assert newer.where("v5 is null and v1 is not null").count() == cells.count()
    table = {r.key: r.value for r in store.parameters(spark, m).select(F.explode("parameters")).collect()}
    assert table["files"] == "8" and table["trees"] == "512" and table["strategy"] == "object" and json.loads(table["variables"])[2]["name"] == "v3"


def test_a_dump_is_restarted_at_any_scale(spark, tmp_path):
    s = Setting(spark, SF)
    where = s.packed("events")
    want = {r.sfc: bytes(r.data) for r in layout.pack(layout.nest(s.cells("events"), ["v1", "v2", "v3", "v4"])).collect()}
    for procs in (1, 4, 8, 16, 32, 64, 700):
        got = store.restart(spark, where, procs).collect()
        assert {r.sfc: bytes(r.data) for r in got} == want and len(got) == len(want)
        assert all(r.proc * 512 // procs <= r.sfc < (r.proc + 1) * 512 // procs for r in got)
    # More files than trees: some are empty; an older snapshot leaves nothing behind.
    cells = s.cells("events")
    _, first, groups = mapping.snapshot_groups(spark, 512, 4, 600)
    m = store.Manifest(600, 512, (3, 3, 3), 4)
    path = f"file://{tmp_path}/p"
    store.write_packed(cells, groups, first, path, m, ["v1", "v2", "v3", "v4"])
    assert len(os.listdir(f"{tmp_path}/p/packed")) == 600
    _, first, groups = mapping.snapshot_groups(spark, 512, 4, 3)
    m.files = 3
    spark.conf.set("meshlake.buffer.bytes", "1000")
    try:
        files = store.write_packed(cells, groups, first, path, m, ["v1", "v2", "v3", "v4"])
        assert all(r.operations == -(-r.bytes // 1000) for r in files.collect())
    finally:
        spark.conf.unset("meshlake.buffer.bytes")
    assert sorted(os.listdir(f"{tmp_path}/p/packed")) == ["0.bin", "1.bin", "2.bin"] and {r.sfc: bytes(r.data) for r in store.restart(spark, path, 5).collect()} == want


def test_overlaps_of_other_processes_are_found(spark):
    rows = [(1, 0, "write", 0, 0, 50), (0, 0, "write", 0, 10, 90), (0, 1, "write", 0, 40, 20)]
    reqs = spark.createDataFrame(rows, "proc int, seq long, op string, file_id int, offset long, length long")
    for block in (8, 64, 1 << 20):
        assert measures.overlaps(reqs, block).first().overlaps == 2
        assert {r.metric: r.value for r in coalesce.diagnose(reqs, block=block).collect()}["overlaps"] == 2
    rng = random.Random(8)
    rows = [(rng.randrange(5), i, "write", rng.randrange(2), rng.randrange(4000), rng.randrange(1, 90)) for i in range(400)]
    reqs = spark.createDataFrame(rows, "proc int, seq long, op string, file_id int, offset long, length long")
    order = sorted(rows, key=lambda r: (r[4], r[0], r[1]))
    want = {f: sum(any(b[3] == f and b[0] != a[0] and b[4] + b[5] > a[4] for b in order[:i]) for i, a in enumerate(order) if a[3] == f) for f in (0, 1)}
    foreign = {f: sum(x[0] != y[0] for x, y in zip([r for r in order if r[3] == f], [r for r in order if r[3] == f][1:], strict=False)) for f in (0, 1)}
    for block in (16, 100, 1 << 20):
        assert {r.file_id: r.overlaps for r in measures.overlaps(reqs, block).collect()} == want
        assert {r.file_id: r.foreign for r in measures.interleave(reqs, block).collect()} == foreign


def test_read_ahead_of_any_order_equals_a_plain_walk(spark):
    rng = random.Random(9)
    rows = [(p, i, "read", f, rng.randrange(9000), rng.randrange(0, 700)) for p in range(3) for f in range(2) for i in range(60)]
    reqs = spark.createDataFrame(rows, "proc int, seq long, op string, file_id int, offset long, length long")
    ends = {f: max(r[4] + r[5] for r in rows if r[3] == f) for f in range(2)}
    for anchor in ("request", "aligned"):
        want, held = {}, {}
        for p, i, _, f, offset, length in rows:
            if length:
                held_bytes = held.setdefault((p, f), set())
                loads = 0
                for at in range(offset, offset + length):
                    if at not in held_bytes:
                        start = at if anchor == "request" else at // 512 * 512
                        held_bytes = set(range(start, max(at + 1, min(start + 512, ends[f]))))
                        loads += 1
                held[p, f] = held_bytes
                want[p, i, f] = loads, not loads
        assert {(r.proc, r.seq, r.file_id): (r.loads, r.hit) for r in coalesce.read_ahead_any(reqs, 512, anchor).collect()} == want


def test_flush_ends_a_run(spark):
    rows = [(0, i, "write", 0, 30 * i, 30, i in (3, 7)) for i in range(12)]
    reqs = spark.createDataFrame(rows, "proc int, seq long, op string, file_id int, offset long, length long, flush boolean")
    got = sorted((r.offset, r.length) for r in coalesce.write_behind(reqs, 100, flush="flush").collect())
    assert got == [(0, 100), (100, 20), (120, 100), (220, 20), (240, 100), (340, 20)]


def test_modelled_orders(spark):
    rows = registered.queries()["cost_model_rates"](spark, SF).collect()
    write, read = ({(r.files, r.procs): r[c] for r in rows} for c in ("rate", "read_rate"))
    for m, best in ((16, 128), (64, 512), (128, 1024)):
        assert max((w, -n) for (f, n), w in write.items() if f == m)[1] == -m and max((w, -n) for (f, n), w in read.items() if f == m)[1] == -best
    for n in (256, 512, 1024):
        assert write[16, n] < write[64, n] and abs(write[64, n] - write[128, n]) < 0.1 * write[64, n]
    rows = registered.queries()["sweep_buffer"](spark, SF).collect()
    rate = {(r.procs, r.files, r.placement, r.buffer): r.rate for r in rows}
    for n, m in ((16, 16), (64, 16)):
        assert all(rate[n, m, "vertical", 64 * 8**i] == rate[n, m, "horizontal", 64 * 8**i] for i in range(9))
    assert all((rate[16, 1, "horizontal", 64 * 8**i] > rate[16, 1, "vertical", 64 * 8**i]) == (64 * 8**i >= 4096) for i in range(9))
    by = [rate[16, 1, "horizontal", 64 * 8**i] for i in range(9)]
    assert by[8] < by[7] and max(by) == by[6] == by[7] and rate[16, 16, "vertical", 1 << 24] > rate[16, 1, "vertical", 1 << 24]
    runs = spark.createDataFrame([("a", 1.0), ("a", 2.0), ("a", 6.0)], "q string, s double")
    r = measures.summarise_runs(runs, ["q"], "s").first()
    assert (r.runs, r["mean"], r.least, r.most) == (3, 3.0, 1.0, 6.0) and abs(r.deviation - 7**0.5) < 1e-9
    places = spark.createDataFrame([(2, 0), (2, 70000), (31, 5)], "f int, o long").select(costmodel.placement("vertical", F.col("f"), F.col("o"), 4, 65536).alias("v"), costmodel.placement("horizontal", F.col("f"), F.col("o"), 4, 65536).alias("h")).collect()
    assert [tuple(r) for r in places] == [(2, 2), (2, 3), (1, 1)]


def test_indexed_look_ups_of_files_agree(spark):
    rng = random.Random(21)
    cuts = sorted(rng.randrange(5000) for _ in range(39))
    first = spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(zip([0, *cuts], [*cuts, 5000], strict=True))], "file_id int, sfc_lo long, sfc_hi long")
    keys = spark.createDataFrame([(rng.randrange(-10, 5100),) for _ in range(500)], "sfc long")
    want = sorted(tuple(r) for r in lookup.find_file(keys, first).select("sfc", "file_id").collect())
    assert want == sorted(tuple(r) for r in lookup.find_file_merged(keys, first).collect())
    old, mapping.BROADCAST_RANGES = mapping.BROADCAST_RANGES, 1
    try:
        assert want == sorted(tuple(r) for r in mapping.in_ranges(keys, first).select("sfc", "file_id").collect())
    finally:
        mapping.BROADCAST_RANGES = old


def test_streamed_buffer_equals_the_batch(spark, tmp_path):
    from meshlake.streaming import streams

    rng = random.Random(5)
    rows, at = [], {}
    for i in range(600):
        p = rng.randrange(4)
        f, op = at.get(p, (0, "write", 0))[:2] if rng.random() < 0.97 else (rng.randrange(3), rng.choice(["write", "read"]))
        offset = at[p][2] if p in at and at[p][:2] == (f, op) and rng.random() < 0.97 else rng.randrange(10**6)
        length = rng.choice([0, 5, 40, 90, 700])
        rows.append((p, i, datetime.datetime(2024, 1, 1) + datetime.timedelta(seconds=i), op, f, offset, length))
        at[p] = f, op, offset + length
    schema = "proc int, seq long, ts timestamp, op string, file_id int, offset long, length long"
    want = None
    for k, ends in enumerate((True, False)):
        sent = list(rows)
        if ends:
            sent += [(p, 600 + p, rows[-1][2], streams.CLOSE, 0, 0, 0) for p in range(4)]
        else:  # another process's late request moves the watermark on
            sent += [(9, 700, rows[-1][2] + datetime.timedelta(days=1), "write", 0, 0, 200), (9, 701, rows[-1][2] + datetime.timedelta(days=2), "write", 0, 200, 1)]
        src = f"{tmp_path}/in{k}"
        for j, n in enumerate(range(0, len(sent), 150)):
            spark.createDataFrame(sent[n : n + 150], schema).coalesce(1).write.parquet(f"{src}/p{j}")
        if not ends:
            spark.createDataFrame(sent[-1:], schema).where("false").coalesce(1).write.parquet(f"{src}/p99")
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{src}/*").withWatermark("ts", "1 minute")
        out = streams.coalesce_stream(stream, 200, None if ends else "10 minutes")
        q = out.writeStream.format("memory").queryName(f"ops{k}").outputMode("append").option("checkpointLocation", f"{tmp_path}/ck{k}").trigger(availableNow=True).start()
        q.awaitTermination(240)
        got = sorted((r.proc, r.file_id, r.op, r.offset, r.length) for r in spark.table(f"ops{k}").where("proc < 9").collect())
        # A buffer holds one stretch at a time: runs of a process over all its files.
        batch = []
        for p in range(4):
            start = fill = 0
            file = kind = None
            for _, _, _, op, f, offset, length in (r for r in rows if r[0] == p and r[6]):
                if fill and (f != file or op != kind or offset != start + fill):
                    batch.append((p, file, kind, start, fill))
                    fill = 0
                if not fill:
                    file, kind, start = f, op, offset
                fill += length
                while fill >= 200:
                    batch.append((p, file, kind, start, 200))
                    start, fill = start + 200, fill - 200
            if fill:
                batch.append((p, file, kind, start, fill))
        want = sorted(batch)
        assert got == want, ends


def test_phases_and_snapshots(spark, tmp_path):
    from meshlake.streaming import streams

    log = Setting(spark, SF).access_log.select("proc", F.col("ts").cast("timestamp").alias("ts"), "length")
    batch = streams.phases(log, "2 hours")
    assert batch.agg(F.sum("n"), F.sum("bytes")).first() == log.agg(F.count("*"), F.sum("length")).first()
    times = {}
    for r in log.orderBy("ts").collect():
        ends = times.setdefault(r.proc, [])
        if ends and r.ts < ends[-1] + datetime.timedelta(hours=2):
            ends[-1] = r.ts
        else:
            ends.append(r.ts)
    assert {r.proc: r["count"] for r in batch.groupBy("proc").count().collect()} == {p: len(x) for p, x in times.items()}
    write = streams.snapshot_sink(f"{tmp_path}/snap")
    day = lambda d, n: spark.createDataFrame([(d, i) for i in range(n)], "step int, v int")
    write(day(1, 5), 0)
    write(day(2, 7), 1)
    write(day(2, 3), 1)  # the batch again
    assert {r.step: r["count"] for r in spark.read.parquet(f"{tmp_path}/snap").groupBy("step").count().collect()} == {1: 5, 2: 3}


def test_wide_cells_are_means(spark):
    got = registered.queries()["wide_cells_embeddings"](spark, SF).collect()
    sums = {}
    for r in spark.read.parquet(f"{SF}/embeddings.parquet").collect():
        at = tuple(max(0, min(3, int(np.floor((float(v) + 0.5) * 4)))) for v in r.embedding[:3])
        for k, v in enumerate(r.embedding):
            sums.setdefault((*at, k), []).append(float(v))
    assert {(r.fx, r.fy, r.fz, r.k): r.n for r in got} == {x: len(v) for x, v in sums.items()}
    assert all(abs(r["mean"] - np.mean(sums[r.fx, r.fy, r.fz, r.k])) < 1e-8 for r in got)


def test_coalescing_file_counts_operations():
    raw = io.BytesIO()
    with coalesce.CoalescingFile(raw, 1000) as f:
        for i in range(100):
            f.write(bytes([i]) * 35)
    assert f.operations == 4 and raw.getvalue() == b"".join(bytes([i]) * 35 for i in range(100))
    f = coalesce.CoalescingFile(raw, 1000)
    assert b"".join(f.read(35) for _ in range(100)) == raw.getvalue() and f.operations == 4
    f.seek(10)
    f.write(b"xy")
    f.seek(0)
    assert f.read(12) == raw.getvalue()[:12] and raw.getvalue()[10:12] == b"xy"


def test_streams_equal_batches(spark, tmp_path):
    from meshlake.plans.workloads import Setting
    from meshlake.streaming import streams

    log = Setting(spark, SF).access_log.select("proc", "seq", "ts", "op", "file_id", "length")
    src = f"{tmp_path}/in"
    log.orderBy("seq").coalesce(1).write.parquet(src)
    stream = spark.readStream.schema(log.schema).option("maxFilesPerTrigger", 1).parquet(src).withColumn("ts", F.col("ts").cast("timestamp"))
    q = streams.iops_stream(stream, "1 hour").writeStream.format("memory").queryName("iops").outputMode("append").option("checkpointLocation", f"{tmp_path}/c1").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(r.start, r.op): (r.n, r.bytes) for r in spark.table("iops").collect()}
    want = {(r.start, r.op): (r.n, r.bytes) for r in log.withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.window("ts", "1 hour").start.alias("start"), "op").agg(F.count("*").alias("n"), F.sum("length").alias("bytes")).collect()}
    assert got.items() <= want.items() and len(got) > 0.8 * len(want)


@pytest.mark.parametrize("name", ["refine_cells_events", "process_groups_object_fig4", "second_level_scan", "write_behind_ops_4k", "two_phase", "throughput_events"])
def test_sql_twins(spark, name):
    con = duckdb.connect()
    for t in ("lineitem", "orders", "events", "documents", "labels", "conversations", "pages", "customer", "nation"):
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = registered.queries()[name](spark, SF)
    cols = sorted(df.columns)
    want = con.sql(registered.oracle_sql()[name])
    assert sorted(map(str, (tuple(r) for r in df.select(*cols).collect()))) == sorted(map(str, want.select(*[f'"{c}"' for c in cols]).fetchall()))


@pytest.mark.parametrize("name", ["data_sieving", "data_sieving_box"])
def test_sieving_takes_every_request(spark, name):
    test_sql_twins(spark, name)
    trace = Setting(spark, SF).trace("events") if name == "data_sieving" else registered._box_updates(Setting(spark, SF))
    got = registered.queries()[name](spark, SF).groupBy("op").agg(F.sum("transferred").alias("t"), F.sum("extra").alias("e"), F.sum("operations").alias("o"), F.sum("chunks").alias("c")).collect()
    asked = {r.op: r.n for r in trace.groupBy("op").agg(F.sum("length").alias("n")).collect()}
    assert {r.op: r.t - r.e for r in got} == asked
    assert all((r.e > 0) == (name == "data_sieving_box") and (r.o > r.c) == (name == "data_sieving_box" and r.op == "write") for r in got)
