"""Order passing, training, archive, data source, streaming and SQL functions."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tokenblocks import queries, sql, workloads
from tokenblocks.functions.kernels import coders
from tokenblocks.operators import blocks, codecs, correlate, layouts, lightweight, lossy, measures, streams, tabular, train
from tokenblocks.plans import planner
from tokenblocks.sources import archive, datasource, io
from tokenblocks.streaming import blocks as streaming

HOST = [str(x) for x in [1, 2, 1, 1, 2, 2, 1, 1, 2, 1, 2, 1]]
AGENT = list("ababbaaababa")
APP = list("FEFMEOFFEFEF")


def test_two_predictors_beat_each_alone(spark):
    table = pa.table({"host": HOST, "agent": AGENT, "app": APP})
    order = lambda chain: correlate.encode_chain(table, [*chain, "app"])[chain[-1]].perm
    apps = lambda perm: "".join(APP[i] for i in perm)
    assert apps(order(["host"])) == "FFMFFFFEEOEE" and apps(order(["agent"])) == "FFOFFFFEMEEE"
    assert apps(order(["host", "agent"])) == "FFFFFFOMEEEE" and apps(order(["agent", "host"])) == "FFFFFFMOEEEE"
    df = spark.createDataFrame([(0, i, *r) for i, r in enumerate(zip(HOST, AGENT, APP))], "block_id long, rid int, host string, agent string, app string")
    runs = {r.predictors: r.runs for r in correlate.compare_orders(df, "app", {"host": ["host"], "agent": ["agent"], "both": ["agent", "host"]}).collect()}
    assert runs["both"] < min(runs["host"], runs["agent"])


def test_order_passing_equals_permuting_first():
    rng = np.random.default_rng(0)
    a, b = pa.array([f"k{x}" for x in rng.integers(0, 50, 2000)]), pa.array([f"v{x}" for x in rng.integers(0, 9, 2000)])
    chain = correlate.encode_chain(pa.table({"a": a, "b": b}), ["a", "b"])
    moved = correlate.encode_prepermuted(b, chain["a"].perm)
    assert codecs.container.open_(chain["b"].data)["payload"] == codecs.container.open_(moved.data)["payload"]
    three = correlate.encode_with(pa.table({"a": a, "b": b, "c": a}), "c", "b", "a")
    assert three.tokens == 2000


def test_dependency_nearly_vanishes():
    rng = np.random.default_rng(1)
    key = rng.integers(0, 300, 20_000)
    names = [f"name-{k * 7919 % 300}" for k in range(300)]
    table = pa.table({"key": pa.array([str(k) for k in key]), "name": pa.array([names[k] for k in key])})
    alone = len(codecs.encode(table.column("name"), "cot").data)
    predicted = len(correlate.encode_chain(table, ["key", "name"])["name"].data)
    assert predicted < 0.1 * alone


def test_planner():
    parents = {"c": "b", "b": "a", "d": None}
    assert planner.closure(["c"], parents) == ["a", "b", "c"] and planner.closure(["d", "b"], parents) == ["d", "a", "b"]
    with pytest.raises(ValueError):
        planner.closure(["x"], {"x": "y", "y": "x"})


def test_branching_is_best_and_acyclic():
    edges = [("a", "b", 10.0), ("b", "a", 9.0), ("a", "c", 3.0), ("b", "c", 5.0), ("c", "a", 2.0)]
    assert correlate.branching(edges, ["a", "b", "c"]) == {"a": None, "b": "a", "c": "b"}
    import itertools
    import random

    rng = random.Random(3)
    for _ in range(60):
        nodes = list("abcd")
        edges = [(x, y, float(rng.randint(0, 9))) for x, y in itertools.permutations(nodes, 2)]
        gain = {(x, y): g for x, y, g in edges}
        best = 0.0
        for choice in itertools.product([None, *nodes], repeat=4):
            parents = dict(zip(nodes, choice))
            try:
                [planner.ancestors(n, parents) for n in nodes]
            except ValueError:
                continue
            if all(p != n for n, p in parents.items()):
                best = max(best, sum(gain[p, n] for n, p in parents.items() if p))
        got = correlate.branching(edges, nodes, depth=9)
        assert abs(sum(gain[p, n] for n, p in got.items() if p) - best) < 1e-9


def test_archive_prunes_and_restores(spark, small, tmp_path):
    df = io.table(spark, small, "orders", ["o_orderkey", "o_orderstatus", "o_totalprice", "o_orderdate"])
    path = str(tmp_path / "a")
    archive.write(df, path, order=["o_orderkey"], tokens_per_block=100, plan={"o_orderstatus": ("bz2", "auto", None)}, day="2024-01-02")
    back = archive.read(spark, path, df.schema)
    assert back.exceptAll(df).count() == df.exceptAll(back).count() == 0
    stored = archive.index(spark, path)
    few = archive.matching_blocks(stored, "o_orderkey", "<", 150).count()
    assert 0 < few < stored.select("block_id").distinct().count() / 2
    got = archive.read(spark, path, df.schema, ["o_totalprice"], [("o_orderkey", "<", 150), ("o_orderstatus", "=", "F")])
    want = df.where("o_orderkey < 150 and o_orderstatus = 'F'").select("o_totalprice")
    assert sorted(got.collect()) == sorted(want.collect())
    archive.write(df, path, tokens_per_block=100, day="2024-02-02")  # blocks of two writes don't mix
    assert archive.read(spark, path, df.schema).count() == 2 * df.count()
    assert archive.read(spark, path, df.schema, days=["2024-01-02"]).exceptAll(df).count() == 0
    archive.recompress(spark, path, str(tmp_path / "b"), df.schema, "2024-06-01", {"o_orderkey": ("cot", "varint", None)})
    assert archive.read(spark, str(tmp_path / "b"), df.schema).exceptAll(df.union(df)).count() == 0
    archive.create_view(spark, path, df.schema, "packed_orders")
    assert spark.sql("select count(*) n from packed_orders").first().n == 2 * df.count()


def test_data_source(spark, small, tmp_path):
    datasource.register(spark)
    df = io.table(spark, small, "orders", ["o_orderkey", "o_orderpriority"])
    path = str(tmp_path / "src")
    df.repartition(2).write.format("blockarchive").option("path", path).option("tokens_per_block", "200").mode("append").save()
    ddl = "o_orderkey long, o_orderpriority string"
    back = spark.read.format("blockarchive").option("path", path).option("schema", ddl).load()
    assert back.exceptAll(df).count() == 0 and back.count() == df.count()
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    try:
        pushed = spark.read.format("blockarchive").option("path", path).option("schema", ddl).option("pushdown", "true").load().where("o_orderkey < 100")
        assert pushed.count() == df.where("o_orderkey < 100").count()
    finally:
        spark.conf.unset("spark.sql.python.filterPushdown.enabled")
    stream = spark.readStream.format("blockarchive").option("path", path).option("schema", ddl).load()
    out = stream.writeStream.format("blockarchive").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state"))
    streaming.drain(out)
    again = spark.read.format("blockarchive").option("path", str(tmp_path / "out")).option("schema", ddl).load()
    assert again.count() == df.count()


def test_late_rows_overflow(spark, small, tmp_path):
    df = queries._events(spark, small).select("event_id", "ts")
    streaming.drain(streaming.to_archive(df, str(tmp_path / "a"), str(tmp_path / "s"), ts="ts", overflow=str(tmp_path / "late"), late_before="2024-01-10"))
    kept = archive.decode(spark.read.parquet(str(tmp_path / "a")).drop("batch"), df.schema).count()
    late = archive.decode(spark.read.parquet(str(tmp_path / "late")).drop("batch"), df.schema).count()
    total = io.table(spark, small, "events").count()
    assert kept + late == total and late == io.table(spark, small, "events").where("ts < timestamp_ntz'2024-01-10'").count()


def test_sql_functions(spark):
    sql.register(spark)
    row = spark.sql("select unpack(pack(cast('banana' as binary), 'cot')) u, mtf(cast('aab' as binary)) m, zrle(mtf(cast('aab' as binary))) z, round(h0(cast('aabb' as binary)), 3) h, bwt(cast('banana' as binary)) b").first()
    assert bytes(row.u) == b"banana" and list(row.m) == [97, 0, 98] and row.z == [98, 0, 99] and row.h == 1.0 and bytes(row.b) == b"annbaa"
    df = spark.createDataFrame([(1, 0, "x"), (1, 1, "y"), (2, 0, "z")], "g long, rid int, t string")
    df.createOrReplaceTempView("tok")
    packed = spark.sql("select g, pack_agg(t, rid, 'cot') p from tok group by g")
    packed.createOrReplaceTempView("packed")
    got = spark.sql("select g, d.rid, d.token from packed, lateral decode_block(p) d")
    assert sorted(map(tuple, got.collect())) == [(1, 0, "x"), (1, 1, "y"), (2, 0, "z")]
    assert [tuple(r) for r in spark.sql("select * from byte_columns('ab')").collect()] == [(1, 97), (2, 98)]


def test_blocks(spark, small):
    df = blocks.assign(io.table(spark, small, "orders", ["o_orderkey"]), ["o_orderkey"], 100)
    rows = df.orderBy("o_orderkey").collect()
    assert [(r.block_id, r.rid) for r in rows] == [(k // 100, k % 100) for k in range(len(rows))]
    parts = [pa.record_batch({"x": list(range(7))}), pa.record_batch({"x": list(range(5))})]
    assert [t.num_rows for t in blocks.rechunk(iter(parts), 5)] == [5, 5, 2]
    assert blocks.suggest(8) > 50_000


def test_training(spark, small):
    df = io.table(spark, small, "lineitem")
    measured, plan = train.choose(df, ["l_orderkey", "l_returnflag"], workloads.LINE_ORDER, 3000)
    assert plan["l_orderkey"][0] in ("cot", "scatter")
    chosen = spark.createDataFrame([(s, p[0]) for s, p in plan.items()], "stream string, codec string")
    assert train.regret(measured, chosen).first().regret == 1.0


def test_tabular_and_lossy(spark):
    rng = np.random.default_rng(0)
    a = rng.integers(65, 70, 800)
    rows = np.stack([a, a + 1, rng.integers(65, 90, 800), (a * 3) % 7 + 65], axis=1).astype(np.uint8)
    split, deps = tabular.partition_columns(rows), tabular.dependencies(rows)
    for codec in ("zlib", "cot"):
        assert (tabular.decode_partition(tabular.code_partition(rows, split, codec), split, 800, codec) == rows).all()
    for carry in (False, True):
        parts = tabular.code_dependencies(rows, deps, carry)
        assert (tabular.decode_dependencies(parts, deps, 800, carry) == rows).all()
    assert deps.predictors and sum(map(len, tabular.code_dependencies(rows, deps))) < sum(len(coders.backend_pack(rows[:, c])) for c in range(4))
    df = spark.createDataFrame([(i, float(i % 100), float(3 * (i % 100))) for i in range(2000)], "id long, x double, y double")
    out, tree = lossy.tree_code(df, "y", ["x"], 5.0, ["id"])
    assert tree.feature == "x" and measures.lossy_error(out, "y", "y_out").first().max_error <= 5.0


def test_lightweight(spark):
    df = spark.createDataFrame([(f"{k % 8:012d}",) for k in range(100)], "t string")
    codes = lightweight.dictionary(df, "t")
    assert codes.count() == 8 and codes.agg(lightweight.code_bits(F.count("*")).alias("b")).first().b == 3


def test_markup():
    text = "<!DOCTYPE html><p class='a'>x &amp; <b>y</b><br>z</p> tail"
    tags, leaves = streams.split_markup(text)
    assert streams.join_markup(tags, [x for _, x in leaves]) == text and ("/p/b", "y") in leaves


def test_predictors_on_the_star_join(spark):
    rows = {r.stream: r for r in workloads.predictors(spark, "/root/testdata/sf0.01").collect()}
    for s in ("p_brand", "p_name", "p_type", "p_retailprice", "s_name", "n_name", "r_name"):
        assert rows[s].reduction >= 0.8, (s, rows[s])
        assert rows[s].predicted_bytes < rows[s].bz2_bytes
    assert rows["r_name"].factor > 100


def test_signs_of_the_workloads(spark):
    d = "/root/testdata/sf0.01"
    strings = {(r.table, r.stream): r.ratio for r in workloads.strings(spark, d).collect()}
    assert strings["pages", "url"] > 1 and strings["documents", "source"] > 1
    sizes = {r.tokens_per_block: r.packed_bytes for r in workloads.block_sizes(spark, d, (1024, 16_384)).collect()}
    assert sizes[16_384] < sizes[1024]
    widths = {(r.stream, r.codec): r.packed_bytes for r in workloads.width_sweep(spark, d).collect()}
    assert widths["w1", "cot"] < widths["w1", "bz2"]


def test_count_blocks(spark, small, tmp_path):
    pytest.importorskip("google.protobuf", reason="the state server of Spark speaks protobuf")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        df = queries._events(spark, small).select("user_id", "event_id")
        out = streaming.count_blocks(df, "user_id", {"user_id": "long", "event_id": "long"}, 3)
        streaming.drain(out.writeStream.format("parquet").option("path", str(tmp_path / "o")).option("checkpointLocation", str(tmp_path / "s")))
        rows = spark.read.parquet(str(tmp_path / "o")).groupBy("user_id", "block").count().collect()
        assert rows and {r["count"] for r in rows} == {3}
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_short_names(spark, small):
    import tokenblocks as tb

    df = io.table(spark, small, "orders", ["o_orderkey", "o_orderpriority"])
    packed = tb.encode(df, order=["o_orderkey"])
    assert tb.decode(packed, df.schema).exceptAll(df).count() == 0
    assert tb.report(packed).where("stream is null and dataset is null").count() == 1
    assert all(callable(getattr(tb, n)) for n in tb.__all__)
    spread = tb.encode(df, tokens_per_block=300, spread=True)
    assert tb.decode(spread, df.schema).exceptAll(df).count() == 0 and spread.select("block_id").distinct().count() == 5


def test_bounds_lose_no_match(spark, tmp_path):
    """Neighbours of integers that doubles can't tell apart, NaN, infinities, decimals and nulls, on every operator."""
    big, nan = 1 << 53, float("nan")
    rows = [(k, v, d, m) for k, (v, d, m) in enumerate([(big + 1, nan, "0.1"), (big, 1.5, "-5.25"), (-big - 1, float("-inf"), None), (None, None, "99999999999999999999.01"), ((1 << 63) - 1, float("inf"), "7"), (3, nan, "0")])]
    df = spark.createDataFrame(rows, "k long, v long, d double, m string").selectExpr("k", "v", "d", "cast(m as decimal(38,2)) m")
    archive.write(df.repartition(2), f"{tmp_path}/a", tokens_per_block=1)
    blocks_ = archive.index(spark, f"{tmp_path}/a").cache()
    of = {r.block_id: r.k for r in archive.decode(spark.read.schema(f"{archive.SCHEMA}, day string").parquet(f"{tmp_path}/a"), df.schema, ["k"], with_place=True).collect()}
    for column, values in {"v": [big, big + 1, -big - 1, (1 << 63) - 1, 4], "d": [1.5, nan, float("inf"), 0.0], "m": [0, 7, 5]}.items():
        for op in ("=", "<", "<=", ">", ">="):
            for value in values:
                literal, c = F.lit(value), F.col(column)
                want = {r.k for r in df.where({"=": c == literal, "<": c < literal, "<=": c <= literal, ">": c > literal, ">=": c >= literal}[op]).collect()}
                kept = {of[r.block_id] for r in archive.matching_blocks(blocks_, column, op, value).collect()}
                assert want <= kept, (column, op, value)
                for r in blocks_.where(F.col("stream") == column).collect():
                    if r.n_nulls < r.n_tokens and of[r.block_id] in want:
                        assert planner.holds(op, value, r.min_number, r.max_number)
    got = archive.read(spark, f"{tmp_path}/a", df.schema, ["k"], [("v", "<", big + 1), ("d", ">", 1.0)])
    assert sorted(r.k for r in got.collect()) == [1, 5]


def test_stream_reads_every_file_once_whatever_its_name(spark, tmp_path):
    """Appends between batches, with names that sort before those already read."""
    from tokenblocks.sources import datasource

    datasource.register(spark)
    path, seen = f"{tmp_path}/a", []
    for round_ in range(4):
        rows = spark.createDataFrame([(100 * round_ + k, f"r{k}") for k in range(4)], "k long, t string").repartition(2)
        rows.write.format("blockarchive").option("path", path).mode("append").save()
        stream = spark.readStream.format("blockarchive").option("path", path).option("schema", "k long, t string").load()
        stream.writeStream.foreachBatch(lambda df, _: seen.extend(r.k for r in df.collect())).option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start().awaitTermination(60)
    assert sorted(seen) == sorted(100 * r + k for r in range(4) for k in range(4))


def test_two_readers_share_a_log(tmp_path):
    import threading

    from tokenblocks.sources import datasource

    for k in range(20):
        (tmp_path / f"{k:02d}.parquet").write_bytes(b"")
    found = []
    workers = [threading.Thread(target=lambda: found.append(datasource.FileLog(str(tmp_path), "x").advance())) for _ in range(8)]
    [w.start() for w in workers]
    [w.join() for w in workers]
    listed = [f for files in datasource.FileLog(str(tmp_path), "x").entries().values() for f in files]
    assert len(listed) == len(set(listed)) == 20


def test_a_read_opens_only_what_it_needs(spark, tmp_path):
    df = spark.range(20_000).selectExpr("id k", "id % 7 a", "cast(id as string) b", "uuid() c")
    for part in range(10):
        archive.write(df.where(f"k div 2000 = {part}").coalesce(1), f"{tmp_path}/a", tokens_per_block=500)
    where = [("k", ">=", 9000), ("k", "<", 9100)]
    picked = archive.select(spark, f"{tmp_path}/a", ["a"], where)
    files = [f for f in picked.inputFiles() if "_index" not in f]
    assert {f.split("stream=")[1].split("/")[0] for f in files} == {"k", "a"}
    assert len(files) < 0.2 * archive.index(spark, f"{tmp_path}/a").select("file").distinct().count()
    read, every = archive.scan_cost(spark, f"{tmp_path}/a", ["a"], where).first()
    assert 0 < read * 10 < every
    got = archive.read(spark, f"{tmp_path}/a", df.schema, ["a"], where)
    assert sorted(r.a for r in got.collect()) == sorted(k % 7 for k in range(9000, 9100))
    assert archive.read(spark, f"{tmp_path}/a", df.schema, ["a"], [("k", ">", 50_000)]).count() == 0
    many = archive.decode(archive.select(spark, f"{tmp_path}/a", ["a"], where, most=0), df.schema, ["a"], where, {c: None for c in df.columns})
    assert sorted(r.a for r in many.collect()) == sorted(r.a for r in got.collect())


def test_nulls_and_separators_survive(spark):
    rows = [(0, 0, "a\x1fb", None), (0, 1, None, "x"), (0, 2, "", "\x1e1"), (0, 3, "\x1e", "\x1e\x1f\x1e2"), (0, 4, "\x1e2", ""), (1, 0, None, None)]
    df = spark.createDataFrame(rows, "block_id long, rid int, a string, b string")
    for layout in (layouts.row_major, layouts.block_columns, layouts.column_major):
        back = layouts.restore(layout(df, ["a", "b"], "zlib"), ["a", "b"]).select("a", "b")
        assert back.exceptAll(df.select("a", "b")).count() == 0 and back.count() == len(rows), layout
    codes = lightweight.dictionary(df, "a")
    coded = lightweight.encode_dictionary(df, "a", codes)
    assert coded.count() == len(rows) and coded.where("code is null").count() == 0
    assert lightweight.decode_dictionary(coded.drop("a"), "a", codes).select("a", "b").exceptAll(df.select("a", "b")).count() == 0
    for by, target in (("a", "b"), ("b", "a")):
        out = lossy.categorical_code(df, target, by).select(by, lossy.categorical_decode(target).alias(target))
        assert out.count() == len(rows) and out.exceptAll(df.select(by, target)).count() == 0
    bitmaps = lightweight.null_bitmap(df, "a")
    assert sorted((r.block_id, r.rid) for r in lightweight.present_rows(bitmaps).collect()) == sorted((x[0], x[1]) for x in rows if x[2] is not None)


def test_huffman_cost_and_joint_codes(spark):
    import collections
    import heapq
    import random

    rng = random.Random(3)
    for _ in range(50):
        counts = [rng.randint(1, 6) for _ in range(rng.randint(1, 40))]
        heap, want = list(counts), 0
        heapq.heapify(heap)
        while len(heap) > 1:
            x = heapq.heappop(heap) + heapq.heappop(heap)
            want += x
            heapq.heappush(heap, x)
        assert coders.huffman_cost(dict(collections.Counter(counts))) == (want or counts[0])
    df = spark.createDataFrame([(rng.choice("abc"), rng.choice([None, "x", "y"])) for _ in range(300)], "a string, b string")
    table = lightweight.pair_code_table(df, "a", "b").collect()
    codes = [r.code for r in table]
    assert len(set(codes)) == len(table) and not any(x != y and y.startswith(x) for x in codes for y in codes)
    h = lightweight.pair_codes(df, "a", "b").first()
    assert sum(r.n for r in table) == 300
    assert sum(r.n * len(r.code) for r in table) / 300 < h.h_a + h.h_b + 1


def test_records_of_other_letters_and_unrelated_columns():
    rng = np.random.default_rng(1)
    found = tabular.partition_columns(rng.integers(0, 256, (50, 9), dtype=np.uint8))
    assert sorted(c for g in found.groups for c in g) == list(range(9))


def test_as_of_takes_the_latest_earlier_row(spark):
    left = spark.createDataFrame([(1, 5, "p"), (1, 10, "q"), (2, 1, "r")], "k int, t int, x string")
    right = spark.createDataFrame([(1, 4, "a"), (1, 5, None), (1, 9, "c"), (2, 1, "d")], "k int, t int, v string")
    from tokenblocks.operators import relational

    got = {r.x: r.v for r in relational.as_of(left, right, "k", ["t"], ["v"]).collect()}
    assert got == {"p": "a", "q": "c", "r": None}


def test_numbers_follow_any_order(spark):
    import random

    rng = random.Random(8)
    nan, inf = float("nan"), float("inf")
    given = [(k, rng.choice([None, -5, 0, 3, 1 << 60, (1 << 60) + 1, rng.randint(-100, 100)]), rng.choice([None, nan, inf, -inf, -0.0, 0.0, rng.random()])) for k in range(500)]
    df = spark.createDataFrame(given, "k long, a long, d double").withColumn("day", F.expr("date_add(date'2024-01-01', cast(k * 7 % 40 as int))")).repartition(3)
    for order in (["a", "k"], ["d", "k"], ["day", "k"], ["k"]):
        rows = [r.k for r in sorted(blocks.number(df, order).collect(), key=lambda r: r["__n"])]
        assert sorted(r["__n"] for r in blocks.number(df, order).select("__n").collect()) == list(range(500))
        assert rows == [r.k for r in df.orderBy(*order).collect()], order
    for few in ([], [(1, 5, 0.5)], [(1, None, nan), (2, None, nan)]):
        small = spark.createDataFrame(few, "k long, a long, d double")
        assert sorted(r["__n"] for o in ("a", "d") for r in blocks.number(small, [o, "k"]).collect()) == sorted(2 * list(range(len(few))))


def test_suffix_orders_of_names_that_are_missing(spark, tmp_path):
    from tokenblocks.findings import QUERIES

    for k, names in enumerate(([], [None, ""], [None, "", "aa", "aa", "b"])):
        spark.createDataFrame([(x,) for x in names], "s_name string").write.parquet(f"{tmp_path}/{k}/supplier.parquet")
        assert {tuple(r) for r in QUERIES["repetitive_input"](spark, f"{tmp_path}/{k}").collect()} == {("comparison", True), ("doubling", True), ("skew", True)}


def test_blocks_end_by_bytes_too(spark):
    rows = [(k, "é" * (k * 7 % 50) if k % 9 else None, k % 3) for k in range(300)]
    df = spark.createDataFrame(rows, "k long, t string, x int").repartition(5)
    size = {k: len((t or "").encode()) for k, t, _ in rows}
    for order in (["k"], ["t", "k"]):  # counted by ranges of a number, and written first
        blocks_of, n, before = {}, 0, 0
        for k, t, _ in sorted(rows, key=lambda r: tuple(((r[1] or "").encode(), r[0]) if order[0] == "t" else r[:1])):
            blocks_of.setdefault(n // 100 + before // 1000, []).append(k)
            n, before = n + 1, before + size[k]
        got = blocks.assign(df, order, 100, most_bytes=1000).collect()
        found = {}
        for r in sorted(got, key=lambda r: (r.block_id, r.rid)):
            found.setdefault(r.block_id, []).append(r.k)
            assert r.rid == len(found[r.block_id]) - 1
        if order[0] == "k":
            assert found == blocks_of and len(found) > 3
        assert len(got) == 300 and all(sum(size[k] for k in some[:-1]) < 1000 and len(some) <= 100 for some in found.values())
    one = blocks.assign(df, ["k"], 100, most_bytes=1 << 20)
    assert one.exceptAll(blocks.assign(df, ["k"], 100)).count() == 0
