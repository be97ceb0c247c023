"""DataFrame operators on small tables."""

import numpy as np
import pytest

from pyspark.sql import functions as F

from ridsets import measure
from ridsets.functions import sqlfuncs
from ridsets.operators import build, native, ops
from ridsets.operators.rowids import assign_rid
from ridsets.plans import queries
from ridsets.plans.algebra import parse
from ridsets.sources import segments as store, synth, tables
from ridsets.streaming import lists as streaming

SF = "/root/testdata/sf0.001"


def rids(df):
    return sorted(r[0] for r in df.collect())


@pytest.fixture(scope="module")
def postings(spark):
    rng = np.random.default_rng(5)
    rows = [(n, int(r)) for n, k in (("a", 4000), ("b", 900), ("c", 40)) for r in np.unique(rng.integers(0, 1 << 18, k))]
    return spark.createDataFrame(rows + [("a", None), (None, 3), ("a", rows[0][1])], "list_id string, rid bigint"), {n: {r for m, r in rows if m == n} for n in "abc"}


def test_segments_and_codecs_agree(spark, postings):
    df, truth = postings
    want = sorted((truth["a"] & truth["b"]) | truth["c"])
    for codec, bits in (("chunk16", 16), ("vb", 17), ("auto", 16), ("wah", 31), ("pef", 20)):
        seg = ops.encode_lists(df, codec, bits)
        assert {(r[0], r[1]) for r in ops.decode_lists(seg, segment_bits=bits).collect()} == {(n, r) for n in truth for r in truth[n]}
        assert rids(ops.evaluate(seg, parse("a & b | c"), segment_bits=bits)) == want
    seg = ops.encode_lists(df, "vb", 16)
    cost = {r["counter"] for r in ops.evaluate(seg, parse("a & c"), segment_bits=16, with_cost=True).collect()}
    assert {"blocks_decoded", "members", "kernel_ns"} <= cost


def test_union_in_two_levels(spark):
    df = spark.createDataFrame([(f"x{k}", k * 7 + j) for k in range(30) for j in range(9)], "list_id string, rid bigint")
    seg = ops.encode_lists(df, "vb")
    ids = [f"x{k}" for k in range(30)]
    assert rids(ops.union(seg, ids, fan_in=4)) == rids(ops.union(seg, ids)) == sorted({k * 7 + j for k in range(30) for j in range(9)})


def test_empty_tables(spark):
    none = spark.createDataFrame([], "list_id string, rid bigint")
    assert rids(ops.intersect(ops.encode_lists(none, "chunk16"), ["a", "b"])) == []
    assert ops.cardinality(ops.encode_lists(none), parse("a")).first()[0] == 0
    with pytest.raises(ValueError):
        ops.encode_lists(none, "vb", 12)


def test_store(spark, postings, tmp_path):
    df, truth = postings
    path = str(tmp_path / "index")
    store.write_segments(ops.encode_lists(df, "vb", 16), path)
    store.write_segments(ops.encode_lists(df, "chunk16", 16), path, "append")
    seg = store.read_segments(spark, path, ["a", "b"], "vb")
    plan = seg._jdf.queryExecution().toString()
    assert "PartitionFilters" in plan and "PushedFilters: [In(list_id" in plan
    assert rids(ops.intersect(seg, ["a", "b"], segment_bits=16)) == sorted(truth["a"] & truth["b"])


def test_one_exchange_for_an_intersection(spark, postings):
    seg = store.warm(ops.encode_lists(postings[0], "chunk16", 16))
    plan = ops.intersect(seg, ["a", "b"], segment_bits=16, prune=False)._jdf.queryExecution().executedPlan().toString()
    assert plan.split("InMemoryTableScan")[0].count("Exchange hashpartitioning") == 1
    seg.unpersist()


def test_row_ids(spark):
    df = spark.createDataFrame([(k * 37 % 101, str(k)) for k in range(500)], "a int, b string")
    out = assign_rid(df, ["a", "b"], 7).orderBy("rid").collect()
    assert [r["rid"] for r in out] == list(range(500)) and [(r["a"], r["b"]) for r in out] == sorted((r["a"], r["b"]) for r in out)


def test_builders(spark):
    df = spark.createDataFrame([(0, "x", 1.5), (1, None, 9.0), (2, "y", -3.0)], "rid long, v string, w double")
    assert {tuple(r) for r in build.lists_from_column(df, "v").collect()} == {("v=x", 0), ("v=∅", 1), ("v=y", 2)}
    assert {tuple(r) for r in build.lists_from_predicates(df, {"p": F.col("w") > 0, "q": F.col("v") == "y"}).collect()} == {("p", 0), ("p", 1), ("q", 2)}
    assert {tuple(r) for r in build.lists_from_bins(df, "w", 0, 2, 2).collect()} == {("w=2", 0), ("w=3", 1), ("w=0", 2)}
    pages = spark.createDataFrame([("<p>a &amp; b<script>no()</script></p>",), (None,)], "html string")
    assert [r[0].split() if r[0] else None for r in pages.select(build.page_text(F.col("html"))).collect()] == [["a", "b"], None]


def test_native_sizes_match_encoders(spark):
    lists = build.lists_from_column(tables.load(spark, SF, "events"), "event_type", "event_id")
    for codec in ("bitset", "chunk16", "vb", "quad_bytes", "patched_full", "lane_bp128_fixed", "wah"):
        a = {r["list_id"]: r["bytes"] for r in native.size_by_formula(lists, codec).collect()}
        assert a == {r["list_id"]: r["bytes"] for r in measure.space(ops.encode_lists(lists, codec, 31)).collect()}, codec


def test_range_without_values(spark, postings):
    lists = build.lists_from_column(tables.load(spark, SF, "events"), "user_id", "event_id")
    assert rids(queries.range_query(ops.encode_lists(lists, "vb"), build.catalog(lists), "user_id", 10**6, 10**7)) == []


def test_generators(spark):
    d = 1 << 18
    n = round(0.05 * d)
    u = np.array(rids(synth.generate(spark, "uniform", n, d)))
    assert len(u) == n == len(set(u.tolist())) and abs(np.diff(u).mean() - d / n) < 1
    assert rids(synth.generate(spark, "uniform", n, d).repartition(3)) == u.tolist()
    z = np.array(rids(synth.generate(spark, "zipf", n, d)))
    assert len(z) == n and (z < n).mean() > 2 * (u < n).mean()
    m = np.array(rids(synth.markov_list(spark, 0.05, d)))
    runs = 1 + np.count_nonzero(np.diff(m) != 1)
    assert abs(len(m) / d - 0.05) < 0.012 and abs(len(m) / runs - 8) < 1
    for law in synth.LAWS:
        for seed in (42, 7):
            x = measure.draw(law, n, d, seed)
            assert (np.diff(x) > 0).all() and abs(len(x) / n - 1) < 0.15
            assert x.tolist() == rids(synth.generate(spark, law, n, d, seed)), law  # one generator, in the JVM and in a task
    far = measure.draw("uniform", 1000, 2**31 - 1)
    assert len(far) == 1000 and (np.diff(far) > 0).all()


def test_sets_are_drawn_from_a_table(spark):
    from ridsets import registry

    ids = sorted(r["event_id"] for r in tables.load(spark, SF, "events").collect())
    assert ids == list(range(len(ids)))
    n = round(0.0466 * len(ids))
    for law in synth.LAWS:
        found = rids(registry.queries()[f"synth_{law}"](spark, SF))
        assert set(found) <= set(ids), law
        assert law == "markov" or found == measure.draw(law, n, len(ids)).tolist(), law
    rows = spark.createDataFrame([(k % 5000 * 3,) for k in range(10000)] + [(None,), (-3,)], "id long")
    for law in ("uniform", "zipf"):
        some = rids(synth.drawn(rows, law, 0.1))
        assert len(some) == len(set(some)) == 500 and all(x % 3 == 0 and 0 <= x < 15000 for x in some)
        assert rids(synth.drawn(rows, law, 0.0)) == []
    d = 1 << 18
    big = spark.range(d)
    for law in synth.LAWS:
        n = round(0.05 * d)
        assert rids(synth.drawn(big, law, n / d)) == rids(synth.generate(spark, law, n, d)), law


def test_shared_folder_is_named_on_a_cluster(monkeypatch):
    from ridsets.sources import shared

    class Context:
        master = "spark://somewhere"

        class _jsc:
            class sc:
                class getCheckpointDir:
                    @staticmethod
                    def isDefined():
                        return False

    class Session:
        sparkContext = Context()
        conf = {}

    with pytest.raises(ValueError):
        shared.shared_dir(Session())


def test_sql_functions(spark):
    sqlfuncs.register(spark)
    row = spark.sql(
        "select rl_decode(x, 'vb') d, rl_count(x) c, rl_and(x, y, 'vb') a, rl_or(x, y, 'vb') o, rl_contains(x, 'vb', 5) p, rl_contains(x, 'vb', 6) q, rl_count(cast(null as binary)) n "
        "from (select rl_encode(array(5, 1, 9), 'vb') x, rl_encode(array(9, 7), 'vb') y)"
    ).first()
    assert (row.d, row.c, row.a, row.o, row.p, row.q, row.n) == ([1, 5, 9], 3, [9], [1, 5, 7, 9], True, False, None)
    assert sorted(r[0] for r in spark.sql("select t.local from (select rl_encode(array(4, 2), 'wah') x) s, lateral rl_explode(s.x, 'wah') t").collect()) == [2, 4]


def test_stream_equals_batch(spark, tmp_path):
    events = tables.load(spark, SF, "events")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = streaming.stream_events(spark, str(tmp_path / "in"))
    streaming.build_index(stream, str(tmp_path / "index"), str(tmp_path / "state"), "event_type")
    appended = ops.decode_lists(streaming.read_appended(spark, str(tmp_path / "index")))
    batch = build.lists_from_column(events, "event_type", "event_id")
    assert {tuple(r) for r in appended.collect()} == {tuple(r) for r in batch.collect()}


def test_watermarked_windows(spark, tmp_path):
    events = tables.load(spark, SF, "events")
    events.write.parquet(str(tmp_path / "in"))
    stream = streaming.dedupe(streaming.with_event_time(streaming.stream_events(spark, str(tmp_path / "in"))))
    query = streaming.window_lists(stream, "event_type").writeStream.format("memory").queryName("windows").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    batch = streaming.window_lists(events.withColumn("ts", F.col("ts").cast("timestamp")), "event_type")
    closed = {tuple(r) for r in spark.table("windows").select("start", "list_id", "bucket", "n").collect()}
    assert closed and closed <= {tuple(r) for r in batch.select("start", "list_id", "bucket", "n").collect()}


def test_open_segments(spark, tmp_path):
    from ridsets.codecs import get
    from ridsets.model import Encoded

    events = tables.load(spark, SF, "events")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = build.lists_from_column(streaming.stream_events(spark, str(tmp_path / "in")), "event_type", "event_id")
    query = streaming.segment_state(stream).writeStream.format("memory").queryName("open_segments").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination()
    last = {}
    for r in spark.table("open_segments").collect():
        if r["n"] >= last.get(r["list_id"], (0,))[0]:
            last[r["list_id"]] = (r["n"], get("chunk16").decode(Encoded(bytes(r["payload"]), r["n"], 0)).tolist())
    truth = {}
    for r in events.collect():
        truth.setdefault(f"event_type={r['event_type']}", []).append(r["event_id"])
    assert {k: v for k, (_, v) in last.items()} == {k: sorted(v) for k, v in truth.items()}


def test_bucketed_table_needs_no_shuffle(spark, postings):
    df, truth = postings
    spark.sql("drop table if exists ridsets_bucketed")
    store.save_bucketed(ops.encode_lists(df, "vb", 16), "ridsets_bucketed", 4)
    out = ops.intersect(spark.table("ridsets_bucketed"), ["a", "b"], segment_bits=16, prune=False)
    assert "Exchange" not in out._jdf.queryExecution().executedPlan().toString()
    assert rids(out) == sorted(truth["a"] & truth["b"])
    spark.sql("drop table ridsets_bucketed")


def test_gaps_across_segments(spark):
    values = np.unique(np.random.default_rng(2).integers(0, 1 << 12, 300)).tolist()
    df = spark.createDataFrame([("a", int(v)) for v in values] + [("b", 5)], "list_id string, rid bigint")
    got = sorted((r["list_id"], r["pos"], r["rid"], r["gap"], r["block"]) for r in native.with_gaps(df, 8).collect())
    assert got == [("a", i, v, v - (values[i - 1] if i else 0), i // 128) for i, v in enumerate(values)] + [("b", 0, 5, 5, 0)]


def test_appended_batches_are_united(spark, tmp_path):
    """Rows of one (list, segment) from several batches count together in every operation."""
    def batch(pairs):
        return spark.createDataFrame(pairs, "k string, event_id long")

    add = streaming.append_segments(str(tmp_path / "index"), "k", codec="vb")
    add(batch([("x", 1), ("x", 2), ("y", 1)]), 0)
    add(batch([("x", 3), ("y", 2), ("y", 3), ("x", 2)]), 1)
    seg = streaming.read_appended(spark, str(tmp_path / "index"))
    whole = ops.compacted(seg)
    for s in (seg, whole):
        assert rids(ops.intersect(s, ["k=x", "k=y"])) == rids(ops.union(s, ["k=x", "k=y"])) == [1, 2, 3]
        assert rids(ops.evaluate(s, parse("k=x & (k=y | k=z)"), prune=True)) == [1, 2, 3]
        assert rids(ops.difference(s, "k=x", "k=z")) == [1, 2, 3] and rids(ops.symmetric_difference(s, "k=x", "k=y")) == []
        assert ops.cardinality(s, parse("k=x")).first()[0] == ops.cardinality(s, parse("k=x & k=y")).first()[0] == 3
        assert rids(ops.union(s, s.select("list_id"))) == [1, 2, 3]
        s.createOrReplaceTempView("grown_segments")
        sqlfuncs.register(spark)
        assert rids(spark.sql("select rid from rl_query(table(grown_segments), 'k=x & k=y')")) == [1, 2, 3]
    assert seg.count() == 4 and whole.count() == 2


@pytest.mark.parametrize("name", ["ssb_q11", "ssb_q41", "star_join", "conjunctive", "graph_common"])
def test_one_python_stage_for_lists_that_are_not_stored(spark, name):
    """Behind the builders: one exchange by segment, one Python stage, which encodes and evaluates."""
    from ridsets import registry

    out = registry.queries()[name](spark, SF)
    out.collect()
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("FlatMapGroupsInArrow") == 1 and "MapInArrow" not in plan.replace("FlatMapGroupsInArrow", "")
    physical = out._jdf.queryExecution().sparkPlan().toString()
    assert physical.count("FlatMapGroupsInArrow") == 1
    executed = out._jdf.queryExecution().executedPlan().toString()
    assert executed.split("Final Plan")[-1].split("Initial Plan")[0].count("Exchange hashpartitioning(seg") == 1


def test_log_answers_by_blocks_and_segments(spark):
    """Queries of a log over several segments and blocks, against sets."""
    from ridsets.plans import workloads

    rng = np.random.default_rng(9)
    lists = {f"t{k}": np.unique(rng.integers(0, 1 << 18, 3000 * (k % 4 + 1))) for k in range(12)}
    postings = spark.createDataFrame([(n, int(r)) for n, v in lists.items() for r in v], "list_id string, rid bigint")
    queries = {q: sorted({f"t{x}" for x in rng.integers(0, 13, 3)}) for q in range(200)}
    log = spark.createDataFrame([(q, p, t) for q, ts in queries.items() for p, t in enumerate(ts)], "query_id int, term_pos int, list_id string")
    sets_of = {n: set(v.tolist()) for n, v in lists.items()} | {"t12": set()}
    both = {(r["query_id"], r["rid"]) for r in workloads.run_log(postings, log, "and").collect()}
    assert both == {(q, r) for q, ts in queries.items() for r in set.intersection(*(sets_of[t] for t in ts))}
    counts = {r["query_id"]: r["n"] for r in workloads.run_log(postings, log, "or", "vb", counts=True).collect()}
    assert counts == {q: n for q, ts in queries.items() if (n := len(set.union(*(sets_of[t] for t in ts))))}
    timed = workloads.run_log(postings, log, "and", with_cost=True).collect()
    assert sum(r["n"] for r in timed) == len(both) and all(r["kernel_ns"] > 0 for r in timed)


def test_closed_segments_and_late_rows(spark, tmp_path):
    """Segments close behind the watermark, each once, with all that came before; late rows are dropped and counted; a stream meets a table."""
    from ridsets.codecs import get
    from ridsets.model import Encoded

    rows = [(k, f"2024-01-01 {k // 60:02d}:{k % 60:02d}:00", "ab"[k % 2]) for k in range(300)] + [(400, "2024-01-02 12:00:00", "a")]
    path = tmp_path / "in"
    def put(name, part):
        spark.createDataFrame(part, "event_id long, ts string, kind string").coalesce(1).write.parquet(str(path / name))

    put("a", rows)
    put("b", [(500, "2024-01-02 12:30:00", "a")])
    names = spark.createDataFrame([("a", "first")], "kind string, name string")
    stream = spark.readStream.schema("event_id long, ts string, kind string").option("maxFilesPerTrigger", 1).parquet(str(path / "*"))
    stream = streaming.with_static(streaming.with_event_time(stream, late="10 minutes"), names, "kind")
    lists = stream.select(build.label("kind", F.col("kind")).alias("list_id"), F.col("event_id").alias("rid"), "ts")
    query = streaming.closed_segments(lists, idle="1 hour").writeStream.format("memory").queryName("closed").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    got = {}
    for r in spark.table("closed").collect():
        got.setdefault((r["list_id"], r["seg"]), []).append(get("chunk16").decode(Encoded(bytes(r["payload"]), r["n"], 0)).tolist())
    assert got[("kind=b", 0)][0] == [k for k in range(300) if k % 2]
    assert [k for k, v in got.items() if len(v) > 1] == []
    put("c", [(600, "2024-01-01 00:00:00", "b")])
    windows = streaming.window_lists(streaming.with_event_time(spark.readStream.schema("event_id long, ts string, kind string").option("maxFilesPerTrigger", 1).parquet(str(path / "*")), late="10 minutes"), "kind")
    query = windows.writeStream.format("memory").queryName("late_windows").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    assert streaming.late_rows(query) == 1
