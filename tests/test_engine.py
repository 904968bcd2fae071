"""Invariants of groups, blocks, costs, plans and streams."""

import datetime
import json
import random

import pytest
from pyspark.sql import functions as F

from groupwise import workloads as w
from groupwise.functions import encodings
from groupwise.operators import blocks, joins, layouts, materialize, multiway
from groupwise.operators.groups import GroupSpec, Store
from groupwise.plans import cost, graph, stats
from groupwise.plans.advisor import Advisor, Seen
from groupwise.plans.planner import Planner
from groupwise.session import Files, measured, shape
from groupwise.sources import tables
from groupwise.streaming import streams

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def store(spark):
    return Store.of(spark, SF)


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


@pytest.fixture
def no_broadcast(spark):
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)


# ---- groups ----


def test_groups_hold_their_tables(store, spark):
    l = store.base("lineitem")
    given = tables.load(spark, SF, "lineitem")
    assert rows(l.drop("l_pos").select(*given.columns)) == rows(given)
    n = l.count()
    assert l.agg(F.min("l_pos"), F.max("l_pos"), F.countDistinct("l_pos")).first() == (0, n - 1, n)
    link = store.ordered("orders", "o_custkey", ("o_orderdate",))
    assert rows(link.select("o_orderkey", "o_custkey", "o_orderdate")) == rows(tables.load(spark, SF, "orders").select("o_orderkey", "o_custkey", "o_orderdate"))
    in_order = link.select(F.input_file_name().alias("p"), "o_custkey").collect()
    by = {}
    for r in in_order:
        by.setdefault(r.p, []).append(r.o_custkey)
    assert all(v == sorted(v) for v in by.values())


def test_choice_prefers_small_groups_and_prefixes(store):
    store.ensure("orders", "o_custkey", ("o_orderdate",))
    assert store.choose("orders", ("o_orderdate",), ("o_custkey",)).kind == "link"
    assert store.choose("partsupp", (), ("ps_partkey",)) is None or Store.satisfies(("ps_partkey", "ps_suppkey"), ("ps_partkey",))
    assert Store.satisfies(("a", "b"), ("a",)) and not Store.satisfies(("a", "b"), ("b",))
    with pytest.raises(ValueError):
        store.drop("orders__base__o_orderkey")


def test_reopened_store_keeps_its_order(store, spark, no_broadcast):
    store.ensure("orders", "o_custkey")
    store.ensure("customer", "c_custkey")
    again = Store(spark, SF)
    spark.sql(f"DROP TABLE IF EXISTS {again._table(again.groups['customer__base__c_custkey'])}")
    store._attached.discard(again._table(again.groups["customer__base__c_custkey"]))
    d = joins.merge_sorted(again.ordered("orders", "o_custkey"), again.base("customer"), [("o_custkey", "c_custkey")])
    s = shape(d)
    assert (s.exchanges, s.sorts, s.merge_joins) == (0, 0, 1)


def test_updates(spark, tmp_path, store):
    st = Store(spark, SF, home=str(tmp_path))
    base = store.base("customer")
    st._write(GroupSpec("customer", "base", ("c_custkey",), tuple(base.columns)), base.where("c_custkey % 3 = 0"))
    st.build_link("customer", "c_nationkey", ("c_acctbal",))
    for i in (1, 2):
        batch = base.where(f"c_custkey % 3 = {i}")
        st.append("customer", batch, str(i))
        st.append("customer", batch, str(i))  # sent again
    for name in ("customer__base__c_custkey", "customer__link__c_nationkey"):
        spec = st.groups[name]
        want = rows(base.select(*spec.columns))
        assert rows(st.read(spec)) == want and len(spec.deltas) == 2
        done = st.compact(name)
        assert rows(st.read(done)) == want and not done.deltas and done.version > spec.version
        halves = st.split(name)
        assert rows(st.read(halves)) == want and halves.buckets == 2 * done.buckets


# ---- blocks ----


def test_block_edges(spark, tmp_path):
    data = [(i, None if i % 4 == 3 else i // 3, f"t{i}" if i != 5 else None, [i, i + 1], datetime.datetime(2020, 1, 1 + i)) for i in range(10)]
    df = spark.createDataFrame(data, "pos long, v int, s string, a array<int>, t timestamp_ntz")
    path = f"{tmp_path}/b"
    blocks.write(df, path, 4)
    assert rows(blocks.decode(spark, path)) == rows(df)
    assert blocks.index(spark, path, "s").orderBy("block_no").collect() == [(0, 0, 4), (1, 4, 4), (2, 8, 2)]
    for i, v, s, *_ in data:
        assert blocks.get(spark, path, "s", i).first() == (i, s)
    assert not blocks.get(spark, path, "s", 10).count()
    want = spark.createDataFrame([(9, "x"), (0, "y"), (9, "z")], "pos long, tag string")
    for limit in (1 << 20, -1):
        assert rows(blocks.fetch(want, path, ["s", "v"], limit=limit).select("pos", "tag", "s", "v")) == [(0, "y", "t0", 0), (9, "x", "t9", 3), (9, "z", "t9", 3)]
    assert {r.column_name: (r.blocks, r.n, r.nulls) for r in blocks.summary(spark, path).collect()}["v"] == (3, 10, 2)
    assert not blocks.damaged(spark, path, "a").count()
    assert blocks.spans(spark, path, "v", 8) == [(0, 8), (8, 10)]
    assert blocks.read_span(spark, path, ["v"], (4, 8)).count() == 4


def test_seek_returns_all_duplicates(spark, tmp_path):
    values = sorted(random.Random(1).choices(range(8), k=50))
    path = f"{tmp_path}/b"
    blocks.write(spark.createDataFrame(list(enumerate(values)), "pos long, v int"), path, 4)
    for v in range(-1, 10):
        assert sorted(r.pos for r in blocks.seek(spark, path, "v", v).collect()) == [i for i, x in enumerate(values) if x == v]
    assert blocks.seek_range(spark, path, "v", 2, 4).count() == sum(2 <= x <= 4 for x in values)


@pytest.mark.parametrize("codec", sorted(blocks.CODECS))
def test_packed_blocks(spark, codec):
    df = spark.range(0, 5000, 1, 2).select(F.when(F.col("id") % 7 == 0, None).otherwise(F.repeat(F.col("id").cast("string"), 3)).alias("s"))
    packed = blocks.pack(df, "s", codec, k=300, max_bytes=2000).cache()
    assert packed.count() > 17 and packed.agg(F.sum("n_values")).first()[0] == 5000
    back = blocks.unpack(packed, "s", "string", codec)
    assert rows(back.select("s")) == rows(df)


def test_encodings(spark):
    values = [1, 1, None, None, 2, 2, 2, 1]
    b = spark.createDataFrame([(0, 0, values), (1, 8, [5])], "block_no long, start_pos long, payload array<int>")
    coded = encodings.rle(b)
    assert [tuple(r) for r in coded.where("block_no = 0").first().runs] == [(1, 2), (None, 2), (2, 3), (1, 1)]
    assert rows(encodings.unrle(coded)) == rows(b)
    df = spark.range(100_000).select(F.col("id").alias("pos"), (F.col("id") % 3).alias("v"))
    assert dict(map(tuple, encodings.bit_counts(encodings.bitvectors(df, "v")).collect())) == {0: 33334, 1: 33333, 2: 33333}


# ---- cost model ----


@pytest.mark.parametrize(
    "random_, shuffle, late, phase, want",
    [
        (15000, 3, 32, "map", 6.66667e-05), (15000, 3, 32, "reduce", 6.66767e-05), (15000, 3, 8, "reduce", 6.66667e-05),
        (15000, 3, 2410, "reduce", 6.66800e-05), (50, 3, 2410, "reduce", 2.12721e-02), (50, 3, 4, "reduce", 1.88679e-02),
        (2, 3, 100, "reduce", float("inf")),
    ],
)
def test_thresholds(random_, shuffle, late, phase, want):
    assert cost.threshold(late, phase, cost.Ratios(1.0, shuffle, random_)) == pytest.approx(want, rel=1e-5)


def test_choice_follows_the_sign_of_the_difference():
    rng = random.Random(3)
    for _ in range(300):
        r = cost.Ratios(1.0, rng.uniform(0, 10), 10 ** rng.uniform(0, 5))
        f, late = 10 ** rng.uniform(-7, 0), rng.uniform(1, 3000)
        for phase, delta in (("map", cost.delta_map), ("reduce", cost.delta_reduce)):
            d = delta(f, 1e6, [late], r)
            if abs(d) > 1e-6 * cost.scan(1e6, [late], r):
                assert (cost.choose(f, late, phase, r) == "early") == (d > 0)
    assert cost.choose_fast(1e-3) == "early" and cost.choose_fast(1e-6) == "late"
    late = {"a": cost.Late(1.0, 1e6, (8.0,)), "b": cost.Late(1e-7, 1e6, (8.0,)), "c": cost.Late(1e-7, 1e6, (8.0,), 1024), "d": cost.Late(0.5, 1e6, (8.0,), 1024)}
    assert cost.choose_each(late) == {"a": "early", "b": "late", "c": "late", "d": "early"}
    assert cost.random_blocks(1.0, 1000, 10, [4]) == pytest.approx(cost.scan(1000, [4]))
    assert cost.random_blocks(1e-3, 1e6, 1000, [4]) < cost.scan(1e6, [4])


def test_statistics(spark):
    df = spark.createDataFrame([(1, "ab", [1.0, 2.0]), (2, "abcd", [1.0])], "a int, s string, v array<float>")
    assert stats.widths(df) == {"a": 4.0, "s": 3.0, "v": 6.0}
    assert stats.pass_fraction(df, "a = 1") == 0.5


@pytest.mark.parametrize("x", [0, 1, 5, 10**9])
def test_strategies_agree(spark, x):
    path = w.block_path(spark, SF, "lineitem")
    q = w._keycut_query(x)
    want = rows(materialize.early(spark, path, q))
    assert rows(materialize.late_map(spark, path, q)) == want == rows(materialize.late_reduce(spark, path, q))
    assert materialize.auto(spark, path, q, cost.Ratios(random=1e9))[0] == ("late_map" if x == 0 else "early")


# ---- joins ----


def orphans(spark):
    f = spark.createDataFrame([(1, 10), (2, 20), (3, None), (4, 99), (5, 10)], "f long, fk long")
    d = spark.createDataFrame([(10, "a"), (20, "b"), (30, "c"), (None, "n")], "k long, name string")
    return f, d


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "left_semi", "left_anti"])
def test_join_forms_agree_on_orphans_and_nulls(spark, how):
    f, d = orphans(spark)
    want = rows(f.join(d, F.col("fk") == F.col("k"), how))
    assert rows(joins.repartition_join(f, d, [("fk", "k")], how)) == want == rows(joins.merge_sorted(f, d, [("fk", "k")], how))
    assert rows(joins.replicate_join(f, d, [("fk", "k")], how)) == want == rows(joins.replicate_join(f, d, [("fk", "k")], how, limit=0))


def test_seek_semi_range(spark):
    f, d = orphans(spark)
    assert rows(joins.merge_seek(f, d, ("fk", "k"))) == rows(f.join(d, F.col("fk") == F.col("k")))
    assert rows(joins.semi_distinct(d, f, ("k", "fk"))) == rows(joins.semi_distinct(d, f, ("k", "fk"), explicit=False)) == [(10, "a"), (20, "b")]
    t = lambda h: datetime.datetime(2020, 1, 1) + datetime.timedelta(hours=h)
    p = spark.createDataFrame([(i, t(5 * i)) for i in range(30)], "i int, at timestamp_ntz")
    b = spark.createDataFrame([(j, t(30 * j), t(30 * j + 40)) for j in range(5)], "j int, lo timestamp_ntz, hi timestamp_ntz")
    cols = ("i", "at", "j", "lo", "hi")
    assert rows(joins.range_join(p, b, "at", "lo", "hi").select(*cols)) == rows(joins.range_join(p, b, "at", "lo", "hi", limit=0).select(*cols))


def test_star_needs_a_unique_key(store):
    dims = [multiway.Dim("l_partkey", "part", ("p_brand",))]
    with pytest.raises(ValueError, match="not unique"):
        multiway.star(store, "lineitem", dims, key=("l_orderkey", "l_linenumber"))
    assert multiway.star(store, "lineitem", dims).count() == store.base("lineitem").count()


def test_first_table_of_a_chain_cannot_stream(store):
    with pytest.raises(ValueError, match="meeting key"):
        multiway.chain4(store, "lineitem", "orders", "customer", "nation", missing_a="stream")


def test_plan_shapes(spark, no_broadcast):
    """Exchanges of the methods against those of the same query on the given files."""
    assert shape(w.sorted_group_by(spark, SF)).exchanges == 0
    assert shape(w.join_map_merge(spark, SF)).exchanges == 1  # the final aggregate only
    assert shape(w.q4_priority(spark, SF)).exchanges == 1
    assert shape(w.q3_top_orders(spark, SF)).exchanges == 1
    for q in (w.q9_profit_plan_chain, w.q9_profit_plan_star):
        assert shape(q(spark, SF)).exchanges == 3  # two inputs move to the meeting, and the final aggregate
    t = {n: tables.load(spark, SF, n) for n in ("customer", "orders", "lineitem")}
    plain = t["customer"].join(t["orders"], F.col("c_custkey") == F.col("o_custkey")).join(t["lineitem"], F.col("o_orderkey") == F.col("l_orderkey"))
    assert shape(plain).exchanges == 4


def test_column_pruning_and_pushdown(spark):
    text = w.q1_pricing(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "l_partkey" not in text and "LessThanOrEqual(l_shipdate" in text.replace(" ", "")[:10**6]


# ---- planner ----


def test_graph_closes_equalities():
    g = w.q9_graph()
    assert {(e.dim, e.fact) for e in g.edges} >= {("part", "lineitem"), ("supplier", "lineitem"), ("part", "partsupp"), ("partsupp", "lineitem")}
    s = graph.from_sql("SELECT l_quantity, c_mktsegment FROM lineitem, orders, customer WHERE l_orderkey = o_orderkey AND o_custkey = c_custkey AND o_orderstatus = 'F'")
    assert {(e.dim, e.fact) for e in s.edges} == {("orders", "lineitem"), ("customer", "orders")} and s.where == {"orders": "o_orderstatus = 'F'"}
    with pytest.raises(ValueError):
        graph.from_sql("SELECT l_quantity FROM lineitem, orders WHERE l_orderkey > o_orderkey")


GRAPHS = {
    "q3": "SELECT l_extendedprice, o_orderdate FROM customer, orders, lineitem WHERE c_custkey = o_custkey AND l_orderkey = o_orderkey AND c_mktsegment = 'BUILDING'",
    "chain": "SELECT l_quantity, n_name FROM lineitem, orders, customer, nation WHERE l_orderkey = o_orderkey AND o_custkey = c_custkey AND c_nationkey = n_nationkey",
    "star": "SELECT l_quantity, o_orderpriority, p_brand, s_nationkey FROM lineitem, orders, part, supplier WHERE l_orderkey = o_orderkey AND l_partkey = p_partkey AND l_suppkey = s_suppkey",
}


@pytest.mark.parametrize("name", sorted(GRAPHS))
@pytest.mark.parametrize("limit", [0, 1 << 30])
def test_every_candidate_gives_the_same_rows(spark, store, name, limit):
    p = Planner(store, graph.from_sql(GRAPHS[name]), replicate_limit=limit)
    columns = [c for t in p.graph.tables for c in p.graph.columns.get(t, ())]
    found = list(p.candidates(frozenset(p.graph.tables)))
    best = p.plan()
    assert best.cost == min(n.cost for n in found)
    want = rows(p.to_df(p.right_deep()).select(*columns))
    for n in found:
        assert rows(p.to_df(n).select(*columns)) == want, n.describe()


def test_groups_at_hand_decide_the_plan(store):
    """With only the supplies by supplier at hand the parts meet on the supply key; with only lines by part
    and by supplier at hand the star is charged less than before; what exists never makes a plan dearer."""
    ratios = cost.Ratios(per_round=0.0)
    lines = {("lineitem", "l_partkey"), ("lineitem", "l_suppkey")}
    supplies = {("partsupp", "ps_suppkey")}
    p = lambda have: Planner(store, w.q9_graph(), ratios=ratios, reuse=1.0, replicate_limit=2000, assume=have)
    assert p(supplies).force("chain").cost < p(supplies).force("star").cost
    assert p(lines).force("star").cost < p(set()).force("star").cost
    assert p(lines | supplies).plan().cost <= min(p(lines).plan().cost, p(supplies).plan().cost, p(set()).plan().cost)
    text = p(set()).explain()
    assert "rounds" in text and "groups to build" in text


def test_forced_forms_agree(spark, store):
    p = Planner(store, w.q9_graph())
    want = rows(w.q9_profit_plan_chain(spark, SF))
    for n in (p.force("star"), p.force("chain"), p.right_deep()):
        assert rows(w._q9_end(p.to_df(n))) == want, n.describe()


def test_advisor(spark, tmp_path):
    st = Store(spark, SF, home=str(tmp_path))
    st.build_base("orders")
    a = Advisor(st, horizon=50)
    for _ in range(5):
        a.observe(Seen("orders", ("o_totalprice",), "o_orderdate", 0.05, is_date=True))
    a.observe(Seen("orders", ("o_orderdate",), "o_custkey"))
    wanted = a.recommend(1 << 30)
    assert {s.by for s in wanted} == {"o_orderdate", "o_custkey"} and not a.recommend(0)
    built = a.apply(1 << 30)
    assert {g.kind for g in built} == {"range", "link"}
    a.log = [s for s in a.log if s.is_date]
    assert a.evict() == ["orders__link__o_custkey"] and "orders__base__o_orderkey" in st.groups


# ---- measures, text, layouts ----


def test_measured_work(spark):
    with measured(spark) as work:
        tables.given(spark, SF, "lineitem").repartition(4, "l_orderkey").write.format("noop").mode("overwrite").save()
    assert work.stages >= 2 and work.input_bytes > 0 and work.shuffle_bytes > 0 and work.seconds > 0


def test_text_round_trip(spark, tmp_path):
    o = tables.given(spark, SF, "orders")
    tables.export_text(o, f"{tmp_path}/o")
    assert rows(tables.import_text(spark, f"{tmp_path}/o", o.schema)) == rows(o)
    assert tables.copy_bytes(spark, f"{tmp_path}/o", f"{tmp_path}/copy") == Files(spark).size(f"{tmp_path}/o")


def test_orc_and_json(spark, tmp_path):
    o = tables.given(spark, SF, "orders").select("o_orderkey", "o_orderpriority")
    layouts.write_rowgroup(o, f"{tmp_path}/orc", "zlib", "orc")
    assert rows(spark.read.orc(f"{tmp_path}/orc")) == rows(o)


# ---- streams ----


def test_late_events_are_dropped(spark, tmp_path):
    t = lambda d: datetime.datetime(2024, 1, d, 12)
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double"
    for i, days in enumerate([[1, 2], [20], [1, 19]]):
        spark.createDataFrame([(10 * i + k, t(d), 1, "click", 1.0) for k, d in enumerate(days)], schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in{i}")
    folder = tmp_path / "all"
    folder.mkdir()
    state, out = f"{tmp_path}/state", f"{tmp_path}/out"
    got = None
    for i in range(3):  # one file at a time, in this order
        for f in (tmp_path / f"in{i}").glob("part*.parquet"):
            f.rename(folder / f"{i}.parquet")
        s = streams.tumbling(spark.readStream.schema(schema).parquet(str(folder)))
        s.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
        got = spark.read.parquet(out)
    days = sorted((r.window_start.day, r.n) for r in got.collect())
    assert days == [(1, 1), (2, 1)]  # the second event of the first day came too late


def test_delta_batches_are_idempotent(spark, tmp_path):
    events = streams.events_stream(spark, SF)
    first = streams.delta_group(spark, events, f"{tmp_path}/g").count()
    assert streams.delta_group(spark, events, f"{tmp_path}/g").count() == first == tables.given(spark, SF, "events").count()


def test_block_source(spark, tmp_path):
    from groupwise.sources import block_source

    block_source.register(spark)
    path = f"{tmp_path}/b"
    blocks.write(spark.createDataFrame([(i, f"t{i}" if i % 5 else None) for i in range(20)], "pos long, s string"), path, 4)
    d = spark.read.format("columnblocks").option("path", f"{path}/s").option("first", 3).option("last", 9).load()
    assert rows(d) == sorted([(i, f"t{i}" if i % 5 else None) for i in range(3, 10)], key=repr)


def test_positions_from_the_reader(spark):
    from groupwise.sources.positions import with_position

    d = with_position(tables.given(spark, SF, "orders"))
    n, top = d.agg(F.count("row"), F.max("row")).first()
    assert n == top + 1 == tables.given(spark, SF, "orders").count()


def test_bucket_count_follows_the_size():
    from groupwise.operators.groups import buckets_for

    assert buckets_for(0) == 8 and buckets_for(10 << 40) == 1 << 15


# ---- what large inputs need ----


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_fetch_sends_positions_only(spark, tmp_path):
    """The second column's fetch must not carry the first one, nor what the rows hold."""
    path = f"{tmp_path}/b"
    wide = "x" * 1000
    blocks.write(spark.createDataFrame([(i, f"{wide}{i}", f"{i}{wide}") for i in range(64)], "pos long, a string, b string"), path, 8)
    want = spark.createDataFrame([(9, "tag"), (9, "again"), (63, "end"), (64, "none"), (None, "null")], "pos long, payload string")
    d = blocks.fetch(want, path, ["a", "b"])
    assert rows(d.select("pos", "payload", F.right("a", F.lit(2)).alias("a"), F.left("b", F.lit(2)).alias("b"))) == rows(
        spark.createDataFrame([(9, "tag", "x9", "9x"), (9, "again", "x9", "9x"), (63, "end", "63", "63")], "pos long, payload string, a string, b string")
    )
    spread = [l for l in plan_of(d).split("\n") if "BroadcastExchange" in l]
    assert spread and all("payload#" not in l and "a#" not in l for l in spread)
    assert blocks.touched(want, path).count() == 3


def _large(spark, path, n=1 << 24):
    """The facts of a block table as if it had many blocks."""
    Files(spark).write(f"{path}/_blocks.json", json.dumps(blocks.meta(spark, path) | {"blocks": n}))


def test_payloads_of_large_tables_are_not_replicated(spark, tmp_path):
    """Spark takes the files for the rows, so it would replicate any column that packs well."""
    path = f"{tmp_path}/b"
    df = spark.createDataFrame([(i, i % 3, i % 5) for i in range(100)], "pos long, a long, b long")
    blocks.write(df, path, 10)
    assert blocks.meta(spark, path)["blocks"] == 10
    _large(spark, path)
    d = blocks.decode(spark, path)
    assert shape(d).broadcasts == 0 and rows(d) == rows(df)


def test_fetch_from_large_tables_replicates_block_numbers_only(spark, tmp_path):
    path = f"{tmp_path}/b"
    df = spark.createDataFrame([(i, i % 3, i % 5) for i in range(100)], "pos long, a long, b long")
    blocks.write(df, path, 10)
    want = spark.createDataFrame([(9,), (9,), (99,), (100,), (-1,), (None,)], "pos long")
    for many in (1 << 19, 1 << 24):  # 5 million positions in few blocks; too many blocks as well
        _large(spark, path, many)
        d = blocks.fetch(want, path, ["a", "b"])
        spread = [l for l in plan_of(d).split("\n") if "BroadcastExchange" in l]
        assert bool(spread) == (many == 1 << 19) and all("payload" not in l and "_gw_pos" not in l and "_gw_slot" not in l for l in spread)
        assert rows(d) == [(9, 0, 4), (9, 0, 4), (99, 0, 4)]


@pytest.mark.parametrize("how", ["late_map", "late_reduce"])
def test_survivors_of_large_tables_are_not_replicated(spark, tmp_path, how):
    path = f"{tmp_path}/b"
    df = spark.createDataFrame([(i, i % 3, i % 5, i) for i in range(100)], "pos long, a long, b long, c long")
    blocks.write(df, path, 10)
    _large(spark, path)
    q = materialize.AggQuery(("a",), "a < 2", "b", ("c",), (F.sum("c").alias("n"),))
    d = materialize.STRATEGIES[how](spark, path, q)
    assert shape(d).broadcasts == 0 and rows(d) == rows(materialize.early(spark, path, q))


def test_order_lines_replicate_no_orders(spark, tmp_path):
    """Orders that pack well look few to Spark, so what the block table is made from must not be left to its estimate."""
    orders = spark.range(1000).select(F.col("id").alias("o_orderkey"), (F.col("id") % 7).alias("o_custkey"), F.lit("1995-01-01").cast("timestamp_ntz").alias("o_orderdate"))
    orders.write.parquet(f"{tmp_path}/orders.parquet")
    lines = spark.range(3000).select((F.col("id") % 1000).alias("l_orderkey"), F.col("id").cast("double").alias("l_extendedprice"), F.lit(0.5).alias("l_discount"))
    lines.write.parquet(f"{tmp_path}/lineitem.parquet")
    d = tables.load(spark, str(tmp_path), "order_lines")
    assert shape(d).broadcasts == 0 and d.count() == 3000


def test_revenue_from_nothing_replicates_no_table(spark, tmp_path, monkeypatch):
    """What a block table is made from moves by key, in a query that makes it at first use."""
    spark.range(1000).select(F.col("id").alias("o_orderkey"), (F.col("id") % 7).alias("o_custkey"), F.lit("1995-01-01").cast("timestamp_ntz").alias("o_orderdate")).write.parquet(f"{tmp_path}/orders.parquet")
    spark.range(3000).select((F.col("id") % 1000).alias("l_orderkey"), F.col("id").cast("double").alias("l_extendedprice"), F.lit(0.5).alias("l_discount")).write.parquet(f"{tmp_path}/lineitem.parquet")
    seen, assign = [], w.assign_positions
    monkeypatch.setattr(w, "assign_positions", lambda df, *a: seen.append(shape(df).broadcasts) or assign(df, *a))
    late, early = (w._materialized(how, "order_lines", w._revenue_query)(spark, str(tmp_path)) for how in ("late_map", "early"))
    assert seen == [0] and rows(late) == rows(early) and late.count() == 7


def test_block_rows_follow_the_widths(spark, tmp_path):
    path = f"{tmp_path}/b"
    blocks.write(spark.createDataFrame([(i, "y" * 50_000) for i in range(100)], "pos long, s string"), path)
    k = blocks.meta(spark, path)["k"]
    assert 10 <= k <= 25 and blocks.index(spark, path, "s").count() == -(-100 // k)
    r = blocks.summary(spark, path).first()
    assert (r.n, r.raw_bytes, r.distinct_hint, r.least) == (100, 5_000_000, 1, "y" * 50_000)


def test_damaged_blocks_fail_on_reading(spark, tmp_path):
    path = f"{tmp_path}/b"
    blocks.write(spark.createDataFrame([(i, i) for i in range(20)], "pos long, v int"), path, 5)
    good = spark.read.parquet(f"{path}/v").cache()
    good.count()
    good.withColumn("payload", F.when(F.col("block_no") == 2, F.transform("payload", lambda x: x + 1)).otherwise(F.col("payload"))).write.mode("overwrite").parquet(f"{path}/bad")
    import shutil

    shutil.rmtree(f"{path}/v")
    shutil.move(f"{path}/bad", f"{path}/v")
    spark.catalog.clearCache()
    assert [r[0] for r in blocks.damaged(spark, path, "v").collect()] == [2]
    assert blocks.get(spark, path, "v", 3, check=True).first()["value"] == 3
    for read in (lambda: blocks.get(spark, path, "v", 11, check=True), lambda: blocks.decode(spark, path, check=True)):
        with pytest.raises(Exception, match="damaged block of v: 2"):
            read().collect()


def test_spans_read_their_blocks_only(spark, tmp_path):
    path = f"{tmp_path}/b"
    blocks.write(spark.createDataFrame([(i, i * 2) for i in range(100)], "pos long, v int"), path, 4)
    d = blocks.read_span(spark, path, ["v"], (41, 50))
    assert rows(d) == [(i, i * 2) for i in range(41, 50)]
    text = plan_of(d).replace(" ", "")
    assert "GreaterThanOrEqual(block_no,10),LessThanOrEqual(block_no,12)" in text
    assert "EqualTo(block_no,10)" in plan_of(blocks.get(spark, path, "v", 41)).replace(" ", "")


def test_many_bands_meet_in_cells(spark):
    import random

    rng = random.Random(1)
    t0 = datetime.datetime(2000, 1, 1)
    at = lambda s: t0 + datetime.timedelta(seconds=s)
    points = [(i, at(rng.randrange(10**6))) for i in range(300)]
    bands = [(i, at(low := rng.randrange(10**6)), at(low + rng.choice((1, 60, 5000, 400_000)))) for i in range(400)] + [(400, at(5), at(5)), (401, None, at(9))]
    p = spark.createDataFrame(points, "p long, t timestamp_ntz")
    b = spark.createDataFrame(bands, "b long, low timestamp_ntz, high timestamp_ntz")
    d = joins.range_join(p, b, "t", "low", "high")
    assert "NestedLoop" not in plan_of(d) and "Cartesian" not in plan_of(d)
    want = sorted((i, j) for i, x in points for j, lo, hi in bands if lo and lo <= x < hi)
    assert sorted(map(tuple, d.select("p", "b").collect())) == want
    few = joins.range_join(p, b.limit(50), "t", "low", "high")
    assert few.count() == sum(lo <= x < hi for _, x in points for _, lo, hi in bands[:50])


def test_as_of_over_many_steps(spark):
    import random

    rng = random.Random(2)
    t0 = datetime.datetime(2000, 1, 1)
    at = lambda: t0 + datetime.timedelta(hours=rng.randrange(500))
    left = [(i, rng.choice("ab"), at()) for i in range(200)] + [(200, "c", at()), (201, None, at())]
    right = [(rng.choice("ab"), at(), v) for v in range(40)] + [("c", t0 + datetime.timedelta(days=99), 7), ("a", at(), None)]
    d = joins.as_of(spark.createDataFrame(left, "id long, k string, t timestamp_ntz"), spark.createDataFrame(right, "k string, rt timestamp_ntz, v long"), "k", "t", "rt", "v", "last")
    for r in d.collect():
        seen = [(t, v) for k, t, v in right if k == r.k and v is not None and t <= r.t]
        assert r["last"] == (max(seen)[1] if seen else None)
    assert d.count() == len(left)


def test_update_results_of_many_batches(spark, tmp_path):
    """Users of earlier batches stay, and the last state of each counts."""
    from groupwise.streaming import streams

    e = tables.given(spark, SF, "events")
    e.repartitionByRange(7, "ts").write.parquet(f"{tmp_path}/events")
    s = streams.events_stream(spark, str(tmp_path) + "/events", 1, "*.parquet")
    out = rows(streams.drain(streams.running_totals(s), "update", ["user_id"]).select("user_id", "n"))
    assert out == rows(e.groupBy("user_id").agg(F.count(F.lit(1)).alias("n")))
    with pytest.raises(ValueError):
        streams.drain(streams.running_totals(s), "update")


def test_range_groups_follow_their_table(spark, tmp_path):
    st = Store(spark, SF, home=str(tmp_path))
    o = tables.load(spark, SF, "orders")
    st._write(GroupSpec("orders", "base", ("o_orderkey",), tuple(o.columns)), o.where("o_orderkey % 2 = 0"))
    g = st.build_range("orders", "o_orderdate")
    st.append("orders", o.where("o_orderkey % 2 = 1"), "1")
    low, high = "1990-01-01", "2010-01-01"
    assert rows(st.read_range(g, low, high).select(*o.columns)) == rows(o)
    done = st.compact(g.name)
    assert not done.deltas and done.version == 1 and rows(st.read_range(done, low, high).select(*o.columns)) == rows(o)
    before = st.groups[g.name].version
    old = st.read(st.groups[g.name])
    assert st.build_range("orders", "o_orderdate").version == before + 1
    assert old.count() == o.count()  # plans made before a rebuild can still be run
    st.build_range("orders", "o_orderdate")
    assert len(st.files.folders(f"{st.root}/{g.name}")) == 2
    before = st.groups["orders__base__o_orderkey"]
    split = st.split(before.name, max_bucket=before.bytes // 40)
    assert split.buckets == 64 and rows(st.base("orders").select(*o.columns)) == rows(o)


def test_views(spark, store):
    store.ensure("orders", "o_custkey")
    names = store.views(["orders"], "v_")
    assert {"v_orders", "v_orders_by_o_custkey"} <= set(names)
    assert spark.sql("SELECT count(*) FROM v_orders").first()[0] == tables.given(spark, SF, "orders").count()


# ---- the planner's later steps ----


def test_flattened_plans_give_the_same_rows(spark, store):
    p = Planner(store, w.q9_graph(), replicate_limit=2000)
    want = rows(w.q9_profit_plan_chain(spark, SF))
    edge = next(e for e in p.graph.edges if (e.dim, e.fact) == ("partsupp", "lineitem"))
    lines = p.best(frozenset(["lineitem", "orders"]))
    changed = 0
    for inner in p._stars(frozenset(["partsupp", "part", "supplier", "nation"]), "partsupp"):
        raw = p._meet([lines, inner], [edge])
        flat = p.flatten(raw)
        assert flat.rounds < raw.rounds and flat.cost < raw.cost and flat.tables == raw.tables
        assert set(flat.key) <= set(inner.key) and len(flat.parts) == 3  # the supplies' own scan is spare
        for n in (raw, flat):
            assert rows(w._q9_end(p.to_df(n))) == want, n.describe()
        changed += 1
    assert changed == 1
    every = list(p.forms(frozenset(p.graph.tables)))
    assert p.plan().cost == min(n.cost for n in every)
    # A round on the row key of the lines cannot take in one on the order's customer.
    q = Planner(store, graph.from_sql(GRAPHS["star"]), replicate_limit=0)
    for n in q.candidates(frozenset(q.graph.tables)):
        assert rows(q.to_df(q.flatten(n)).select("l_quantity", "p_brand")) == rows(q.to_df(n).select("l_quantity", "p_brand"))


def test_planning_runs_no_job(spark, store):
    g = w.q9_graph()
    Planner(store, g).to_df(Planner(store, g).plan())  # builds what is missing
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup("planning", "planning")
    p = Planner(store, g)
    p.plan(), p.explain()
    assert not tracker.getJobIdsForGroup("planning")
    spark.sparkContext.setJobGroup("", "")


def test_late_columns_by_table(spark, store):
    path = w.block_path(spark, SF, "lineitem")
    sql = "SELECT l_extendedprice, l_tax, o_orderdate FROM lineitem, orders WHERE l_orderkey = o_orderkey"
    few = Planner(store, graph.from_sql(sql + " AND o_orderkey < 4"), blocks={"lineitem": path})
    assert few.late(few.plan()) == {"lineitem": ("l_extendedprice", "l_tax")} and "l_tax" in few.explain()
    every = Planner(store, graph.from_sql(sql), blocks={"lineitem": path})
    assert every.late(every.plan()) == {}
    for p in (few, every):
        plain = Planner(store, p.graph)
        columns = ["l_extendedprice", "l_tax", "o_orderdate"]
        assert rows(p.to_df(p.plan()).select(*columns)) == rows(plain.to_df(plain.plan()).select(*columns))


def test_the_late_workload_is_late(spark):
    assert any("/blocks/lineitem" in f for f in w.late_join_auto(spark, SF).inputFiles())


def test_estimates_from_the_manifest(store):
    base = store.ensure("orders", "o_orderkey")
    bounds = dict(base.bounds)
    top = bounds["o_orderkey"][-1]
    assert base.rows == store.read(base).count() and dict(base.widths)["o_orderkey"] == 8.0
    assert stats.estimate(f"o_orderkey < {top / 4}", bounds) == pytest.approx(0.25, abs=0.05)
    assert stats.estimate(f"o_orderkey >= {top / 4} and o_orderkey < {top / 2}", bounds) == pytest.approx(0.25, abs=0.05)
    assert stats.estimate(None, bounds) == 1.0 and stats.estimate("o_orderkey > 1e12", bounds) == 0.0


def test_advice_from_what_queries_read(spark, tmp_path):
    st = Store(spark, SF, home=str(tmp_path))
    p = Planner(st, graph.from_sql("SELECT o_totalprice, c_mktsegment FROM orders, customer WHERE o_custkey = c_custkey"))
    for _ in range(4):
        p.to_df(p.plan())
    a = Advisor(st, horizon=200)
    assert a.learn() >= 4 and "o_custkey" in {s.by for s in a.log if s.table == "orders"}
    st.build_range("orders", "o_orderdate")
    assert a.evict() == ["orders__range__o_orderdate"]


def test_joiners_with_their_own_function(spark):
    from groupwise.operators.multiway import MultiJoin

    m = MultiJoin()
    a = m.add_input("a", spark.range(5).toDF("x"))
    b = m.add_input("b", spark.range(5).toDF("y"))
    out = m.result(m.add_join([a, b], [], fn=lambda l, r: l.join(F.broadcast(r), F.col("x") < F.col("y"))))
    assert out.count() == 10


def test_bytes_are_copied(spark, tmp_path):
    tables.export_text(tables.given(spark, SF, "orders"), f"{tmp_path}/o")
    n = tables.copy_bytes(spark, f"{tmp_path}/o", f"{tmp_path}/c")
    a, b = ({f.name: f.read_bytes() for f in (tmp_path / x).glob("part-*")} for x in ("o", "c"))
    assert a == b and n == sum(map(len, a.values()))
