"""The experiment workloads on the given tables, one function per method or variant."""

from __future__ import annotations

import threading

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import encodings, udfs
from .operators import aggregates, blocks, joins, layouts, materialize, multiway
from .operators.groups import GroupSpec, Store
from .operators.multiway import Dim
from .plans import cost, graph
from .plans.planner import Planner
from .session import Files, configure, scratch, shared_folder
from .sources.block_source import register
from .sources.positions import assign_positions, with_position
from .sources.tables import export_text, given, import_text, load, money, rate
from .streaming import streams

Q1_CUTOFF = "2001-09-02"
SEGMENT, Q3_DATE = "BUILDING", "1998-03-15"
Q4_LOW, Q4_HIGH = "1998-07-01", "1998-10-01"
COLOUR = "blue"
KEY_CUT = 100
_LOCK = threading.RLock()


def _dec(c):
    return c.cast("decimal(18,4)").cast("double")


def store(spark: SparkSession, sf_dir: str) -> Store:
    return Store.of(spark, sf_dir)


def block_path(spark: SparkSession, sf_dir: str, table: str, k: int = 1024) -> str:
    """Block tables of a table, written at first use: orders in key and in date order, lineitem, documents."""
    st = store(spark, sf_dir)
    path = f"{st.root}/blocks/{table}_{k}"
    with _LOCK:
        if not st.files.exists(f"{path}/_blocks.json"):
            if table == "lineitem":
                df = st.base("lineitem").withColumnRenamed("l_pos", "pos")
            elif table == "orders_by_date":
                df = assign_positions(load(spark, sf_dir, "orders"), ["o_orderdate", "o_orderkey"], "pos", f"{st.root}/staging/orders_by_date")
            elif table == "order_lines":
                df = assign_positions(load(spark, sf_dir, "order_lines"), ["order_date", "cust_id", "price", "discount"], "pos", f"{st.root}/staging/order_lines")
            elif table == "documents":
                df = assign_positions(given(spark, sf_dir, "documents"), ["doc_id"], "pos", f"{st.root}/staging/documents")
            else:
                df = load(spark, sf_dir, table)
                df = assign_positions(df, [df.columns[0]], "pos", f"{st.root}/staging/{table}")
            blocks.write(df, path, k)
    return path


# ---- pricing summary and its layouts -----------------------------------------------------------


def _q1(l: DataFrame, cutoff: str = Q1_CUTOFF) -> DataFrame:
    price, disc, tax = money("l_extendedprice"), rate("l_discount"), rate("l_tax")
    return (
        l.where(F.col("l_shipdate") <= F.lit(cutoff).cast("timestamp_ntz"))
        .groupBy(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"))
        .agg(
            _dec(F.sum(money("l_quantity"))).alias("sum_qty"), _dec(F.sum(price)).alias("sum_base"),
            _dec(F.sum(price * (1 - disc))).alias("sum_disc"),
            F.sum(price * (1 - disc) * (1 + tax)).cast("decimal(24,4)").cast("double").alias("sum_charge"),
            F.count(F.lit(1)).alias("n"),
        )
    )


Q1_COLUMNS = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def q1_pricing(spark: SparkSession, sf_dir: str) -> DataFrame:
    configure(spark)
    return _q1(given(spark, sf_dir, "lineitem"))


def q1_classic(spark: SparkSession, sf_dir: str) -> DataFrame:
    configure(spark)
    return _q1(given(spark, sf_dir, "lineitem"), "1998-09-02")


def _layout(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """Lineitem in one of the baseline layouts, written at first use."""
    st = store(spark, sf_dir)
    path = f"{st.root}/layouts/{kind}"
    like = st.base("lineitem")
    with _LOCK:
        if not st.files.exists(f"{path}/_done"):
            if kind == "row":
                layouts.write_row(like, path, "l_pos")
            elif kind == "cell":
                layouts.write_cells(like, path, "l_pos")
            else:
                layouts.write_keyed_columns(like, path, "l_pos")
            st.files.write(f"{path}/_done", kind)
    if kind == "row":
        return layouts.read_row(spark, path, like, "l_pos")
    if kind == "cell":
        return layouts.read_cells(spark, path, like, "l_pos", Q1_COLUMNS)
    return layouts.read_keyed_columns(spark, path, "l_pos", Q1_COLUMNS)


def layout_row(spark, sf_dir):
    return _q1(_layout(spark, sf_dir, "row"))


def layout_cell(spark, sf_dir):
    return _q1(_layout(spark, sf_dir, "cell"))


def layout_keyed_columns(spark, sf_dir):
    return _q1(_layout(spark, sf_dir, "keyed"))


# ---- joins of the benchmark queries ------------------------------------------------------------


def _revenue():
    return money("l_extendedprice") * (1 - rate("l_discount"))


def _q3_end(joined: DataFrame) -> DataFrame:
    return (
        joined.groupBy(F.col("o_orderkey").alias("orderkey"), F.col("o_orderdate").alias("orderdate"))
        .agg(_dec(F.sum(_revenue())).alias("revenue"))
        .orderBy(F.desc("revenue"), "orderdate", "orderkey").limit(10)
    )


def q3_top_orders(spark, sf_dir):
    """Orders by customer meet customers map-side; the result meets the lines on the order key."""
    st = store(spark, sf_dir)
    o = st.ordered("orders", "o_custkey", ("o_orderdate",)).where(F.col("o_orderdate") < F.lit(Q3_DATE).cast("timestamp_ntz"))
    c = st.base("customer").where(F.col("c_mktsegment") == SEGMENT).select("c_custkey")
    l = st.base("lineitem").where(F.col("l_shipdate") > F.lit(Q3_DATE).cast("timestamp_ntz")).select("l_orderkey", "l_extendedprice", "l_discount")
    oc = joins.merge_sorted(o, c, [("o_custkey", "c_custkey")]).select("o_orderkey", "o_orderdate")
    return _q3_end(joins.merge_sorted(l, oc, [("l_orderkey", "o_orderkey")]))


def _auto(sql: str, spark, sf_dir) -> DataFrame:
    p = Planner(store(spark, sf_dir), graph.from_sql(sql))
    return p.to_df(p.plan())


def q3_auto(spark, sf_dir):
    """The planner's choice."""
    return _q3_end(_auto(
        "SELECT o_orderdate, l_extendedprice, l_discount FROM customer, orders, lineitem WHERE c_custkey = o_custkey AND l_orderkey = o_orderkey "
        f"AND c_mktsegment = '{SEGMENT}' AND o_orderdate < date'{Q3_DATE}' AND l_shipdate > date'{Q3_DATE}'", spark, sf_dir,
    ))


def q3_sequential(spark, sf_dir):
    configure(spark)
    o, c, l = (load(spark, sf_dir, t) for t in ("orders", "customer", "lineitem"))
    o = o.where(F.col("o_orderdate") < F.lit(Q3_DATE).cast("timestamp_ntz"))
    c = c.where(F.col("c_mktsegment") == SEGMENT)
    l = l.where(F.col("l_shipdate") > F.lit(Q3_DATE).cast("timestamp_ntz"))
    return layouts.sequential(
        spark, c,
        [
            lambda d: joins.repartition_join(o, d, [("o_custkey", "c_custkey")]).select("o_orderkey", "o_orderdate"),
            lambda d: joins.repartition_join(l, d, [("l_orderkey", "o_orderkey")]),
            _q3_end,
        ],
    )


def _q4_window(o: DataFrame) -> DataFrame:
    d = F.col("o_orderdate")
    return o.where((d >= F.lit(Q4_LOW).cast("timestamp_ntz")) & (d < F.lit(Q4_HIGH).cast("timestamp_ntz")))


def _q4_end(d: DataFrame) -> DataFrame:
    return d.groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("n"))


def q4_priority(spark, sf_dir):
    st = store(spark, sf_dir)
    o = _q4_window(st.base("orders")).select("o_orderkey", "o_orderpriority")
    l = st.base("lineitem").where("l_returnflag = 'R'").select("l_orderkey")
    return _q4_end(o.hint("merge").join(l, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi"))


def q4_residual(spark, sf_dir):
    """A line counts if it ships more than 30 days after its order: a condition over both tables."""
    st = store(spark, sf_dir)
    o = _q4_window(st.base("orders")).select("o_orderkey", "o_orderpriority", "o_orderdate")
    l = st.base("lineitem").select("l_orderkey", "l_shipdate")
    late = F.col("l_shipdate") > F.col("o_orderdate") + F.expr("interval 30 days")
    return _q4_end(o.hint("merge").join(l, (F.col("o_orderkey") == F.col("l_orderkey")) & late, "left_semi"))


def _plain(spark, sf_dir, layout: str) -> dict[str, DataFrame]:
    """The tables without any groups: as given, or from row-wise files."""
    configure(spark)
    if layout == "given":
        return {n: load(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "partsupp", "part", "supplier", "nation")}
    return {n: _rows_of(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "partsupp", "part", "supplier", "nation")}


def _rows_of(spark, sf_dir, table: str) -> DataFrame:
    st = store(spark, sf_dir)
    path, like = f"{st.root}/layouts/rows_{table}", load(spark, sf_dir, table)
    with _LOCK:
        if not st.files.exists(f"{path}/_done"):
            layouts.write_row(like, path, like.columns[0])
            st.files.write(f"{path}/_done", "row")
    return layouts.read_row(spark, path, like, like.columns[0])


def _q3_sql(t: dict[str, DataFrame]) -> DataFrame:
    date = F.lit(Q3_DATE).cast("timestamp_ntz")
    c = t["customer"].where(F.col("c_mktsegment") == SEGMENT).select("c_custkey")
    o = t["orders"].where(F.col("o_orderdate") < date).select("o_orderkey", "o_custkey", "o_orderdate")
    l = t["lineitem"].where(F.col("l_shipdate") > date).select("l_orderkey", "l_extendedprice", "l_discount")
    return _q3_end(l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")))


def _q4_sql(t: dict[str, DataFrame]) -> DataFrame:
    l = t["lineitem"].where("l_returnflag = 'R'").select("l_orderkey")
    return _q4_end(_q4_window(t["orders"]).join(l, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi"))


def _q9_sql(t: dict[str, DataFrame]) -> DataFrame:
    d = t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
    d = d.join(t["partsupp"], (F.col("l_partkey") == F.col("ps_partkey")) & (F.col("l_suppkey") == F.col("ps_suppkey")))
    d = d.join(t["part"].where(F.col("p_name").contains(COLOUR)), F.col("ps_partkey") == F.col("p_partkey"))
    d = d.join(t["supplier"], F.col("ps_suppkey") == F.col("s_suppkey")).join(t["nation"], F.col("s_nationkey") == F.col("n_nationkey"))
    return _q9_end(d)


def _unplanned(query, layout: str):
    """A benchmark query as Spark's own optimizer runs it, over plain tables."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return query(_plain(spark, sf_dir, layout))

    return run


def q4_sequential(spark, sf_dir):
    configure(spark)
    o = _q4_window(load(spark, sf_dir, "orders"))
    l = load(spark, sf_dir, "lineitem").where("l_returnflag = 'R'")
    return layouts.sequential(
        spark, l,
        [
            lambda d: d.select(F.col("l_orderkey").alias("k")).distinct(),
            lambda d: joins.repartition_join(o, d, [("o_orderkey", "k")]).select("o_orderpriority"),
            _q4_end,
        ],
    )


Q9_TABLES = ["lineitem", "orders", "partsupp", "part", "supplier", "nation"]


def q9_graph() -> graph.JoinGraph:
    return graph.from_predicates(
        Q9_TABLES,
        [
            ("l_orderkey", "o_orderkey"), ("l_partkey", "ps_partkey"), ("l_suppkey", "ps_suppkey"),
            ("ps_partkey", "p_partkey"), ("ps_suppkey", "s_suppkey"), ("s_nationkey", "n_nationkey"),
        ],
        {"part": f"p_name LIKE '%{COLOUR}%'"},
        {
            "lineitem": ("l_extendedprice", "l_discount", "l_quantity"), "orders": ("o_orderdate",),
            "partsupp": ("ps_supplycost",), "nation": ("n_name",),
        },
    )


def _q9_end(d: DataFrame) -> DataFrame:
    profit = _revenue() - money("ps_supplycost") * money("l_quantity")
    return (
        d.groupBy(F.col("n_name").alias("nation"), F.year("o_orderdate").cast("bigint").alias("year"))
        .agg(F.sum(profit).cast("decimal(24,4)").cast("double").alias("profit"))
    )


def _q9_chain(spark, sf_dir) -> DataFrame:
    """(lines with orders), (part supplies with parts), (part supplies with suppliers) meet on part and supplier."""
    st = store(spark, sf_dir)
    l = st.base("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_extendedprice", "l_discount", "l_quantity")
    lo = joins.merge_sorted(l, st.base("orders").select("o_orderkey", "o_orderdate"), [("l_orderkey", "o_orderkey")])
    p = st.base("part").where(F.col("p_name").contains(COLOUR)).select("p_partkey")
    psp = joins.merge_sorted(st.base("partsupp").select("ps_partkey", "ps_suppkey", "ps_supplycost"), p, [("ps_partkey", "p_partkey")])
    pss = joins.merge_sorted(st.ordered("partsupp", "ps_suppkey").select("ps_partkey", "ps_suppkey"), st.base("supplier").select("s_suppkey", "s_nationkey"), [("ps_suppkey", "s_suppkey")])
    pss = joins.replicate_join(pss, st.base("nation").select("n_nationkey", "n_name"), [("s_nationkey", "n_nationkey")]).select("ps_partkey", "ps_suppkey", "n_name")
    ps = psp.drop("p_partkey").hint("merge").join(pss, ["ps_partkey", "ps_suppkey"])
    return ps.hint("merge").join(lo, (F.col("ps_partkey") == F.col("l_partkey")) & (F.col("ps_suppkey") == F.col("l_suppkey")))


def q9_profit_plan_chain(spark, sf_dir):
    return _q9_end(_q9_chain(spark, sf_dir))


def q9_profit_plan_star(spark, sf_dir):
    """Every dimension meets the lines map-side; the parts meet on the row key."""
    st = store(spark, sf_dir)
    key = ["l_orderkey", "l_pos"]
    base = st.base("lineitem").select(*key, "l_extendedprice", "l_discount", "l_quantity")
    lo = joins.merge_sorted(base, st.base("orders").select("o_orderkey", "o_orderdate"), [("l_orderkey", "o_orderkey")])
    lp = st.ordered("lineitem", "l_partkey", ("l_suppkey",)).select(*key, "l_partkey", "l_suppkey")
    ps = st.base("partsupp").select("ps_partkey", "ps_suppkey", "ps_supplycost")
    p = st.base("part").where(F.col("p_name").contains(COLOUR)).select("p_partkey")
    lp = joins.merge_sorted(lp, p, [("l_partkey", "p_partkey")])
    lp = joins.merge_sorted(lp, ps, [("l_partkey", "ps_partkey"), ("l_suppkey", "ps_suppkey")]).select(*key, "ps_supplycost")
    ls = st.ordered("lineitem", "l_suppkey").select(*key, "l_suppkey")
    ls = joins.merge_sorted(ls, st.base("supplier").select("s_suppkey", "s_nationkey"), [("l_suppkey", "s_suppkey")])
    ls = joins.replicate_join(ls, st.base("nation"), [("s_nationkey", "n_nationkey")]).select(*key, "n_name")
    return _q9_end(lo.hint("merge").join(lp, key).hint("merge").join(ls, key))


def q9_profit_auto(spark, sf_dir):
    """The planner's choice over the groups that exist; what it needs besides is built."""
    planner = Planner(store(spark, sf_dir), q9_graph())
    return _q9_end(planner.to_df(planner.plan()))


def late_join_auto(spark, sf_dir):
    """Lines of a few orders: the planner fetches the wide columns of the lines by position, behind the join."""
    g = graph.from_sql(
        "SELECT l_extendedprice, l_discount, l_quantity, l_tax, o_orderdate FROM lineitem, orders WHERE l_orderkey = o_orderkey AND o_orderkey < 3"
    )
    p = Planner(store(spark, sf_dir), g, blocks={"lineitem": block_path(spark, sf_dir, "lineitem")})
    d = p.to_df(p.plan())
    return d.groupBy(F.col("l_orderkey").alias("orderkey"), F.col("o_orderdate").alias("orderdate")).agg(
        _dec(F.sum(_revenue())).alias("revenue"), _dec(F.sum(money("l_quantity"))).alias("qty"), _dec(F.sum(rate("l_tax"))).alias("tax")
    )


def q9_profit_sequential(spark, sf_dir):
    configure(spark)
    t = {n: load(spark, sf_dir, n) for n in Q9_TABLES}
    part = t["part"].where(F.col("p_name").contains(COLOUR))
    r = joins.repartition_join
    return layouts.sequential(
        spark, part,
        [
            lambda d: r(t["partsupp"], d.select("p_partkey"), [("ps_partkey", "p_partkey")]),
            lambda d: r(t["lineitem"], d, [("l_partkey", "ps_partkey"), ("l_suppkey", "ps_suppkey")]),
            lambda d: r(d, t["supplier"].select("s_suppkey", "s_nationkey"), [("l_suppkey", "s_suppkey")]),
            lambda d: r(d, t["nation"].select("n_nationkey", "n_name"), [("s_nationkey", "n_nationkey")]),
            lambda d: r(d, t["orders"].select("o_orderkey", "o_orderdate"), [("l_orderkey", "o_orderkey")]),
            _q9_end,
        ],
    )


# ---- early and late materialisation ------------------------------------------------------------


def _revenue_query(date: str = "1996-01-01") -> materialize.AggQuery:
    total = F.sum(F.col("price") * (1 - F.col("discount")))
    return materialize.AggQuery(
        ("order_date",), f"order_date < timestamp_ntz'{date}'", "cust_id", ("price", "discount"), (_dec(total).alias("revenue"),)
    )


def _keycut_query(x: int = KEY_CUT) -> materialize.AggQuery:
    s = lambda f, c, n: _dec(F.sum(f(c))).alias(n)
    return materialize.AggQuery(
        ("l_orderkey",), f"l_orderkey < {x}", "l_orderkey", ("l_extendedprice", "l_discount", "l_quantity", "l_tax"),
        (s(money, "l_extendedprice", "price"), s(rate, "l_discount", "discount"), s(money, "l_quantity", "qty"), s(rate, "l_tax", "tax")),
    )


def _materialized(how: str, table: str, query):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        q, path = query(), block_path(spark, sf_dir, table)
        out = materialize.auto(spark, path, q)[1] if how == "auto" else materialize.STRATEGIES[how](spark, path, q)
        return out.withColumnRenamed("l_orderkey", "orderkey")

    return run


def docs_late_text(spark, sf_dir):
    path = block_path(spark, sf_dir, "documents", 256)
    rows = blocks.decode(spark, path, ["doc_id", "lang", "source", "n_chars"]).where("lang = 'en' AND source = 'src3' AND n_chars < 1500")
    got = blocks.fetch(rows.select("pos", "doc_id"), path, ["text"])
    return got.select("doc_id", F.char_length("text").cast("bigint").alias("len"), F.md5("text").alias("digest"))


def pages_late_html(spark, sf_dir):
    path = block_path(spark, sf_dir, "pages", 64)
    rows = blocks.decode(spark, path, ["page_id", "url"]).where("page_id % 10 = 3")
    got = blocks.fetch(rows.select("pos", "page_id"), path, ["html"])
    return got.select("page_id", F.char_length("html").cast("bigint").alias("len"), F.md5("html").alias("digest"))


def embeddings_late(spark, sf_dir):
    path = block_path(spark, sf_dir, "embeddings", 64)
    rows = blocks.decode(spark, path, ["vec_id", "label"]).where("label = 4")
    got = blocks.fetch(rows.select("pos", "vec_id"), path, ["embedding"])
    return got.select("vec_id", F.size("embedding").cast("bigint").alias("n"), F.round(F.element_at("embedding", 1).cast("double"), 4).alias("first"))


def docs_label_join(spark, sf_dir):
    configure(spark)
    d, l = given(spark, sf_dir, "documents").select("doc_id", "source", "n_chars"), given(spark, sf_dir, "labels")
    good = l.where("quality = 1 AND toxic = 0").select(F.col("doc_id").alias("id"))
    return joins.replicate_join(d, good, [("doc_id", "id")]).groupBy("source").agg(
        F.count(F.lit(1)).alias("n"), F.sum("n_chars").cast("bigint").alias("chars")
    )


# ---- single joins ------------------------------------------------------------------------------


def _segment_end(d: DataFrame) -> DataFrame:
    return d.groupBy(F.col("c_nationkey").cast("bigint").alias("nationkey")).agg(
        F.count(F.lit(1)).alias("n"), _dec(F.sum(money("o_totalprice"))).alias("total")
    )


def _oc(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    configure(spark)
    o, c = load(spark, sf_dir, "orders"), load(spark, sf_dir, "customer")
    return o.select("o_custkey", "o_totalprice"), c.where(F.col("c_mktsegment") == SEGMENT).select("c_custkey", "c_nationkey")


def join_repartition(spark, sf_dir):
    return _segment_end(joins.repartition_join(*_oc(spark, sf_dir), [("o_custkey", "c_custkey")]))


def join_replicate(spark, sf_dir):
    return _segment_end(joins.replicate_join(*_oc(spark, sf_dir), [("o_custkey", "c_custkey")]))


def _oc_groups(spark, sf_dir):
    o, c = joins.groups_for(store(spark, sf_dir), "orders", "o_custkey", "customer", ("o_totalprice",))
    return o, c.where(F.col("c_mktsegment") == SEGMENT)


def join_map_merge(spark, sf_dir):
    return _segment_end(joins.merge_sorted(*_oc_groups(spark, sf_dir), [("o_custkey", "c_custkey")]))


def join_merge_seek(spark, sf_dir):
    return _segment_end(joins.merge_seek(*_oc_groups(spark, sf_dir), ("o_custkey", "c_custkey")))


def join_salted(spark, sf_dir):
    """Half of the lines on one part."""
    configure(spark)
    l = load(spark, sf_dir, "lineitem").select(
        F.when(F.col("l_linenumber") % 2 == 0, F.lit(0)).otherwise(F.col("l_partkey")).alias("k"), "l_quantity", "l_orderkey"
    )
    d = joins.salted_join(l, load(spark, sf_dir, "part").select("p_partkey", "p_brand"), ("k", "p_partkey"))
    return d.groupBy(F.col("p_brand").alias("brand")).agg(F.count(F.lit(1)).alias("n"), _dec(F.sum(money("l_quantity"))).alias("qty"))


def join_semi_distinct(spark, sf_dir):
    st = store(spark, sf_dir)
    return joins.semi_distinct(st.base("orders"), st.base("lineitem"), ("o_orderkey", "l_orderkey")).select(F.col("o_orderkey").alias("orderkey"))


def join_anti(spark, sf_dir):
    st = store(spark, sf_dir)
    return joins.anti(st.base("orders"), st.base("lineitem"), ("o_orderkey", "l_orderkey")).select(F.col("o_orderkey").alias("orderkey"))


def join_left_outer(spark, sf_dir):
    st = store(spark, sf_dir)
    n = st.base("lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("c"))
    d = joins.merge_sorted(st.base("orders").select("o_orderkey"), n, [("o_orderkey", "l_orderkey")], "left")
    return d.select(F.col("o_orderkey").alias("orderkey"), F.coalesce("c", F.lit(0)).cast("bigint").alias("n"))


def join_full_outer(spark, sf_dir):
    st = store(spark, sf_dir)
    n = st.base("lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("c"))
    o = st.base("orders").select((F.col("o_orderkey") + 1000).alias("k"))
    d = joins.repartition_join(o, n, [("k", "l_orderkey")], "full")
    return d.select(F.coalesce("k", "l_orderkey").alias("orderkey"), F.coalesce("c", F.lit(0)).cast("bigint").alias("n"))


def join_range(spark, sf_dir):
    configure(spark)
    bands = spark.range(0, 84).select(
        F.col("id").alias("band"), F.expr("add_months(date'1995-01-01', cast(id as int))").cast("timestamp_ntz").alias("low"),
        F.expr("add_months(date'1995-01-01', cast(id as int) + 1)").cast("timestamp_ntz").alias("high"),
    )
    o = load(spark, sf_dir, "orders").select("o_orderdate")
    return joins.range_join(o, bands, "o_orderdate", "low", "high").groupBy("band").agg(F.count(F.lit(1)).alias("n"))


def join_asof(spark, sf_dir):
    configure(spark)
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    s = e.where("event_type = 'signup'").select("user_id", F.col("ts").alias("st"), F.col("event_id").alias("sid"))
    return joins.as_of(e, s, "user_id", "ts", "st", "sid", "signup_id").select("event_id", "signup_id")


def join_interval(spark, sf_dir):
    configure(spark)
    e = load(spark, sf_dir, "events")
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), F.col("ts").alias("ct"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("pu"), F.col("ts").alias("pt"))
    return joins.interval_join(a, b, ("cu", "pu"), "ct", "pt", 1).select("click_id", "purchase_id")


def join_cross(spark, sf_dir):
    """Every nation with every region: a join without a condition, for tables of a few rows."""
    configure(spark)
    n, r = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    return joins.theta_join(n, r, F.lit(True)).select(F.col("n_name").alias("nation"), F.col("r_name").alias("region"))


def join_theta(spark, sf_dir):
    """Suppliers that are richer than a nation's mean customer, counted by nation."""
    configure(spark)
    mean = load(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.avg(money("c_acctbal")).alias("mean"))
    s = load(spark, sf_dir, "supplier").select("s_suppkey", money("s_acctbal").alias("bal"))
    return joins.theta_join(s, mean, F.col("bal") > F.col("mean")).groupBy(F.col("c_nationkey").cast("bigint").alias("nationkey")).agg(F.count(F.lit(1)).alias("n"))


def join_lateral(spark, sf_dir):
    """The two dearest orders of each customer; customers without one stay."""
    configure(spark)
    c = load(spark, sf_dir, "customer").select("c_custkey")
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    d = joins.lateral_top(c, o, ("c_custkey", "o_custkey"), [F.desc("o_totalprice"), F.asc("o_orderkey")], 2)
    return d.select(F.col("c_custkey").alias("custkey"), F.col("o_orderkey").alias("orderkey"))


def join_range_many(spark, sf_dir):
    """Bands of one day and of one year, thousands in all: points look into cells of each band's own size."""
    configure(spark)
    day = spark.range(0, 3000).select(F.col("id").alias("band"), F.expr("timestamp_ntz'1995-01-01' + make_interval(0, 0, 0, cast(id as int))").alias("low"), F.lit(1).alias("days"))
    year = spark.range(3000, 3010).select(F.col("id").alias("band"), F.expr("timestamp_ntz'1995-01-01' + make_interval(0, 0, 0, cast((id - 3000) * 200 as int))").alias("low"), F.lit(365).alias("days"))
    bands = day.unionByName(year).withColumn("high", F.expr("low + make_interval(0, 0, 0, days)"))
    o = load(spark, sf_dir, "orders").select("o_orderdate")
    return joins.range_join(o, bands, "o_orderdate", "low", "high").groupBy("band").agg(F.count(F.lit(1)).alias("n"))


# ---- stars and chains --------------------------------------------------------------------------


def _dims(filtered: bool = False) -> list[Dim]:
    return [
        Dim("l_orderkey", "orders", ("o_orderpriority",), "o_orderpriority = '1-URGENT'" if filtered else None),
        Dim("l_partkey", "part", ("p_brand",), "p_size < 20" if filtered else None),
        Dim("l_suppkey", "supplier", ("s_nationkey",), "s_acctbal > 0" if filtered else None),
    ]


def _star_end(d: DataFrame) -> DataFrame:
    return d.groupBy(F.col("p_brand").alias("brand"), F.col("o_orderpriority").alias("priority"), F.col("s_nationkey").cast("bigint").alias("nationkey")).agg(
        F.count(F.lit(1)).alias("n"), _dec(F.sum(money("l_quantity"))).alias("qty")
    )


def star_join_stream(spark, sf_dir):
    return _star_end(multiway.star(store(spark, sf_dir), "lineitem", _dims(), ("l_quantity",)))


def star_auto(spark, sf_dir):
    """The planner's choice for the star."""
    return _star_end(_auto(
        "SELECT l_quantity, o_orderpriority, p_brand, s_nationkey FROM lineitem, orders, part, supplier "
        "WHERE l_orderkey = o_orderkey AND l_partkey = p_partkey AND l_suppkey = s_suppkey", spark, sf_dir,
    ))


def star_join_late(spark, sf_dir):
    path = block_path(spark, sf_dir, "lineitem")
    return _star_end(multiway.star(store(spark, sf_dir), "lineitem", _dims(), ("l_quantity",), missing="late", blocks=path))


def star_join_union(spark, sf_dir):
    return _star_end(multiway.star(store(spark, sf_dir), "lineitem", _dims(), ("l_quantity",), merge="union"))


def star_filtered_dims(spark, sf_dir):
    d = multiway.star(store(spark, sf_dir), "lineitem", _dims(True), ("l_quantity",))
    return d.groupBy(F.col("p_brand").alias("brand")).agg(F.count(F.lit(1)).alias("n"), _dec(F.sum(money("l_quantity"))).alias("qty"))


def _qty(d: DataFrame, by: str, name: str, *more) -> DataFrame:
    return d.groupBy(F.col(by).alias(name)).agg(_dec(F.sum(money("l_quantity"))).alias("qty"), *more)


def chain3(spark, sf_dir):
    return _qty(multiway.chain3(store(spark, sf_dir), "lineitem", "orders", "customer"), "c_mktsegment", "segment")


def _chain4_end(d: DataFrame) -> DataFrame:
    return _qty(d, "n_name", "nation", F.sum(money("c_acctbal")).cast("decimal(24,2)").cast("double").alias("bal"))


def chain4_stream(spark, sf_dir):
    return _chain4_end(
        multiway.chain4(store(spark, sf_dir), "lineitem", "orders", "customer", "nation", columns_a=("l_quantity",), columns_c=("c_acctbal",), missing_c="stream")
    )


def chain4_late(spark, sf_dir):
    """The first table in the order of its part key would lack quantities; here they come by position."""
    path = block_path(spark, sf_dir, "lineitem")
    st = store(spark, sf_dir)
    st.ensure("lineitem", "l_orderkey")
    d = multiway.chain4(st, "lineitem", "orders", "customer", "nation", columns_c=("c_acctbal",), missing_a="none")
    d = d.select("l_pos", "n_name", "c_acctbal")
    return _chain4_end(blocks.fetch(d, path, ["l_quantity"], pos="l_pos"))


def chain4_late_third(spark, sf_dir):
    """The third table's balance is looked up behind the meeting, for the customers that are left."""
    return _chain4_end(
        multiway.chain4(store(spark, sf_dir), "lineitem", "orders", "customer", "nation", columns_a=("l_quantity",), columns_c=("c_acctbal",), missing_c="late")
    )


def chain5_subchains(spark, sf_dir):
    return _qty(multiway.chain(store(spark, sf_dir), ["lineitem", "orders", "customer", "nation", "region"]), "r_name", "region")


def _bushy_end(d: DataFrame) -> DataFrame:
    return d.groupBy(F.col("n_name").alias("nation")).agg(F.count(F.lit(1)).alias("n"), F.sum(_revenue()).cast("decimal(24,4)").cast("double").alias("revenue"))


def bushy4(spark, sf_dir):
    """(lines with orders) and (customers with nations), each map-side, meet on the customer."""
    st = store(spark, sf_dir)
    m = multiway.MultiJoin()
    lo = joins.merge_sorted(st.base("lineitem"), st.base("orders"), [("l_orderkey", "o_orderkey")])
    cn = joins.merge_sorted(st.ordered("customer", "c_nationkey"), st.base("nation"), [("c_nationkey", "n_nationkey")])
    a = m.add_input("lines with orders", lo, lambda d: d.select(F.col("o_custkey").alias("cust"), "l_extendedprice", "l_discount"))
    b = m.add_input("customers with nations", cn, lambda d: d.select(F.col("c_custkey").alias("cust"), "n_name"))
    return _bushy_end(m.result(m.add_join([a, b], ["cust"])))


def replicated_multiway(spark, sf_dir):
    configure(spark)
    l = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice", "l_discount")
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    n = load(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    d = multiway.replicated_grid(l, o, c, ("l_orderkey", "o_orderkey"), ("o_custkey", "c_custkey"))
    return _bushy_end(joins.replicate_join(d, n, [("c_nationkey", "n_nationkey")]))


def chain4_auto(spark, sf_dir):
    """The planner's choice for the chain."""
    return _chain4_end(_auto(
        "SELECT l_quantity, c_acctbal, n_name FROM lineitem, orders, customer, nation "
        "WHERE l_orderkey = o_orderkey AND o_custkey = c_custkey AND c_nationkey = n_nationkey", spark, sf_dir,
    ))


def bushy4_right_deep(spark, sf_dir):
    """The same joins one after the other."""
    p = Planner(store(spark, sf_dir), graph.from_sql(
        "SELECT l_extendedprice, l_discount, n_name FROM lineitem, orders, customer, nation "
        "WHERE l_orderkey = o_orderkey AND o_custkey = c_custkey AND c_nationkey = n_nationkey"
    ))
    return _bushy_end(p.to_df(p.right_deep()))


# ---- blocks and encodings ----------------------------------------------------------------------


def block_get(spark, sf_dir):
    path = block_path(spark, sf_dir, "orders")
    return blocks.get(spark, path, "o_custkey", 777).select("pos", F.col("value").alias("custkey")).join(
        blocks.get(spark, path, "o_orderpriority", 777).select("pos", F.col("value").alias("priority")), "pos"
    )


def block_fetch(spark, sf_dir):
    path = block_path(spark, sf_dir, "orders")
    total = load(spark, sf_dir, "orders").count()
    want = spark.range(0, min(10_000, total // 10)).select((F.col("id") * 7919 % total).alias("pos"))
    got = blocks.fetch(want, path, ["o_custkey", "o_orderpriority"])
    return got.select("pos", F.col("o_custkey").alias("custkey"), F.col("o_orderpriority").alias("priority"))


def _seek(spark, sf_dir, low: str, high: str) -> DataFrame:
    path = block_path(spark, sf_dir, "orders_by_date")
    at = blocks.seek_range(spark, path, "o_orderdate", F.lit(low).cast("timestamp_ntz"), F.lit(high).cast("timestamp_ntz"))
    return blocks.fetch(at, path, ["o_orderkey"]).select(F.col("o_orderkey").alias("orderkey"), F.col("value").alias("orderdate"))


def block_seek(spark, sf_dir):
    return _seek(spark, sf_dir, "1997-05-05", "1997-05-05")


def block_seek_range(spark, sf_dir):
    return _seek(spark, sf_dir, "1997-05-05", "1997-06-05")


def block_roundtrip(spark, sf_dir):
    return blocks.decode(spark, block_path(spark, sf_dir, "orders")).drop("pos")


def block_checked(spark, sf_dir):
    """Every payload held against its check sum while it is read."""
    d = blocks.decode(spark, block_path(spark, sf_dir, "orders"), ["o_custkey", "o_totalprice"], check=True)
    return _checksum(d, "o_custkey", "o_totalprice")


def reader_positions(spark, sf_dir):
    """Row positions as the file reader gives them."""
    configure(spark)
    return with_position(given(spark, sf_dir, "orders")).select(F.col("row").alias("pos"), F.col("o_orderkey").alias("orderkey"))


def text_roundtrip(spark, sf_dir):
    """The orders written as delimited text and read with their schema."""
    configure(spark)
    o, path = given(spark, sf_dir, "orders"), scratch(spark, "text")
    export_text(o, path)
    return import_text(spark, path, o.schema)


def block_packed_roundtrip(spark, sf_dir):
    """A column through compressed blocks and back."""
    configure(spark)
    o = load(spark, sf_dir, "orders").select("o_orderpriority")
    packed = blocks.pack(o, "o_orderpriority", "gzip", 1000, 4096)
    return blocks.unpack(packed, "o_orderpriority", "string", "gzip").groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("n"))


def block_index_counts(spark, sf_dir):
    return blocks.summary(spark, block_path(spark, sf_dir, "orders")).select("column_name", F.col("blocks").cast("bigint").alias("blocks"), F.col("n").cast("bigint").alias("n"))


def block_spans(spark, sf_dir):
    """Each span of the orders read on its own, as the tasks of a cluster would, and stacked again."""
    from functools import reduce

    path = block_path(spark, sf_dir, "orders")
    total = blocks.index(spark, path, "o_orderkey").agg(F.sum("n_values")).first()[0] or 0
    parts = [blocks.read_span(spark, path, ["o_orderkey", "o_custkey"], x) for x in blocks.spans(spark, path, "o_orderkey", max(1, total // 4))]
    return reduce(DataFrame.unionByName, parts).select("pos", F.col("o_orderkey").alias("orderkey"), F.col("o_custkey").alias("custkey"))


def block_source_scan(spark, sf_dir):
    """A column's blocks through the data source."""
    register(spark)
    path = block_path(spark, sf_dir, "orders")
    d = spark.read.format("columnblocks").option("path", Files(spark).local(f"{path}/o_orderpriority")).load()
    return d.select("pos", F.col("value").alias("priority"))


def rle_roundtrip(spark, sf_dir):
    """Flags of all lines, encoded as runs, decoded, and counted."""
    col = blocks.column(spark, block_path(spark, sf_dir, "lineitem"), "l_returnflag")
    back = encodings.unrle(encodings.rle(col)).select(F.explode("payload").alias("value"))
    return back.groupBy("value").agg(F.count(F.lit(1)).alias("n"))


def bitvector_counts(spark, sf_dir):
    l = blocks.decode(spark, block_path(spark, sf_dir, "lineitem"), ["l_returnflag"])
    return encodings.bit_counts(encodings.bitvectors(l, "l_returnflag"))


# ---- groups ------------------------------------------------------------------------------------


def _checksum(d: DataFrame, key: str, value: str) -> DataFrame:
    return d.groupBy((F.col(key) % 10).alias("bucket")).agg(F.count(F.lit(1)).alias("n"), _dec(F.sum(money(value))).alias("total"))


def base_group_scan(spark, sf_dir):
    return _checksum(store(spark, sf_dir).base("lineitem"), "l_orderkey", "l_quantity")


def link_group_scan(spark, sf_dir):
    return _checksum(store(spark, sf_dir).ordered("orders", "o_custkey", ("o_totalprice",)), "o_custkey", "o_totalprice")


def range_group_scan(spark, sf_dir):
    st = store(spark, sf_dir)
    with _LOCK:
        g = st.groups.get("orders__range__o_orderdate") or st.build_range("orders", "o_orderdate", ("o_totalprice",))
    return _checksum(st.read_range(g, Q4_LOW, Q4_HIGH), "o_orderkey", "o_totalprice")


def _batched(spark, sf_dir, compacted: bool) -> DataFrame:
    """A group loaded from one batch and three deltas, in a store of its own."""
    whole = store(spark, sf_dir)
    st = Store(spark, sf_dir, home=f"{shared_folder(spark)}/batched{int(compacted)}")
    name = "lineitem__base__l_orderkey"
    rows = whole.base("lineitem").withColumn("part", F.col("l_orderkey") % 4)
    with _LOCK:
        if name not in st.groups or len(st.groups[name].deltas) < 3 and not compacted:
            columns = tuple(c for c in rows.columns if c != "part")
            st._write(GroupSpec("lineitem", "base", ("l_orderkey", "l_pos"), columns), rows.where("part = 0"))
            for i in (1, 2, 3):
                st.append("lineitem", rows.where(f"part = {i}"), str(i))
            if compacted:
                st.compact(name)
    d = st.read(st.groups[name])
    return d.groupBy(F.col("l_returnflag").alias("flag")).agg(F.count(F.lit(1)).alias("n"), _dec(F.sum(money("l_quantity"))).alias("qty"))


def delta_read(spark, sf_dir):
    return _batched(spark, sf_dir, False)


def delta_compacted(spark, sf_dir):
    return _batched(spark, sf_dir, True)


def sorted_group_by(spark, sf_dir):
    """Grouping by the order of a group moves no rows."""
    sums = [F.count(F.lit(1)).alias("n"), _dec(F.sum(money("o_totalprice"))).alias("total")]
    d = aggregates.sorted_group_by(store(spark, sf_dir), "orders", "o_custkey", sums, ("o_totalprice",))
    return d.withColumnRenamed("o_custkey", "custkey")


def link_all(spark, sf_dir):
    """A link group for each foreign key of the orders and the lines, counted from the groups themselves."""
    st = store(spark, sf_dir)
    parts = []
    with _LOCK:
        for table in ("orders", "lineitem"):
            for g in st.build_all_links(table):
                d = st.read(g).select(F.col(g.sort_key[0]).alias("k"))
                parts.append(d.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("k").alias("keys")).select(F.lit(g.table).alias("table_name"), F.lit(g.sort_key[0]).alias("fk"), "n", "keys"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _own_store(spark, sf_dir, name: str, build) -> Store:
    """A store of its own for a workload that changes groups; built once a session."""
    st = Store(spark, sf_dir, home=f"{shared_folder(spark)}/{name}")
    with _LOCK:
        if not st.files.exists(f"{st.root}/_done"):
            build(st)
            st.files.write(f"{st.root}/_done", name)
            st.reload()
    return st


def range_after_append(spark, sf_dir):
    """A range group read by its folders after two batches have come in."""
    o = load(spark, sf_dir, "orders")

    def build(st: Store) -> None:
        st._write(GroupSpec("orders", "base", ("o_orderkey",), tuple(o.columns), st.buckets), o.where("o_orderkey % 3 = 0"))
        st.build_range("orders", "o_orderdate", ("o_totalprice",))
        for i in (1, 2):
            st.append("orders", o.where(f"o_orderkey % 3 = {i}"), str(i))

    st = _own_store(spark, sf_dir, "appended", build)
    return _checksum(st.read_range(st.groups["orders__range__o_orderdate"], Q4_LOW, Q4_HIGH), "o_orderkey", "o_totalprice")


def split_read(spark, sf_dir):
    """A group split until each bucket is below a few kilobytes, merged with a neighbour of the old number of buckets."""
    whole = store(spark, sf_dir)

    def build(st: Store) -> None:
        for t in ("orders", "customer"):
            base = whole.base(t)
            st._write(GroupSpec(t, "base", (base.columns[0],), tuple(base.columns), st.buckets), base)
        st.build_link("orders", "o_custkey", ("o_totalprice",))
        st.split("orders__link__o_custkey", max_bucket=max(1024, st.groups["orders__link__o_custkey"].bytes // 24))

    st = _own_store(spark, sf_dir, "split", build)
    c = st.base("customer").where(F.col("c_mktsegment") == SEGMENT)
    return _segment_end(joins.merge_sorted(st.ordered("orders", "o_custkey", ("o_totalprice",)), c, [("o_custkey", "c_custkey")]))


def orc_group_scan(spark, sf_dir):
    """The same group in another file layout."""
    st = _own_store(spark, sf_dir, "orc", lambda st: st.build_base("orders", layout="orc"))
    return _checksum(st.base("orders"), "o_custkey", "o_totalprice")


def sql_over_groups(spark, sf_dir):
    """SQL text over views of the groups."""
    st = store(spark, sf_dir)
    st.ensure("orders", "o_custkey", ("o_totalprice",))
    st.ensure("customer", "c_custkey")
    st.views(["orders", "customer"], "gw_")
    return spark.sql(
        "SELECT CAST(c_nationkey AS BIGINT) AS nationkey, count(*) AS n, CAST(CAST(sum(CAST(o_totalprice AS DECIMAL(12,2))) AS DECIMAL(18,4)) AS DOUBLE) AS total "
        f"FROM gw_orders_by_o_custkey JOIN gw_customer ON o_custkey = c_custkey WHERE c_mktsegment = '{SEGMENT}' GROUP BY 1"
    )


# ---- the cost model ----------------------------------------------------------------------------

GRID_F, GRID_L, GRID_ROWS = (1e-6, 1e-5, 1e-4, 1e-2, 1.0), (4.0, 8.0, 32.0, 2410.0), 1e6
R = cost.Ratios()


def cost_equation_table(spark, sf_dir):
    rows = []
    for f in GRID_F:
        for w in GRID_L:
            for name, c in (
                ("scan", cost.scan(GRID_ROWS, [w], R)), ("shuffle", cost.shuffle(f, GRID_ROWS, [w], R)), ("random", cost.random(f, GRID_ROWS, [w], R)),
                ("delta_map", cost.delta_map(f, GRID_ROWS, [w], R)), ("delta_reduce", cost.delta_reduce(f, GRID_ROWS, [w], R)),
            ):
                rows.append((f, w, name, round(c, 3)))
    return spark.createDataFrame(rows, "f double, width double, phase string, cost double")


def choose_grid(spark, sf_dir):
    rows = [(f, w, p, cost.choose(f, w, p, R)) for f in GRID_F for w in GRID_L for p in ("map", "reduce")]
    return spark.createDataFrame(rows, "f double, width double, phase string, choice string")


def choose_fast_grid(spark, sf_dir):
    """The rule of thumb next to the whole decision."""
    rows = [(f, cost.choose_fast(f, R)) for f in GRID_F]
    return spark.createDataFrame(rows, "f double, choice string")


def cost_blocks_table(spark, sf_dir):
    """Reading by whole blocks, building a group, and writing a result."""
    rows = []
    for f in GRID_F:
        for width in GRID_L:
            rows += [
                (f, width, "blocks", round(cost.random_blocks(f, GRID_ROWS, 1024, [width], R), 3)),
                (f, width, "build", round(cost.build_group(f * GRID_ROWS, [width], R), 3)),
                (f, width, "output", round(cost.output(f * GRID_ROWS, [width], R), 3)),
            ]
    return spark.createDataFrame(rows, "f double, width double, phase string, cost double")


# ---- operators around the methods --------------------------------------------------------------


def _l(spark, sf_dir):
    configure(spark)
    return given(spark, sf_dir, "lineitem")


def _o(spark, sf_dir):
    configure(spark)
    return given(spark, sf_dir, "orders")


def _grouped(g: DataFrame) -> DataFrame:
    return g.agg(F.grouping_id().cast("bigint").alias("gid"), _dec(F.sum(money("l_quantity"))).alias("qty"))


def agg_rollup(spark, sf_dir):
    return _grouped(_l(spark, sf_dir).rollup(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")))


def agg_cube(spark, sf_dir):
    return _grouped(_l(spark, sf_dir).cube(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")))


def agg_grouping_sets(spark, sf_dir):
    l = _l(spark, sf_dir).select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"), "l_quantity")
    return _grouped(l.groupingSets([["flag"], ["status"]], "flag", "status"))


def agg_distinct(spark, sf_dir):
    return _l(spark, sf_dir).groupBy(F.col("l_returnflag").alias("flag")).agg(F.countDistinct("l_suppkey").alias("value"))


def agg_approx_distinct(spark, sf_dir):
    return _l(spark, sf_dir).groupBy(F.col("l_returnflag").alias("flag")).agg(F.approx_count_distinct("l_partkey", 0.02).alias("value"))


def agg_two_phase(spark, sf_dir):
    """Distinct parts and lines of each flag: pairs first, then counts, so no task holds a flag's parts."""
    d = aggregates.distinct_counts(_l(spark, sf_dir), ["l_returnflag"], "l_partkey")
    return d.select(F.col("l_returnflag").alias("flag"), F.col("values").alias("parts"), F.col("rows").alias("n"))


def agg_shares(spark, sf_dir):
    """The largest line of each flag with its order, by shares of a flag's rows first."""
    l = _l(spark, sf_dir).select(F.col("l_returnflag").alias("flag"), F.struct(money("l_extendedprice").alias("p"), (-F.col("l_orderkey")).alias("o")).alias("x"))
    d = aggregates.two_phase(l, ["flag"], [F.max("x").alias("x"), F.count(F.lit(1)).alias("c")], [F.max("x").alias("x"), F.sum("c").alias("n")])
    return d.select("flag", F.col("x.p").cast("double").alias("price"), (-F.col("x.o")).cast("bigint").alias("orderkey"), "n")


def agg_percentile(spark, sf_dir):
    return _l(spark, sf_dir).groupBy(F.col("l_returnflag").alias("flag")).agg(F.round(F.expr("percentile(l_quantity, 0.5)"), 4).alias("value"))


def _win(spark, sf_dir, value) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return _o(spark, sf_dir).select(F.col("o_custkey").alias("custkey"), F.col("o_orderkey").alias("orderkey"), value(w).alias("value"))


def win_rank(spark, sf_dir):
    return _win(spark, sf_dir, lambda w: F.rank().over(w).cast("bigint"))


def win_running_sum(spark, sf_dir):
    return _win(spark, sf_dir, lambda w: _dec(F.sum(money("o_totalprice")).over(w.rowsBetween(Window.unboundedPreceding, 0))))


def win_lag(spark, sf_dir):
    return _win(spark, sf_dir, lambda w: F.lag("o_orderkey").over(w))


def win_ntile(spark, sf_dir):
    return _win(spark, sf_dir, lambda w: F.ntile(4).over(w).cast("bigint"))


def win_percent_rank(spark, sf_dir):
    return _win(spark, sf_dir, lambda w: F.round(F.percent_rank().over(w), 6))


def win_cume_dist(spark, sf_dir):
    return _win(spark, sf_dir, lambda w: F.round(F.cume_dist().over(w), 6))


def win_nth_value(spark, sf_dir):
    return _win(spark, sf_dir, lambda w: F.nth_value("o_orderkey", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))


def win_range(spark, sf_dir):
    """Orders of the same customer within the ninety days before, by values instead of rows."""
    days = F.datediff("o_orderdate", F.lit("1990-01-01").cast("date"))
    w = Window.partitionBy("o_custkey").orderBy("gw_day").rangeBetween(-90, 0)
    return _o(spark, sf_dir).withColumn("gw_day", days).select(
        F.col("o_custkey").alias("custkey"), F.col("o_orderkey").alias("orderkey"), F.count(F.lit(1)).over(w).alias("value")
    )


def topk_per_group(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    d = _o(spark, sf_dir).select(F.col("o_custkey").alias("custkey"), F.col("o_orderkey").alias("orderkey"), F.row_number().over(w).cast("bigint").alias("value"))
    return d.where("value <= 3")


def sort_limit(spark, sf_dir):
    return _o(spark, sf_dir).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select(F.col("o_orderkey").alias("orderkey"))


def _key_sets(spark, sf_dir):
    o = _o(spark, sf_dir).where("o_totalprice > 200000").select(F.col("o_custkey").alias("custkey"))
    c = given(spark, sf_dir, "customer").where(F.col("c_mktsegment") == SEGMENT).select(F.col("c_custkey").alias("custkey"))
    return o, c


def set_union(spark, sf_dir):
    o, c = _key_sets(spark, sf_dir)
    return o.union(c).distinct()


def set_intersect(spark, sf_dir):
    o, c = _key_sets(spark, sf_dir)
    return o.intersect(c)


def set_except(spark, sf_dir):
    o, c = _key_sets(spark, sf_dir)
    return c.subtract(o)


def fn_string(spark, sf_dir):
    configure(spark)
    p = given(spark, sf_dir, "part")
    return p.select(
        F.col("p_partkey").alias("partkey"), F.upper("p_name").alias("upper_name"), F.substring("p_name", 2, 3).alias("sub"),
        F.char_length("p_type").cast("bigint").alias("len"), F.concat_ws("-", "p_brand", "p_type").alias("joined"),
        F.regexp_replace("p_brand", "[0-9]+", "#").alias("masked"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first_word"),
        F.col("p_name").like("%blue%").alias("is_blue"), F.levenshtein("p_name", F.lit("large box")).cast("bigint").alias("distance"),
    )


def fn_date(spark, sf_dir):
    o = _o(spark, sf_dir)
    d = F.col("o_orderdate")
    return o.select(
        F.col("o_orderkey").alias("orderkey"), F.year(d).cast("bigint").alias("y"), F.month(d).cast("bigint").alias("m"), F.quarter(d).cast("bigint").alias("q"),
        F.date_trunc("month", d).cast("date").alias("month_start"), F.datediff(d, F.lit("1995-01-01").cast("date")).cast("bigint").alias("days"),
        F.add_months(d.cast("date"), 1).alias("next_month"),
    )


def fn_math(spark, sf_dir):
    o = _o(spark, sf_dir)
    k, t = F.col("o_orderkey"), F.col("o_totalprice")
    return o.select(
        k.alias("orderkey"), F.floor(t).cast("bigint").alias("low"), F.ceil(t).cast("bigint").alias("high"), F.pmod(k, F.lit(7)).cast("bigint").alias("rest"),
        F.expr("o_orderkey div 7").cast("bigint").alias("whole"), F.round(F.sqrt(t), 4).alias("root"), F.round(F.log(t + 1), 4).alias("ln"),
        F.greatest(k, F.col("o_custkey")).alias("larger"), F.least(k, F.col("o_custkey")).alias("smaller"),
    )


def fn_array(spark, sf_dir):
    configure(spark)
    e = given(spark, sf_dir, "embeddings")
    v = F.transform("embedding", lambda x: F.round(x.cast("double"), 4))
    return e.select(
        F.col("vec_id").alias("vec_id"), F.size("embedding").cast("bigint").alias("n"), F.element_at(v, 1).alias("first"), F.array_max(v).alias("top"),
        F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), F.round(F.aggregate(v, F.lit(0.0), lambda a, x: a + x), 2).alias("total"),
        F.element_at(F.array_sort(v), -2).alias("second"), F.size(F.slice("embedding", 3, 5)).cast("bigint").alias("part"),
    )


def fn_map(spark, sf_dir):
    configure(spark)
    e = given(spark, sf_dir, "events")
    m = F.map_from_arrays(F.array(F.lit("kind"), F.lit("user")), F.array("event_type", F.col("user_id").cast("string")))
    return e.select("event_id", F.element_at(m, "kind").alias("kind"), F.size(F.map_keys(m)).cast("bigint").alias("n"), F.element_at(F.transform_values(m, lambda k, x: F.upper(x)), "kind").alias("loud"))


def fn_json(spark, sf_dir):
    configure(spark)
    e = given(spark, sf_dir, "events")
    return e.select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.get_json_object("props", "$.k").alias("k_text"))


# ---- streams -----------------------------------------------------------------------------------


def _streamed(make, mode: str = "complete"):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        configure(spark)
        out = streams.drain(make(streams.events_stream(spark, sf_dir)), mode)
        casts = {"window_start": "timestamp_ntz", "day": "timestamp_ntz", "total": "double", "n": "bigint"}
        return out.select(*[F.col(c).cast(casts[c]).alias(c) if c in casts else F.col(c) for c in out.columns])

    return run


def stream_join(spark, sf_dir):
    configure(spark)
    return streams.drain(streams.clicks_then_purchases(streams.events_stream(spark, sf_dir), streams.events_stream(spark, sf_dir)))


def stream_static_join(spark, sf_dir):
    configure(spark)
    c = given(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    return streams.drain(streams.enriched(streams.events_stream(spark, sf_dir), c)).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("n"))


def stream_delta_group(spark, sf_dir):
    configure(spark)
    folder = scratch(spark, "streams")
    d = streams.delta_group(spark, streams.events_stream(spark, sf_dir), folder)
    return d.groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), _dec(F.sum(F.col("value").cast("decimal(18,4)"))).alias("total"))


def stream_stateful(spark, sf_dir):
    configure(spark)
    return streams.drain(streams.running_totals(streams.events_stream(spark, sf_dir)), "update", ["user_id"])


def stream_many_batches(spark, sf_dir):
    """State over many micro-batches: the events in ten files, one a batch."""
    configure(spark)
    folder = f"{store(spark, sf_dir).root}/events_files"
    st = store(spark, sf_dir)
    with _LOCK:
        if not st.files.exists(f"{folder}/_SUCCESS"):
            given(spark, sf_dir, "events").repartitionByRange(10, "ts").write.mode("overwrite").parquet(folder)
    events = streams.events_stream(spark, folder, 1, "*.parquet")
    return streams.drain(streams.running_totals(events), "update", ["user_id"])


# ---- python functions --------------------------------------------------------------------------


def udf_scalar(spark, sf_dir):
    l = _l(spark, sf_dir).select("l_returnflag", udfs.discounted("l_extendedprice", "l_discount").alias("v"))
    return l.groupBy(F.col("l_returnflag").alias("key")).agg(_dec(F.sum(F.col("v").cast("decimal(18,4)"))).alias("value"))


def udaf_weighted(spark, sf_dir):
    l = _l(spark, sf_dir)
    return l.groupBy(F.col("l_returnflag").alias("key")).agg(udfs.weighted_mean("l_discount", "l_quantity").alias("value"))


def udtf_blocks(spark, sf_dir):
    path = block_path(spark, sf_dir, "orders")
    b = blocks.column(spark, path, "o_orderpriority").select("start_pos", "payload")
    return udfs.BlockRows(b.asTable()).select(F.col("pos").alias("key"), "value")
