"""The warehouse tables: keys, types and derived inputs."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class TableSpec:
    """Columns that identify a row, and columns that refer to another table's key."""

    name: str
    pk: tuple[str, ...]
    fks: dict[tuple[str, ...], str] = field(default_factory=dict)


SPECS = {
    s.name: s
    for s in (
        TableSpec("region", ("r_regionkey",)),
        TableSpec("nation", ("n_nationkey",), {("n_regionkey",): "region"}),
        TableSpec("customer", ("c_custkey",), {("c_nationkey",): "nation"}),
        TableSpec("supplier", ("s_suppkey",), {("s_nationkey",): "nation"}),
        TableSpec("part", ("p_partkey",)),
        TableSpec("orders", ("o_orderkey",), {("o_custkey",): "customer"}),
        TableSpec("partsupp", ("ps_partkey", "ps_suppkey"), {("ps_partkey",): "part", ("ps_suppkey",): "supplier"}),
        # The fact table has no natural key: its rows are numbered, see positions.py.
        TableSpec(
            "lineitem", ("l_orderkey", "l_pos"),
            {
                ("l_orderkey",): "orders", ("l_partkey",): "part", ("l_suppkey",): "supplier",
                ("l_partkey", "l_suppkey"): "partsupp",
            },
        ),
        TableSpec("events", ("event_id",), {("user_id",): "customer"}),
    )
}
MONEY = T.DecimalType(12, 2)


def given(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as it was given."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table with all keys as bigint, so that both sides of a join are bucketed alike."""
    if name == "partsupp":
        return partsupp(given(spark, sf_dir, "lineitem"))
    if name == "order_lines":
        return order_lines(given(spark, sf_dir, "lineitem"), given(spark, sf_dir, "orders"))
    df = given(spark, sf_dir, name)
    spec = SPECS.get(name)
    keys = {*spec.pk, *(c for fk in spec.fks for c in fk)} if spec else set()
    return df.select(*[F.col(c).cast("bigint").alias(c) if c in keys else F.col(c) for c in df.columns])


def partsupp(lineitem: DataFrame) -> DataFrame:
    """The pairs of part and supplier that occur, with a fixed quantity and cost."""
    ps = lineitem.select(
        F.col("l_partkey").cast("bigint").alias("ps_partkey"), F.col("l_suppkey").cast("bigint").alias("ps_suppkey")
    ).distinct()
    return ps.select(
        "ps_partkey", "ps_suppkey",
        ((F.col("ps_partkey") * 31 + F.col("ps_suppkey") * 17) % 9999 + 1).cast("int").alias("ps_availqty"),
        ((F.col("ps_partkey") * 7 + F.col("ps_suppkey") * 13) % 1000 + 1).cast(MONEY).alias("ps_supplycost"),
    )


def order_lines(lineitem: DataFrame, orders: DataFrame) -> DataFrame:
    """One table of customer, date, price and discount of every line.

    Spark takes the bytes of a file for those of its rows, and orders that pack well would be replicated, however many.
    """
    return lineitem.hint("merge").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(
        F.col("o_custkey").cast("bigint").alias("cust_id"), F.col("o_orderdate").alias("order_date"),
        money("l_extendedprice").alias("price"), rate("l_discount").alias("discount"),
    )


def money(c: str):
    return F.col(c).cast("decimal(12,2)")


def rate(c: str):
    return F.col(c).cast("decimal(4,2)")


# ---- text --------------------------------------------------------------------------------------


def import_text(spark: SparkSession, path: str, schema: T.StructType, delimiter: str = "|") -> DataFrame:
    """Delimited text as a table; the schema is declared, never inferred."""
    return spark.read.schema(schema).option("sep", delimiter).option("timestampNTZFormat", "yyyy-MM-dd HH:mm:ss").csv(path)


def export_text(df: DataFrame, path: str, delimiter: str = "|") -> None:
    df.write.mode("overwrite").option("sep", delimiter).option("timestampNTZFormat", "yyyy-MM-dd HH:mm:ss").csv(path)


def copy_bytes(spark: SparkSession, source: str, target: str) -> int:
    """Copy the files of a folder byte by byte, without parsing them; returns the bytes copied.

    The driver asks the file systems for it, file by file, as a copy command would.
    """
    from ..session import Files

    files = Files(spark)
    return sum(files.copy(f"{source}/{name}", f"{target}/{name}") for name in files.names(source))
