"""Tables with tuple ids, and the deterministic extra columns that the workloads need."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

KEYS = {
    "region": ["r_regionkey"], "nation": ["n_nationkey"], "customer": ["c_custkey"], "supplier": ["s_suppkey"], "part": ["p_partkey"],
    "orders": ["o_orderkey"], "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate"], "events": ["event_id"],
    "documents": ["doc_id"], "embeddings": ["vec_id"], "pages": ["page_id"], "benchmark": ["item_id"], "labels": ["doc_id"], "conversations": ["conv_id", "turn"],
}
#: Ship modes and instructions of the order benchmark.
SHIP_MODES = ["AIR", "FOB", "MAIL", "RAIL", "REG", "SHIP", "TRUCK"]
SHIP_INSTRUCTIONS = ["COLLECT", "DELIVER", "NONE", "TAKE BACK"]


def tuple_id(df: DataFrame, key: list[str]) -> Column:
    kinds = dict(df.dtypes)
    return F.concat_ws("|", *(F.date_format(c, "yyyy-MM-dd") if kinds[c].startswith("timestamp") else F.col(c).cast("string") for c in key))


def with_tid(df: DataFrame, key: list[str] | None = None) -> DataFrame:
    """Adds ``tid``. Without a key: a hash of the row, and a number among equal rows (the same in every run)."""
    if key:
        return df.withColumn("tid", tuple_id(df, key))
    whole = F.sha2(F.to_json(F.struct(*df.columns)), 256)
    return df.withColumn("_h", whole).withColumn("tid", F.concat_ws("#", "_h", F.row_number().over(Window.partitionBy("_h").orderBy("_h")))).drop("_h")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return with_tid(spark.read.parquet(f"{sf_dir}/{name}.parquet"), KEYS.get(name))


def load_tables(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: load(spark, sf_dir, n) for n in names or KEYS}


def read_any(spark: SparkSession, path: str, kind: str = "parquet", key: list[str] | None = None, **options) -> DataFrame:
    """A source of another kind (csv, json, orc, parquet) with a tuple id."""
    return with_tid(spark.read.format(kind).options(**options).load(path), key)


def _pick(values: list[str], index: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, values)), (index + 1).cast("int"))


def lineitem_ext(df: DataFrame) -> DataFrame:
    df = df.withColumn("l_shipmode", _pick(SHIP_MODES, (F.col("l_partkey") * 7 + F.col("l_suppkey") * 3 + F.col("l_linenumber")) % 7))
    return df.withColumn("l_shipinstruct", _pick(SHIP_INSTRUCTIONS, (F.col("l_partkey") + F.col("l_suppkey")) % 4))


def customer_ext(df: DataFrame, households: bool = False) -> DataFrame:
    h = F.floor(F.col("c_custkey") / 40)
    if households:
        df = df.withColumn("c_name", F.concat(F.lit("Household#"), F.lpad(h.cast("string"), 6, "0")))
    return df.withColumn("c_phone", F.concat((10 + h % 25).cast("string"), F.lit("-"), F.lpad((h % 10000).cast("string"), 4, "0")))


def orders_ext(df: DataFrame) -> DataFrame:
    return df.withColumn("o_shippriority", F.lit(0))


def prepared(tables: dict[str, DataFrame], households: bool = False) -> dict[str, DataFrame]:
    made = {"lineitem": lineitem_ext, "customer": lambda d: customer_ext(d, households), "orders": orders_ext}
    return {n: made.get(n, lambda d: d)(d) for n, d in tables.items()}
