"""The experiment workloads on the given tables: reports, rules, and deterministic corruptions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.rules import CodeRule, check, fd
from .plans.plan import Aggregate, Join, Project, Scan, Select, UnionAll, distinct
from .sources.tables import load_tables, prepared

Q10_CAP, Q3_CAP, HOUR_CAP, DAY_CAP = 200_000.0, 300_000.0, 80.0, 1_200_000.0

Q10 = Aggregate(
    Project(
        Select(
            Join(Join(Join(Scan("customer"), Scan("orders"), "c_custkey = o_custkey"), Scan("lineitem"), "l_orderkey = o_orderkey"), Scan("nation"), "c_nationkey = n_nationkey"),
            "l_returnflag = 'R' and o_orderdate >= timestamp_ntz'1997-10-01' and o_orderdate < timestamp_ntz'1998-01-01'",
        ),
        {"c_custkey": "c_custkey", "c_name": "c_name", "c_acctbal": "c_acctbal", "c_phone": "c_phone", "n_name": "n_name", "volume": "l_extendedprice * (1 - l_discount)"},
    ),
    ("c_custkey", "c_name", "c_acctbal", "c_phone", "n_name"),
    {"revenue": ("sum", "volume", 6)},
)
Q3 = Aggregate(
    Project(
        Select(
            Join(Join(Scan("customer"), Scan("orders"), "c_custkey = o_custkey"), Scan("lineitem"), "l_orderkey = o_orderkey"),
            "c_mktsegment = 'BUILDING' and o_orderdate < timestamp_ntz'1998-03-15' and l_shipdate > timestamp_ntz'1998-03-15'",
        ),
        {"l_orderkey": "l_orderkey", "o_orderdate": "date_format(o_orderdate, 'yyyy-MM-dd')", "o_shippriority": "o_shippriority", "volume": "l_extendedprice * (1 - l_discount)"},
    ),
    ("l_orderkey", "o_orderdate", "o_shippriority"),
    {"revenue": ("sum", "volume", 6)},
)
HOURLY = Aggregate(
    Project(Scan("events"), {"hour": "date_format(ts, 'yyyy-MM-dd HH')", "value": "value", "user_id": "user_id", "event_id": "event_id"}),
    ("hour",),
    {"mean_value": ("avg", "value", 6), "n": ("count", "event_id"), "top": ("max", "value"), "low": ("min", "value"), "users": ("count_distinct", "user_id")},
)
DAILY = Aggregate(
    Project(Select(Join(Scan("orders"), Scan("customer"), "o_custkey = c_custkey"), "o_orderstatus = 'F'"), {"day": "date_format(o_orderdate, 'yyyy-MM-dd')", "o_totalprice": "o_totalprice"}),
    ("day",),
    {"total": ("sum", "o_totalprice", 6)},
)
LINES = Project(Scan("lineitem"), {"l_orderkey": "l_orderkey", "l_linenumber": "l_linenumber", "l_partkey": "l_partkey", "l_suppkey": "l_suppkey", "l_discount": "l_discount", "l_quantity": "l_quantity"})
#: An aggregate over an aggregate: total of the daily totals by month.
MONTHLY = Aggregate(
    Project(Aggregate(DAILY.child, DAILY.keys, DAILY.aggs, "daily"), {"month": "substring(day, 1, 7)", "total": "total"}),
    ("month",),
    {"total": ("sum", "total", 6), "days": ("count", "total")},
)


def _site(k: int):
    day = "date_format(date_add(date'1950-01-01', cast(c_custkey * 17 % 15000 as int)), 'yyyy-MM-dd')"
    born = f"if(c_custkey % 50 = 0, '1900-01-01', {day})" if k in (3, 5) else day
    return Project(Scan(f"site{k}"), {"name": "c_name", "birthdate": born, "site": f"'site{k}'"})


SITES = UnionAll(tuple(_site(k) for k in range(1, 7)))
_PRICE = "case when l_linenumber % 3 + 1 = 1 and l_orderkey % 7 = 0 then p_retailprice * 1.5 when l_linenumber % 3 + 1 = 3 and l_orderkey % 5 = 0 then p_retailprice * 0.5 else p_retailprice end"
#: Master quotes by item and day, and what three extractors read; the section and desk of a page are known for these only.
QUOTES = UnionAll((
    Project(Scan("quotes_master"), {"item": "item", "day": "day", "price": "price", "src": "'master'", "extractor": "0", "section": "'none'", "desk": "'none'"}),
    Project(Scan("quotes_extracted"), {"item": "item", "day": "day", "price": "price", "src": "'extracted'", "extractor": "extractor", "section": "section", "desk": "desk"}),
))
#: Pairs of orders of one customer in one month: the table is joined with itself.
_ONE_ORDER = lambda side: Project(Scan("orders"), {f"{side}_key": "o_orderkey", f"{side}_cust": "o_custkey", f"{side}_month": "date_format(o_orderdate, 'yyyy-MM')"})
REPEATS = Aggregate(Join(_ONE_ORDER("a"), _ONE_ORDER("b"), "a_cust = b_cust and a_month = b_month and a_key < b_key"), ("a_cust",), {"pairs": ("count", "a_key"), "latest": ("max", "b_key")})
#: Which customers ordered in which status: rows of several derivations.
STATUSES = distinct(Join(Scan("orders"), Scan("customer"), "o_custkey = c_custkey"), ("c_custkey", "o_orderstatus"))


def tables(spark: SparkSession, sf_dir: str, *names: str, households: bool = False) -> dict[str, DataFrame]:
    return prepared(load_tables(spark, sf_dir, *names), households)


def q10_tables(spark, sf_dir, households: bool = False) -> dict[str, DataFrame]:
    return tables(spark, sf_dir, "customer", "orders", "lineitem", "nation", households=households)


def household_tables(spark, sf_dir) -> dict[str, DataFrame]:
    """Customers named by household; some members' phones are changed."""
    t = q10_tables(spark, sf_dir, True)
    wrong = F.concat(F.lit("99-"), F.col("c_custkey").cast("string"))
    t["customer"] = t["customer"].withColumn("c_phone", F.when(F.col("c_custkey") % 23 == 5, wrong).otherwise(F.col("c_phone")))
    return t


def q3_tables(spark, sf_dir) -> dict[str, DataFrame]:
    t = tables(spark, sf_dir, "customer", "orders", "lineitem")
    t["orders"] = t["orders"].withColumn("o_shippriority", F.when(F.col("o_orderkey") % 101 == 7, 1).otherwise(F.col("o_shippriority")))
    return t


def site_tables(spark, sf_dir) -> dict[str, DataFrame]:
    c = tables(spark, sf_dir, "customer")["customer"]
    return {f"site{k}": c for k in range(1, 7)}


def price_gaps(g: pd.DataFrame) -> pd.DataFrame:
    """Extracted prices more than a tenth off the master's of their item and day; the cells of both sides."""
    master = g.loc[g["src"] == "master", ["item", "day", "price", "tid"]]
    both = g.loc[g["src"] == "extracted", ["item", "day", "price", "tid"]].merge(master, on=["item", "day"], suffixes=("", "_m"))
    off = both[(both["price"] - both["price_m"]).abs() > 0.1 * both["price_m"] + 1e-9]
    sides = [pd.DataFrame({"vid": off["tid"], "tid": off[c], "att": "price"}) for c in ("tid", "tid_m")]
    return pd.concat(sides, ignore_index=True)


def not_master(g: pd.DataFrame) -> pd.DataFrame:
    gaps = price_gaps(g)
    return gaps.loc[gaps["tid"] == gaps["vid"], ["tid", "att"]]


CAMPAIGN = Aggregate(
    Project(Select(Scan("campaign"), "o_orderstatus = 'F'"), {"day": "date_format(o_orderdate, 'yyyy-MM-dd')", "o_totalprice": "o_totalprice"}),
    ("day",),
    {"total": ("sum", "o_totalprice", 6)},
)
#: Five classifiers over the sensors x1 to x9.
CLASSIFIERS = {"o1": "x1 + x2 > 0", "o2": "x2 - x3 > 0", "o3": "x4 + x5 + x6 > 0", "o4": "x7 - x8 > 0", "o5": "x1 - x9 > 0"}
CLASSIFIED = Project(Scan("sensors9"), {"vec_id": "vec_id", **CLASSIFIERS, **{f"t{k}": f"t{k}" for k in range(1, 6)}})
SENSOR_ATTRIBUTES = ["label", "phone", "place", *(f"s{k}" for k in range(1, 10))]
PLAYER_ATTRIBUTES = ["birthdate", "team", "country", "position"]
PLAYER_REPORT = UnionAll(tuple(Project(Scan(f"site{k}"), {"name": "name", "birthdate": "birthdate", "site": f"'site{k}'"}) for k in range(1, 7)))


def campaign(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their customers as one wide source."""
    t = tables(spark, sf_dir, "orders", "customer")
    return t["orders"].join(t["customer"].drop("tid"), F.col("o_custkey") == F.col("c_custkey"))


def sensors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nine dimensions as sensors, with the label, phone and place of an observation; s1 to s9 are the readings
    rounded. On one phone x1 is stuck while the label is under 7; t1 to t5 are the outputs before that."""
    s = load_tables(spark, sf_dir, "embeddings")["embeddings"]
    s = s.select("tid", "vec_id", "label", (F.col("vec_id") % 5).alias("phone"), (F.floor(F.col("vec_id") / 5) % 4).alias("place"), *(F.get("embedding", F.lit(k - 1)).cast("double").alias(f"x{k}") for k in range(1, 10)))
    s = s.select("*", *(F.expr(e).alias(f"t{o[1:]}") for o, e in CLASSIFIERS.items()))
    s = s.withColumn("x1", F.when(F.expr("label < 7 and phone = 2"), 9.0).otherwise(F.col("x1")))
    return s.select("*", *(F.round(f"x{k}", 1).alias(f"s{k}") for k in range(1, 10)))


def quote_tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Master quotes by part and day, and extracted ones by order line, with what is known of the page they stood on."""
    t = load_tables(spark, sf_dir, "lineitem", "part")
    day = F.date_format("l_shipdate", "yyyy-MM-dd").alias("day")
    read = t["lineitem"].join(t["part"].drop("tid"), F.col("l_partkey") == F.col("p_partkey"))
    master = read.select(F.col("l_partkey").alias("item"), day, F.col("p_retailprice").alias("price")).distinct()
    return {
        "quotes_master": master.select(F.concat_ws("|", "item", "day").alias("tid"), "item", "day", "price", F.dayofweek("day").alias("weekday")),
        "quotes_extracted": read.select("tid", F.col("l_partkey").alias("item"), day, F.expr(_PRICE).alias("price"), F.expr("l_linenumber % 3 + 1").alias("extractor"), F.col("l_returnflag").alias("section"), F.col("l_linestatus").alias("desk")).withColumn("weekday", F.dayofweek("day")),
    }


def player_tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Six sites with a name, birthdate, team, country and position each. Sites 3 and 5 have a placeholder for some;
    each site is some days off for a few, and for others three sites stand against three."""

    def one(k: int, c: DataFrame) -> DataFrame:
        off = f"case when c_custkey % 17 = {k} then {k} when c_custkey % 13 = 0 and {k} <= 3 then 1 else 0 end"
        day = f"date_format(date_add(date'1950-01-01', cast(c_custkey * 17 % 15000 as int) + {off}), 'yyyy-MM-dd')"
        born = f"if(c_custkey % 50 = 0, '1900-01-01', {day})" if k in (3, 5) else day
        return c.select("tid", F.col("c_name").alias("name"), F.expr(born).alias("birthdate"), F.col("c_mktsegment").alias("team"), F.col("c_nationkey").alias("country"), (F.col("c_custkey") % 4).alias("position"))

    return {f"site{k}": one(k, c) for k, (_, c) in enumerate(sorted(site_tables(spark, sf_dir).items()), 1)}


def wrong_outputs(g: pd.DataFrame) -> pd.DataFrame:
    """Cells of classifier outputs that differ from the truth, a violation each."""
    found = [(f"{t}.o{k}", t, f"o{k}") for k in range(1, 6) for t in g["tid"][g[f"o{k}"].ne(g[f"t{k}"])]]
    return pd.DataFrame(found, columns=["vid", "tid", "att"])


def wrong_output_cells(g: pd.DataFrame) -> pd.DataFrame:
    return wrong_outputs(g)[["tid", "att"]]


Q10_RULE = check("cap", "revenue", "<=", Q10_CAP)
PHONE_RULE = fd("phone", "c_name", "c_phone")
Q3_RULE = check("cap", "revenue", "<=", Q3_CAP)
PRIORITY_RULE = fd("priority", "o_orderdate", "o_shippriority")
HOUR_RULE = check("hot", "mean_value", "<=", HOUR_CAP)
DAY_RULE = check("spent", "total", "<=", DAY_CAP)
BIRTH_RULE = fd("born", "name", "birthdate")
PRICE_RULE = CodeRule("price", price_gaps, ["item", "day"], not_master, keyed=True)
TRUTH_RULE = CodeRule("truth", wrong_outputs, [], wrong_output_cells, row_local=True)
MONTH_RULE = check("month", "total", "<=", 16_000_000.0)
REPEAT_RULE = check("repeats", "pairs", "<=", 2)
LINE_ATTRIBUTES = ["l_returnflag", "l_linestatus", "l_linenumber", "l_tax", "l_shipmode", "l_shipinstruct"]
W1_GROUND = ["l_shipmode = 'AIR' and l_shipinstruct = 'NONE'", "l_shipmode = 'RAIL' and l_shipinstruct = 'DELIVER'"]
