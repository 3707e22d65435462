"""Queries over the given tables, one per method, variant, baseline or measure, and their SQL."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import experiments
from . import workloads as w
from .functions.temporal import asof_join, session_starts
from .operators import baselines, contribution, induce, metrics, mine, separate
from .operators.detect import alternative_fixes, detect, holds, matches, on_report
from .operators.explain import explain, scores_of
from .operators.lineage import edges, problem_keys, trace
from .operators.removal import removal_scores
from .operators.repair import majority, repair_cells
from .operators.rules import CodeRule, DenialRule, SqlRule, cfd, check
from .operators.state import cut, scratch
from .plans.plan import Project, Scan, Select, compiled, traced_rows
from .sources.tables import load
from .streaming.monitor import event_stream, hourly_mean, sessions, without_replays

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def put(fn):
        QUERIES[name or fn.__name__] = fn
        if sql:
            ORACLES[name or fn.__name__] = sql
        return fn

    return put


LE = """le AS (SELECT *, concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, strftime(l_shipdate, '%Y-%m-%d')) AS tid,
 (['AIR','FOB','MAIL','RAIL','REG','SHIP','TRUCK'])[CAST((l_partkey*7 + l_suppkey*3 + l_linenumber) % 7 + 1 AS INT)] AS l_shipmode,
 (['COLLECT','DELIVER','NONE','TAKE BACK'])[CAST((l_partkey + l_suppkey) % 4 + 1 AS INT)] AS l_shipinstruct,
 CAST(l_extendedprice * (1 - l_discount) AS DECIMAL(38,6)) AS vol FROM lineitem)"""
Q10 = LE + """, q10 AS (SELECT * FROM customer JOIN orders ON o_custkey = c_custkey JOIN le ON l_orderkey = o_orderkey JOIN nation ON c_nationkey = n_nationkey
 WHERE l_returnflag = 'R' AND o_orderdate >= TIMESTAMP '1997-10-01' AND o_orderdate < TIMESTAMP '1998-01-01'),
r10 AS (SELECT c_custkey, n_name, CAST(sum(vol) AS DOUBLE) AS revenue, sum(vol) AS exact, count(*) AS n FROM q10 GROUP BY ALL),
b10 AS (SELECT q10.*, revenue, exact, n FROM q10 JOIN r10 USING (c_custkey) WHERE revenue > 200000)"""
S10 = Q10 + """, s10 AS (SELECT c_custkey, tid, CAST(vol AS DOUBLE) / revenue AS cs, CASE WHEN n = 1 OR CAST(exact - vol AS DOUBLE) <= 200000 THEN 1 ELSE 0 END AS rs FROM b10),
c10 AS (SELECT *, cs + rs AS c FROM s10),
k10 AS (SELECT *, row_number() OVER w AS k, coalesce(sum(c) OVER (PARTITION BY c_custkey ORDER BY c DESC, tid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS above FROM c10 WINDOW w AS (PARTITION BY c_custkey ORDER BY c DESC, tid))"""
Q3 = LE + """, o3 AS (SELECT *, CASE WHEN o_orderkey % 101 = 7 THEN 1 ELSE 0 END AS o_shippriority FROM orders),
q3 AS (SELECT *, strftime(o_orderdate, '%Y-%m-%d') AS day FROM customer JOIN o3 ON o_custkey = c_custkey JOIN le ON l_orderkey = o_orderkey
 WHERE c_mktsegment = 'BUILDING' AND o_orderdate < TIMESTAMP '1998-03-15' AND l_shipdate > TIMESTAMP '1998-03-15'),
r3 AS (SELECT l_orderkey, day, o_shippriority, CAST(sum(vol) AS DOUBLE) AS revenue FROM q3 GROUP BY ALL)"""
HOURS = """ev AS (SELECT *, strftime(ts, '%Y-%m-%d %H') AS hour FROM events),
h AS (SELECT hour, CAST(sum(CAST(value AS DECIMAL(38,6))) AS DOUBLE) / count(value) AS mean_value, sum(CAST(value AS DECIMAL(38,6))) AS total, count(*) AS n, count(value) AS nv, max(value) AS top, min(value) AS low, count(DISTINCT user_id) AS users FROM ev GROUP BY hour)"""
HH = """cust AS (SELECT *, 'Household#' || lpad(CAST(c_custkey // 40 AS VARCHAR), 6, '0') AS hname,
 CASE WHEN c_custkey % 23 = 5 THEN '99-' || c_custkey ELSE (10 + (c_custkey // 40) % 25) || '-' || lpad(CAST((c_custkey // 40) % 10000 AS VARCHAR), 4, '0') END AS phone FROM customer),
rep AS (SELECT DISTINCT c_custkey, hname, phone FROM cust JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey
 WHERE l_returnflag = 'R' AND o_orderdate >= TIMESTAMP '1997-10-01' AND o_orderdate < TIMESTAMP '1998-01-01')"""
SITE_SQL = """st AS (SELECT c_name AS name, CASE WHEN s IN (3, 5) AND c_custkey % 50 = 0 THEN '1900-01-01' ELSE strftime(DATE '1950-01-01' + CAST(c_custkey * 17 % 15000 AS INT), '%Y-%m-%d') END AS birthdate, 'site' || s AS site, c_custkey FROM customer, (VALUES (1),(2),(3),(4),(5),(6)) v(s))"""
QUOTE_SQL = """qr AS (SELECT l_partkey AS item, strftime(l_shipdate, '%Y-%m-%d') AS day, p_retailprice AS retail, l_linenumber % 3 + 1 AS extractor, l_returnflag AS section, l_linestatus AS desk, l_orderkey,
 concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, strftime(l_shipdate, '%Y-%m-%d')) AS sid FROM lineitem JOIN part ON l_partkey = p_partkey),
qm AS (SELECT DISTINCT item, day, retail AS price, concat_ws('|', item, day) AS sid FROM qr),
qe AS (SELECT item, day, CASE WHEN extractor = 1 AND l_orderkey % 7 = 0 THEN retail * 1.5 WHEN extractor = 3 AND l_orderkey % 5 = 0 THEN retail * 0.5 ELSE retail END AS price, extractor, section, desk, sid FROM qr),
qt AS (SELECT item, day, price, 'master' AS src, 0 AS extractor, 'none' AS section, 'none' AS desk, '1:' || sid AS tid, sid FROM qm
 UNION ALL SELECT item, day, price, 'extracted', extractor, section, desk, '2:' || sid, sid FROM qe),
qv AS (SELECT e.tid, e.item, e.sid, m.tid AS mtid, m.sid AS msid FROM qt e JOIN qt m ON e.item = m.item AND e.day = m.day AND m.src = 'master' AND e.src = 'extracted' AND abs(e.price - m.price) > 0.1 * m.price + 1e-9)"""


def greedy_sql(prefix: str, relation: str, attrs: list[str], lam: str, tail: str = "SELECT CAST(step AS INTEGER) AS rank, text, bcover, clean, round(cost, 6) AS cost FROM gr JOIN gw USING (text) WHERE step > 0") -> str:
    """Weighted set cover over all conjunctions of the attributes; relation: a query with the attributes as text and ``bad``."""
    cols = ", ".join(attrs)
    group = ", ".join(f"grouping({a}) AS g_{a}" for a in attrs)
    real = " AND ".join(f"(g_{a} = 1 OR {a} IS NOT NULL)" for a in attrs)
    text = "concat_ws(' & ', " + ", ".join(f"CASE WHEN g_{a} = 0 THEN '{a}=' || {a} END" for a in sorted(attrs)) + ")"
    size = f"CAST({len(attrs)} - " + " - ".join(f"g_{a}" for a in attrs) + " AS INT)"
    meets = " AND ".join(f"(c.g_{a} = 1 OR c.{a} = e.{a})" for a in attrs)
    return f"""WITH RECURSIVE {prefix}{', ' if prefix else ''}grel AS ({relation}),
ge AS (SELECT {cols}, count(*) AS n, row_number() OVER (ORDER BY {cols}) AS cid FROM grel WHERE bad GROUP BY {cols}),
gc AS (SELECT *, {text} AS text, {size} AS n_pred FROM (SELECT {cols}, {group}, CAST(sum(n) AS BIGINT) AS bcover FROM ge GROUP BY CUBE ({cols})) WHERE {real} AND {size} > 0),
ga AS (SELECT {text} AS text, covered FROM (SELECT {cols}, {group}, count(*) AS covered FROM grel GROUP BY CUBE ({cols})) WHERE {real}),
gw AS (SELECT text, n_pred, bcover, covered - bcover AS clean, (SELECT sum(n) FROM ge) - bcover + ({lam}) * (covered - bcover) AS weight FROM gc JOIN ga USING (text)),
gp AS (SELECT c.text, e.cid, e.n FROM gc c JOIN ge e ON {meets}),
gr AS (SELECT 0 AS step, CAST([] AS BIGINT[]) AS done, CAST(NULL AS VARCHAR) AS text, CAST(NULL AS DOUBLE) AS cost
 UNION ALL SELECT step + 1, list_concat(done, cids), text, cost FROM (
  SELECT gr.step, gr.done, gw.text, list(gp.cid) AS cids, CAST(round(weight / sum(gp.n), 9) AS DOUBLE) AS cost, row_number() OVER (ORDER BY round(weight / sum(gp.n), 9), bcover DESC, n_pred, gw.text) AS k
  FROM gr JOIN gp ON NOT list_contains(gr.done, gp.cid) JOIN gw ON gw.text = gp.text GROUP BY gr.step, gr.done, gw.text, weight, bcover, n_pred) WHERE k = 1)
{tail}"""


def first_key():
    """The first part of a report row's id."""
    return F.split("tid", r"\|")[0].cast("long")


def vid_key():
    """The first part of the id of a violation's first row."""
    return F.split(F.element_at(F.split("vid", "#"), 2), r"\|")[0].cast("long")


def r6(c):
    return F.round(c, 6)


# reports


@query(f"WITH {Q10} SELECT c_custkey, n_name, round(revenue, 4) AS revenue FROM r10")
def report_q10_like(spark, d):
    return compiled(w.Q10, w.q10_tables(spark, d)).select("c_custkey", "n_name", F.round("revenue", 4).alias("revenue"))


@query(f"WITH {Q3} SELECT l_orderkey, day AS o_orderdate, o_shippriority, round(revenue, 4) AS revenue FROM r3")
def report_q3_like(spark, d):
    return compiled(w.Q3, w.q3_tables(spark, d)).select("l_orderkey", "o_orderdate", "o_shippriority", F.round("revenue", 4).alias("revenue"))


@query(f"WITH {HOURS} SELECT hour, round(mean_value, 6) AS mean_value, n, top, low, users FROM h")
def report_hourly_mean(spark, d):
    return compiled(w.HOURLY, w.tables(spark, d, "events")).select("hour", r6("mean_value").alias("mean_value"), "n", "top", "low", "users")


DAYS = "dy AS (SELECT strftime(o_orderdate, '%Y-%m-%d') AS day, CAST(sum(CAST(o_totalprice AS DECIMAL(38,6))) AS DOUBLE) AS total FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'F' GROUP BY 1)"


@query(f"WITH {DAYS} SELECT day, round(total, 4) AS total FROM dy")
def report_daily_total(spark, d):
    return compiled(w.DAILY, w.tables(spark, d, "orders", "customer")).select("day", F.round("total", 4).alias("total"))


@query(f"WITH {DAYS} SELECT substr(day, 1, 7) AS month, round(CAST(sum(CAST(total AS DECIMAL(38,6))) AS DOUBLE), 4) AS total, count(*) AS days FROM dy GROUP BY 1")
def report_two_levels(spark, d):
    return compiled(w.MONTHLY, w.tables(spark, d, "orders", "customer")).select("month", F.round("total", 4).alias("total"), "days")


@query(f"WITH {SITE_SQL} SELECT name, birthdate, site FROM st")
def report_six_sites(spark, d):
    return compiled(w.SITES, w.site_tables(spark, d)).select("name", "birthdate", "site")


@query(f"WITH {QUOTE_SQL} SELECT item, day, round(price, 4) AS price, src, CAST(extractor AS INT) AS extractor, section FROM qt")
def report_quotes(spark, d):
    return compiled(w.QUOTES, w.quote_tables(spark, d)).select("item", "day", F.round("price", 4).alias("price"), "src", F.col("extractor").cast("int").alias("extractor"), "section")


REPEAT_SQL = """od AS (SELECT o_orderkey AS k, o_custkey AS c, strftime(o_orderdate, '%Y-%m') AS m FROM orders), rp AS (SELECT a.c, a.k AS x, b.k AS y FROM od a JOIN od b ON a.c = b.c AND a.m = b.m AND a.k < b.k)"""


@query(f"WITH {REPEAT_SQL} SELECT c AS a_cust, count(*) AS pairs, max(y) AS latest FROM rp GROUP BY c")
def report_self_join(spark, d):
    return compiled(w.REPEATS, w.tables(spark, d, "orders")).select("a_cust", "pairs", "latest")


@query("SELECT DISTINCT o_custkey AS c_custkey, o_orderstatus FROM orders JOIN customer ON o_custkey = c_custkey")
def report_distinct(spark, d):
    return compiled(w.STATUSES, w.tables(spark, d, "orders", "customer")).select("c_custkey", "o_orderstatus")


# detection


@query(f"WITH {Q10} SELECT c_custkey, round(revenue, 4) AS revenue FROM r10 WHERE revenue > 200000")
def detect_cap_q10(spark, d):
    v = detect(compiled(w.Q10, w.q10_tables(spark, d)), [w.Q10_RULE])
    return v.select(first_key().alias("c_custkey"), F.round("val_num", 4).alias("revenue"))


@query(f"WITH {HH} SELECT a.c_custkey AS a, b.c_custkey AS b FROM rep a JOIN rep b ON a.hname = b.hname AND a.phone <> b.phone AND a.c_custkey < b.c_custkey")
def detect_fd_phone(spark, d):
    v = detect(compiled(w.Q10, w.household_tables(spark, d)), [w.PHONE_RULE]).filter("att = 'c_phone'")
    ids = v.groupBy("vid").agg(F.min(first_key()).alias("a"), F.max(first_key()).alias("b"))
    return ids.select("a", "b")


@query(f"WITH {Q3} SELECT l_orderkey, round(revenue, 4) AS revenue FROM r3 WHERE revenue > 300000")
def detect_cap_q3(spark, d):
    return detect(compiled(w.Q3, w.q3_tables(spark, d)), [w.Q3_RULE]).select(first_key().alias("l_orderkey"), F.round("val_num", 4).alias("revenue"))


@query(f"WITH {Q3} SELECT a.l_orderkey AS a, b.l_orderkey AS b, a.day FROM r3 a JOIN r3 b ON a.day = b.day AND a.o_shippriority <> b.o_shippriority AND a.l_orderkey < b.l_orderkey")
def detect_fd_priority(spark, d):
    v = detect(compiled(w.Q3, w.q3_tables(spark, d)), [w.PRIORITY_RULE]).filter("att = 'o_orderdate'")
    return v.groupBy("vid").agg(F.min(first_key()).alias("a"), F.max(first_key()).alias("b"), F.max("val").alias("day")).select("a", "b", "day")


@query(f"WITH {HOURS} SELECT hour, round(mean_value, 6) AS mean_value FROM h WHERE mean_value > 80")
def detect_cap_hourly(spark, d):
    return detect(compiled(w.HOURLY, w.tables(spark, d, "events")), [w.HOUR_RULE]).select(F.col("tid").alias("hour"), r6("val_num").alias("mean_value"))


@query(f"WITH {DAYS} SELECT day, round(total, 4) AS total FROM dy WHERE total > 1200000")
def detect_cap_daily(spark, d):
    return detect(compiled(w.DAILY, w.tables(spark, d, "orders", "customer")), [w.DAY_RULE]).select(F.col("tid").alias("day"), F.round("val_num", 4).alias("total"))


@query(f"WITH {SITE_SQL} SELECT a.name, least(a.birthdate, b.birthdate) AS low, greatest(a.birthdate, b.birthdate) AS high, count(*) AS pairs FROM st a JOIN st b ON a.name = b.name AND a.birthdate <> b.birthdate AND a.site < b.site GROUP BY ALL")
def detect_fd_birthdate(spark, d):
    v = detect(compiled(w.SITES, w.site_tables(spark, d)), [w.BIRTH_RULE])
    p = v.groupBy("vid").agg(F.max(F.when(F.col("att") == "name", F.col("val"))).alias("name"), F.min(F.when(F.col("att") == "birthdate", F.col("val"))).alias("low"), F.max(F.when(F.col("att") == "birthdate", F.col("val"))).alias("high"))
    return p.groupBy("name", "low", "high").agg(F.count(F.lit(1)).alias("pairs"))


@query(f"WITH {SITE_SQL} SELECT count(*) AS pairs FROM st a JOIN st b ON a.name = b.name AND a.birthdate <> b.birthdate AND a.site < b.site WHERE a.site IN ('site1', 'site3') AND b.site IN ('site1', 'site3')")
def detect_cfd(spark, d):
    v = detect(compiled(w.SITES, w.site_tables(spark, d)), [cfd("two", "name", "birthdate", "site in ('site1', 'site3')")])
    return v.agg(F.countDistinct("vid").alias("pairs"))


@query("SELECT count(*) AS singles FROM customer WHERE c_mktsegment = 'BUILDING' AND c_nationkey <> 7")
def detect_cfd_constant(spark, d):
    c = load(spark, d, "customer")
    return detect(c, [cfd("seven", "c_mktsegment", "c_nationkey", "c_mktsegment = 'BUILDING'", 7)]).agg(F.countDistinct("vid").alias("singles"))


INEQ = DenialRule("order", [("t1.s_acctbal", "<", "t2.s_acctbal"), ("t1.s_nationkey", ">", "t2.s_nationkey")], 2)


@query("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_acctbal < b.s_acctbal AND a.s_nationkey > b.s_nationkey AND a.s_suppkey <> b.s_suppkey")
def detect_ineq_pairs(spark, d):
    """A row of matches is a pair, each once; the violations' cells are not formed."""
    return matches(load(spark, d, "supplier"), INEQ).select(F.col("t1.s_suppkey").alias("a"), F.col("t2.s_suppkey").alias("b"))


THREE = DenialRule("turns", [("t1.conv_id", "=", "t2.conv_id"), ("t2.conv_id", "=", "t3.conv_id"), ("t1.role", "=", "t2.role"), ("t2.role", "=", "t3.role"), ("t1.turn", "<", "t2.turn"), ("t2.turn", "<", "t3.turn")], 3)


@query("SELECT a.conv_id, a.turn AS x, b.turn AS y, c.turn AS z FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.role = b.role AND a.turn < b.turn JOIN conversations c ON b.conv_id = c.conv_id AND b.role = c.role AND b.turn < c.turn")
def detect_three_way(spark, d):
    v = detect(load(spark, d, "conversations"), [THREE]).select("vid").distinct()
    p = F.split("vid", "#")
    at = lambda i, j: F.split(p[i], r"\|")[j].cast("long")
    return v.select(at(1, 0).alias("conv_id"), at(1, 1).alias("x"), at(2, 1).alias("y"), at(3, 1).alias("z"))


@query("SELECT c_custkey FROM customer WHERE c_acctbal < 0")
def detect_sql_rule(spark, d):
    rule = SqlRule("owing", "select tid as vid, tid, 'c_acctbal' as att from {report} where c_acctbal < 0")
    return detect(load(spark, d, "customer"), [rule]).select(F.col("tid").cast("long").alias("c_custkey"))


@query("SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_discount > 0.09 AND l_quantity >= 45")
def detect_pushed(spark, d):
    """A rule of the report, checked on its source: no other column of it is computed."""
    node = Select(Project(Scan("lineitem"), {"discount": "l_discount", "many": "l_quantity", "vol": "l_extendedprice * (1 - l_discount)"}), "many >= 45")
    p = F.split("tid", r"\|")
    return on_report(node, w.tables(spark, d, "lineitem"), [check("discount", "discount", "<=", 0.09)]).select(p[0].cast("long").alias("l_orderkey"), p[1].cast("int").alias("l_linenumber"), p[2].cast("long").alias("l_partkey"))


@query("SELECT c_custkey FROM customer WHERE c_acctbal < 0")
def detect_code_rule_by_row(spark, d):
    rule = CodeRule("owing", lambda g: g.loc[g["c_acctbal"] < 0, ["tid"]].assign(vid=lambda x: x["tid"], att="c_acctbal")[["vid", "tid", "att"]], row_local=True)
    return detect(load(spark, d, "customer"), [rule]).select(F.col("tid").cast("long").alias("c_custkey"))


TWICE = DenialRule("twice", [("t1.o_custkey", "=", "t2.o_custkey"), ("t1.o_orderdate", "=", "t2.o_orderdate"), ("t1.o_totalprice", ">", "t2.o_totalprice")], 2)


@query("SELECT a.o_orderkey AS a, b.o_orderkey AS b, unnest(['t1.o_custkey != t2.o_custkey', 't1.o_orderdate != t2.o_orderdate', 't1.o_totalprice <= t2.o_totalprice']) AS fix FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderdate = b.o_orderdate AND a.o_totalprice > b.o_totalprice")
def inverse_fixes(spark, d):
    """The alternative repairs of each violation: two orders of a customer on one day that differ in price."""
    p = F.split("vid", "#")
    return alternative_fixes(load(spark, d, "orders"), TWICE).select(p[1].cast("long").alias("a"), p[2].cast("long").alias("b"), "fix")


@query(f"WITH {QUOTE_SQL} SELECT tid, item FROM qv")
def detect_code_rule(spark, d):
    report = compiled(w.QUOTES, w.quote_tables(spark, d))
    v = detect(report, [w.PRICE_RULE])
    return v.join(report.filter("src = 'extracted'").select("tid", "item"), "tid").select("tid", "item").distinct()


@query(f"WITH {Q10} SELECT 'cap' AS rule, (SELECT count(*) FROM r10 WHERE revenue > 200000) = 0 AS holds UNION ALL SELECT 'positive', (SELECT count(*) FROM r10 WHERE revenue <= 0) = 0")
def rule_holds(spark, d):
    report = compiled(w.Q10, w.q10_tables(spark, d))
    rules = [w.Q10_RULE, check("positive", "revenue", ">", 0.0)]
    return spark.createDataFrame([(r.name, holds(report, r)) for r in rules], "rule string, holds boolean")


# repair


@query(f"WITH {HH}, n AS (SELECT hname, phone, count(*) AS n FROM rep GROUP BY ALL), b AS (SELECT hname, phone AS best, row_number() OVER (PARTITION BY hname ORDER BY n DESC, phone) AS k FROM n) SELECT c_custkey, phone AS val FROM rep JOIN b USING (hname) WHERE k = 1 AND phone <> best")
def repair_majority(spark, d):
    return majority(compiled(w.Q10, w.household_tables(spark, d)), w.PHONE_RULE).select(first_key().alias("c_custkey"), "val")


@query(f"WITH {QUOTE_SQL} SELECT tid FROM qv")
def repair_master(spark, d):
    report = compiled(w.QUOTES, w.quote_tables(spark, d))
    return repair_cells(detect(report, [w.PRICE_RULE]), "master", report, trusted=F.col("src") == "master").select("tid").distinct()


@query(f"WITH {QUOTE_SQL} SELECT tid FROM qv")
def repair_user(spark, d):
    report = compiled(w.QUOTES, w.quote_tables(spark, d))
    return repair_cells(detect(report, [w.PRICE_RULE]), "user", report, w.PRICE_RULE).select("tid").distinct()


def _star(order: str) -> str:
    """Members of households picked one by one: the one with most conflicts left, until none is left."""
    return f"""WITH RECURSIVE {HH}, pairs AS (SELECT a.c_custkey AS a, b.c_custkey AS b FROM rep a JOIN rep b ON a.hname = b.hname AND a.phone <> b.phone AND a.c_custkey <> b.c_custkey),
 deg AS (SELECT a, count(*) AS whole FROM pairs GROUP BY a),
 g AS (SELECT CAST([] AS BIGINT[]) AS done, CAST(NULL AS BIGINT) AS who UNION ALL SELECT list_append(done, a), a FROM (
  SELECT g.done, p.a, row_number() OVER (ORDER BY {order}) AS k FROM g JOIN pairs p ON NOT list_contains(g.done, p.a) AND NOT list_contains(g.done, p.b) JOIN deg ON deg.a = p.a GROUP BY g.done, p.a, whole) WHERE k = 1)"""


@query(_star("count(*) DESC, p.a || '|'") + " SELECT who AS c_custkey, 'c_phone' AS att FROM g WHERE who IS NOT NULL")
def repair_hitting_set(spark, d):
    v = detect(compiled(w.Q10, w.household_tables(spark, d)), [w.PHONE_RULE]).filter("att = 'c_phone'")
    return repair_cells(v, "hitting_set").select(first_key().alias("c_custkey"), "att").distinct()


# lineage


def _bad_q10(spark, d):
    t = w.q10_tables(spark, d)
    return t, problem_keys(detect(compiled(w.Q10, t), [w.Q10_RULE]))


@query(f"WITH {Q10} SELECT DISTINCT 'lineitem' AS source, tid FROM b10 UNION SELECT 'orders', CAST(o_orderkey AS VARCHAR) FROM b10 UNION SELECT 'customer', CAST(c_custkey AS VARCHAR) FROM b10 UNION SELECT 'nation', CAST(n_nationkey AS VARCHAR) FROM b10")
def lineage_q10(spark, d):
    t, keys = _bad_q10(spark, d)
    return _named(trace(w.Q10, t, keys))


def _named(found: dict[str, DataFrame]) -> DataFrame:
    out = None
    for source, ids in found.items():
        part = ids.select(F.lit(source).alias("source"), "tid")
        out = part if out is None else out.unionByName(part)
    return out


@query(f"WITH {Q3}, b AS (SELECT q3.* FROM q3 JOIN r3 USING (l_orderkey) WHERE revenue > 300000) SELECT DISTINCT 'lineitem' AS source, tid FROM b UNION SELECT 'orders', CAST(o_orderkey AS VARCHAR) FROM b UNION SELECT 'customer', CAST(c_custkey AS VARCHAR) FROM b")
def lineage_q3(spark, d):
    t = w.q3_tables(spark, d)
    return _named(trace(w.Q3, t, problem_keys(detect(compiled(w.Q3, t), [w.Q3_RULE]))))


@query("SELECT 'orders' AS child_rel, strftime(o_orderdate, '%Y-%m-%d') AS parent_tid, CAST(o_orderkey AS VARCHAR) AS child_tid FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'F' UNION SELECT 'customer', strftime(o_orderdate, '%Y-%m-%d'), CAST(c_custkey AS VARCHAR) FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'F'")
def lineage_edges(spark, d):
    """Edges of one level: selection, projection and join below an aggregate."""
    return edges(w.DAILY, w.tables(spark, d, "orders", "customer")).select("child_rel", "parent_tid", "child_tid")


@query(f"WITH {REPEAT_SQL} SELECT x AS o_orderkey FROM rp UNION SELECT y FROM rp")
def lineage_self_join(spark, d):
    return trace(w.REPEATS, w.tables(spark, d, "orders"))["orders"].select(F.col("tid").cast("long").alias("o_orderkey"))


@query("SELECT 'site' || s AS source, CAST(c_custkey AS VARCHAR) AS tid FROM customer, (VALUES (1),(2),(3),(4),(5),(6)) v(s)")
def lineage_union(spark, d):
    return _named(trace(w.SITES, w.site_tables(spark, d)))


@query("SELECT DISTINCT CAST(o_orderkey AS VARCHAR) AS tid FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'F'")
def lineage_two_levels(spark, d):
    return trace(w.MONTHLY, w.tables(spark, d, "orders", "customer"))["orders"]


# contribution


def _cells(spark, d, rule=w.Q10_RULE, mode="share"):
    t = w.q10_tables(spark, d)
    return contribution.contribution_scores(w.Q10, t, detect(compiled(w.Q10, t), [rule]), mode=mode)


def _hours(spark, d, rule, mode="share"):
    t = w.tables(spark, d, "events")
    s = contribution.contribution_scores(w.HOURLY, t, detect(compiled(w.HOURLY, t), [rule]), mode=mode)
    return s.select(F.element_at(F.split("vid", "#"), 2).alias("hour"), F.col("tid").cast("long").alias("event_id"), "att", r6("cs").alias("cs"))


@query(f"WITH {Q10} SELECT c_custkey, tid, unnest(['l_extendedprice', 'l_discount']) AS att, round(CAST(vol AS DOUBLE) / revenue / 2, 6) AS cs FROM b10")
def contrib_sum_le(spark, d):
    return _cells(spark, d).select(vid_key().alias("c_custkey"), "tid", "att", r6("cs").alias("cs"))


@query(f"WITH {Q10} SELECT c_custkey, tid, unnest(['l_extendedprice', 'l_discount']) AS att, round((1 - CAST(vol AS DOUBLE) / revenue) / 2, 6) AS cs FROM q10 JOIN r10 USING (c_custkey) WHERE revenue < 20000")
def contrib_sum_ge(spark, d):
    return _cells(spark, d, check("floor", "revenue", ">=", 20_000.0)).select(vid_key().alias("c_custkey"), "tid", "att", r6("cs").alias("cs"))


@query(f"WITH {HOURS} SELECT hour, event_id, 'value' AS att, round(value / CAST(total AS DOUBLE), 6) AS cs FROM ev JOIN h USING (hour) WHERE mean_value > 80")
def contrib_avg_le(spark, d):
    return _hours(spark, d, w.HOUR_RULE)


@query(f"WITH {HOURS}, k AS (SELECT hour, count(*) AS k FROM ev WHERE value > 150 GROUP BY 1) SELECT hour, event_id, 'value' AS att, CASE WHEN value > 150 THEN round(1.0::DOUBLE / k, 6) ELSE 0 END AS cs FROM ev JOIN h USING (hour) JOIN k USING (hour) WHERE top > 150")
def contrib_max(spark, d):
    return _hours(spark, d, check("top", "top", "<=", 150.0))


@query(f"WITH {HOURS}, k AS (SELECT hour, count(*) AS k FROM ev WHERE value < 2 GROUP BY 1) SELECT hour, event_id, 'value' AS att, CASE WHEN value < 2 THEN round(1.0::DOUBLE / k, 6) ELSE 0 END AS cs FROM ev JOIN h USING (hour) JOIN k USING (hour) WHERE low < 2")
def contrib_min(spark, d):
    return _hours(spark, d, check("low", "low", ">=", 2.0))


@query(f"WITH {HOURS} SELECT hour, event_id, 'event_id' AS att, round(1.0::DOUBLE / n, 6) AS cs FROM ev JOIN h USING (hour) WHERE n > 20")
def contrib_count(spark, d):
    return _hours(spark, d, check("many", "n", "<=", 20))


@query(f"WITH {Q3}, p AS (SELECT a.l_orderkey AS x, b.l_orderkey AS y FROM r3 a JOIN r3 b ON a.day = b.day AND a.o_shippriority <> b.o_shippriority AND a.l_orderkey <> b.l_orderkey) SELECT x AS o_orderkey, unnest(['o_orderdate', 'o_shippriority']) AS att, CAST(count(*) AS DOUBLE) AS cs FROM p GROUP BY x")
def contrib_uniform(spark, d):
    t = w.q3_tables(spark, d)
    s = contribution.contribution_scores(w.Q3, t, detect(compiled(w.Q3, t), [w.PRIORITY_RULE]))
    return s.groupBy(F.col("tid").cast("long").alias("o_orderkey"), "att").agg(F.sum("cs").alias("cs"))


@query(f"WITH {Q10} SELECT c_custkey, tid, unnest(['l_extendedprice', 'l_discount']) AS att, round(CAST(vol AS DOUBLE) / n / 2, 3) AS cs FROM b10")
def contrib_sensitivity(spark, d):
    return _cells(spark, d, mode="sensitivity").select(vid_key().alias("c_custkey"), "tid", "att", F.round("cs", 3).alias("cs"))


@query(f"WITH {HOURS}, t2 AS (SELECT hour, event_id, value, row_number() OVER (PARTITION BY hour ORDER BY value DESC) AS k, lead(value) OVER (PARTITION BY hour ORDER BY value DESC) AS below FROM ev) SELECT hour, event_id, 'value' AS att, round(CASE WHEN k = 1 THEN value - coalesce(below, 0) ELSE 0 END / nv, 6) AS cs FROM t2 JOIN h USING (hour) WHERE top > 150")
def contrib_sensitivity_max(spark, d):
    return _hours(spark, d, check("top", "top", "<=", 150.0), "sensitivity")


@query(f"WITH {HOURS}, u AS (SELECT hour, user_id, count(*) AS k FROM ev GROUP BY ALL) SELECT hour, event_id, 'user_id' AS att, round(CASE WHEN k = 1 THEN 1.0 ELSE 0.0 END::DOUBLE / n, 6) AS cs FROM ev JOIN h USING (hour) JOIN u USING (hour, user_id) WHERE users > 17")
def contrib_sensitivity_distinct(spark, d):
    return _hours(spark, d, check("crowd", "users", "<=", 17), "sensitivity")


@query(f"WITH {HH}, n AS (SELECT hname, phone, count(*) AS n FROM rep GROUP BY ALL), b AS (SELECT hname, phone AS best, row_number() OVER (PARTITION BY hname ORDER BY n DESC, phone) AS k FROM n), x AS (SELECT c_custkey, hname, phone FROM rep JOIN b USING (hname) WHERE k = 1 AND phone <> best) SELECT x.c_custkey, count(*) AS violations, CAST(count(*) AS DOUBLE) AS cs FROM x JOIN rep r ON r.hname = x.hname AND r.phone <> x.phone GROUP BY ALL")
def contrib_errors_only(spark, d):
    """Scores that start at the cells which a majority repair would change."""
    t = w.household_tables(spark, d)
    report = compiled(w.Q10, t)
    v = detect(report, [w.PHONE_RULE])
    s = contribution.contribution_scores(w.Q10, t, v, repair_cells(v, "majority", report, w.PHONE_RULE)).filter("source = 'customer'")
    return s.groupBy(F.col("tid").cast("long").alias("c_custkey")).agg(F.countDistinct("vid").alias("violations"), F.sum("cs").alias("cs"))


@query(f"WITH {S10} SELECT c_custkey, tid, round(cs, 6) AS cs FROM s10")
def contrib_tuple(spark, d):
    return contribution.tuple_contribution(_cells(spark, d)).select(vid_key().alias("c_custkey"), "tid", r6("cs").alias("cs"))


@query(f"WITH {DAYS}, m AS (SELECT substr(day, 1, 7) AS month, sum(total) AS mt, count(*) AS days FROM dy GROUP BY 1), o AS (SELECT o_orderkey, strftime(o_orderdate, '%Y-%m-%d') AS day, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'F') SELECT month, o_orderkey, round(o_totalprice / mt, 6) AS cs FROM o JOIN m ON substr(day, 1, 7) = month WHERE mt > 16000000")
def contrib_two_levels(spark, d):
    t = w.tables(spark, d, "orders", "customer")
    v = detect(compiled(w.MONTHLY, t), [check("month", "total", "<=", 16_000_000.0)])
    s = contribution.contribution_scores(w.MONTHLY, t, v)
    return s.select(F.element_at(F.split("vid", "#"), 2).alias("month"), F.col("tid").cast("long").alias("o_orderkey"), r6("cs").alias("cs"))


# removal


@query(f"WITH {Q10}, o AS (SELECT c_custkey, o_orderkey, exact, n, sum(vol) AS v, count(*) AS k FROM b10 GROUP BY ALL) SELECT c_custkey, 'lineitem' AS source, tid, CAST(CASE WHEN n = 1 OR CAST(exact - vol AS DOUBLE) <= 200000 THEN 1 ELSE 0 END AS INT) AS rs FROM b10 UNION ALL SELECT c_custkey, 'orders', CAST(o_orderkey AS VARCHAR), CAST(CASE WHEN k = n OR CAST(exact - v AS DOUBLE) <= 200000 THEN 1 ELSE 0 END AS INT) FROM o UNION ALL SELECT DISTINCT c_custkey, 'customer', CAST(c_custkey AS VARCHAR), 1 FROM b10 UNION ALL SELECT DISTINCT c_custkey, 'nation', CAST(n_nationkey AS VARCHAR), 1 FROM b10")
def removal_sum(spark, d):
    return removal_scores(w.Q10, w.q10_tables(spark, d), [w.Q10_RULE]).select(vid_key().alias("c_custkey"), "source", "tid", F.col("rs").cast("int").alias("rs"))


def _hour_removal(spark, d, rule):
    s = removal_scores(w.HOURLY, w.tables(spark, d, "events"), [rule])
    return s.select(F.element_at(F.split("vid", "#"), 2).alias("hour"), F.col("tid").cast("long").alias("event_id"), F.col("rs").cast("int").alias("rs"))


@query(f"WITH {HOURS} SELECT hour, event_id, CAST(CASE WHEN n = 1 OR CAST(total - CAST(value AS DECIMAL(38,6)) AS DOUBLE) / (nv - 1) <= 80 THEN 1 ELSE 0 END AS INT) AS rs FROM ev JOIN h USING (hour) WHERE mean_value > 80")
def removal_avg(spark, d):
    return _hour_removal(spark, d, w.HOUR_RULE)


@query(f"WITH {HOURS} SELECT hour, event_id, CAST(CASE WHEN n - 1 <= 20 THEN 1 ELSE 0 END AS INT) AS rs FROM ev JOIN h USING (hour) WHERE n > 20")
def removal_count(spark, d):
    return _hour_removal(spark, d, check("many", "n", "<=", 20))


@query(f"WITH {HOURS}, k AS (SELECT hour, count(*) AS k FROM ev WHERE value > 150 GROUP BY 1) SELECT hour, event_id, CAST(CASE WHEN n = 1 OR (k = 1 AND value > 150) THEN 1 ELSE 0 END AS INT) AS rs FROM ev JOIN h USING (hour) JOIN k USING (hour) WHERE top > 150")
def removal_max(spark, d):
    return _hour_removal(spark, d, check("top", "top", "<=", 150.0))


@query(f"WITH {HOURS}, u AS (SELECT hour, user_id, count(*) AS k FROM ev GROUP BY ALL) SELECT hour, event_id, CAST(CASE WHEN users - (CASE WHEN k = 1 THEN 1 ELSE 0 END) <= 17 THEN 1 ELSE 0 END AS INT) AS rs FROM ev JOIN h USING (hour) JOIN u USING (hour, user_id) WHERE users > 17")
def removal_distinct(spark, d):
    return _hour_removal(spark, d, check("crowd", "users", "<=", 17))


@query(f"WITH {LE} SELECT tid, CAST(1 AS INT) AS rs FROM le WHERE l_discount > 0.09")
def removal_spj(spark, d):
    return removal_scores(w.LINES, w.tables(spark, d, "lineitem"), [check("discount", "l_discount", "<=", 0.09)]).select("tid", F.col("rs").cast("int").alias("rs"))


@query(f"WITH {QUOTE_SQL} SELECT sid AS v, 'quotes_extracted' AS source, sid AS tid, CAST(1 AS INT) AS rs FROM qv UNION ALL SELECT sid, 'quotes_master', msid, 1 FROM qv")
def removal_code(spark, d):
    s = removal_scores(w.QUOTES, w.quote_tables(spark, d), [w.PRICE_RULE])
    return s.select(F.expr("substring(vid, 9)").alias("v"), "source", "tid", F.col("rs").cast("int").alias("rs"))


HOT_SQL = ORACLES["removal_avg"]


@query(HOT_SQL)
def removal_sql_rule(spark, d):
    """A rule in SQL over an aggregate: judged again without each tuple."""
    return _hour_removal(spark, d, SqlRule("hot", f"select tid as vid, tid, 'mean_value' as att from {{report}} where mean_value > {w.HOUR_CAP}", ("tid",)))


@query(HOT_SQL)
def removal_code_aggregate(spark, d):
    """A rule in code over an aggregate."""
    cap = w.HOUR_CAP
    return _hour_removal(spark, d, CodeRule("hot", lambda g: [(t, t, "mean_value") for t, m in zip(g["tid"], g["mean_value"]) if m > cap], row_local=True))


MONTHS = "od AS (SELECT o_orderkey, c_custkey, strftime(o_orderdate, '%Y-%m') AS month, strftime(o_orderdate, '%Y-%m-%d') AS day, CAST(o_totalprice AS DECIMAL(38,6)) AS price FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'F'), mo AS (SELECT month, sum(price) AS total, count(*) AS n FROM od GROUP BY month HAVING CAST(sum(price) AS DOUBLE) > 16000000)"


@query(f"WITH {MONTHS}, cu AS (SELECT month, c_custkey, sum(price) AS price, count(*) AS n FROM od GROUP BY ALL) SELECT month, 'orders' AS source, CAST(o_orderkey AS VARCHAR) AS tid, CAST(CASE WHEN n = 1 OR CAST(total - price AS DOUBLE) <= 16000000 THEN 1 ELSE 0 END AS INT) AS rs FROM od JOIN mo USING (month) UNION ALL SELECT month, 'customer', CAST(c_custkey AS VARCHAR), CAST(CASE WHEN mo.n = cu.n OR CAST(total - price AS DOUBLE) <= 16000000 THEN 1 ELSE 0 END AS INT) FROM cu JOIN mo USING (month)")
def removal_two_levels(spark, d):
    """Through a total of daily totals, one level at a time."""
    s = removal_scores(w.MONTHLY, w.tables(spark, d, "orders", "customer"), [w.MONTH_RULE])
    return s.select(F.element_at(F.split("vid", "#"), 2).alias("month"), "source", "tid", F.col("rs").cast("int").alias("rs"))


@query(f"WITH {REPEAT_SQL}, n AS (SELECT c, count(*) AS n FROM rp GROUP BY c HAVING count(*) > 2), o AS (SELECT c, x AS k FROM rp UNION ALL SELECT c, y FROM rp), t AS (SELECT c, k, count(*) AS own FROM o GROUP BY ALL) SELECT c AS a_cust, k AS o_orderkey, CAST(CASE WHEN n - own <= 2 THEN 1 ELSE 0 END AS INT) AS rs FROM t JOIN n USING (c)")
def removal_self_join(spark, d):
    """A tuple goes from both sides of a table joined with itself."""
    s = removal_scores(w.REPEATS, w.tables(spark, d, "orders"), [w.REPEAT_RULE])
    return s.select(F.element_at(F.split("vid", "#"), 2).cast("long").alias("a_cust"), F.col("tid").cast("long").alias("o_orderkey"), F.col("rs").cast("int").alias("rs"))


@query("WITH n AS (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL) SELECT o_orderkey, CAST(CASE WHEN n = 1 THEN 1 ELSE 0 END AS INT) AS rs FROM orders JOIN n USING (o_custkey, o_orderstatus) WHERE o_orderstatus = 'P'")
def removal_distinct_rows(spark, d):
    """A row of several derivations goes only with a tuple that all of them use."""
    s = removal_scores(w.STATUSES, w.tables(spark, d, "orders", "customer"), [check("open", "o_orderstatus", "!=", "P")]).filter("source = 'orders'")
    return s.select(F.col("tid").cast("long").alias("o_orderkey"), F.col("rs").cast("int").alias("rs"))


# scores and splitters


def _scores(spark, d):
    return scores_of(w.Q10, w.q10_tables(spark, d), [w.Q10_RULE]).filter("source = 'lineitem'")


@query(f"WITH {S10} SELECT c_custkey, tid, round(cs, 6) AS cs, CAST(rs AS INT) AS rs, round(c, 6) AS c FROM c10")
def combined_scores(spark, d):
    return _scores(spark, d).select(vid_key().alias("c_custkey"), "tid", r6("cs").alias("cs"), "rs", r6("c").alias("c"))


@query(f"WITH {S10} SELECT c_custkey, tid, CAST(k AS INT) AS k, round(sum(k * c - above) OVER (PARTITION BY c_custkey ORDER BY c DESC, tid ROWS UNBOUNDED PRECEDING), 5) AS gain FROM k10")
def separation_gain(spark, d):
    return separate.separation_gain(_scores(spark, d)).select(vid_key().alias("c_custkey"), "tid", "k", F.round("gain", 5).alias("gain"))


@query(f"WITH {S10} SELECT DISTINCT tid FROM k10 WHERE k * c - above > 0 AND c > 0")
def split_local(spark, d):
    return separate.local_split(_scores(spark, d)).select("tid")


@query(f"WITH {S10} SELECT DISTINCT tid FROM (SELECT tid, rank() OVER (PARTITION BY c_custkey ORDER BY c DESC) AS r FROM c10) WHERE r <= 2")
def split_top(spark, d):
    return separate.split_top(_scores(spark, d), 2).select("tid")


@query(f"WITH {S10} SELECT DISTINCT tid FROM c10")
def split_all(spark, d):
    return separate.split_all(_scores(spark, d)).select("tid")


@query(f"WITH {S10} SELECT tid FROM (SELECT tid, c, row_number() OVER (PARTITION BY c_custkey ORDER BY round(c, 9) DESC, tid) AS k FROM c10) WHERE k = 1 AND c > 1.000000001")
def split_global_cap(spark, d):
    return separate.global_split(_scores(spark, d)).select("tid")


@query(_star("count(*) DESC, whole DESC, CAST(p.a AS VARCHAR)") + " SELECT who AS c_custkey FROM g WHERE who IS NOT NULL")
def split_global_fd(spark, d):
    s = scores_of(w.Q10, w.household_tables(spark, d), [w.PHONE_RULE]).filter("source = 'customer'")
    return separate.global_split(s).select(F.col("tid").cast("long").alias("c_custkey"))


@query(f"WITH {S10}, t AS (SELECT c_custkey, max(c) AS c FROM c10 GROUP BY 1), p AS (SELECT DISTINCT tid FROM k10 WHERE k * c - above > 0 AND c > 0) SELECT round((SELECT sum(c) FROM t) - (SELECT count(*) FROM p), 4) AS objective")
def facility_objective(spark, d):
    s = _scores(spark, d)
    return separate.facility_objective(s, separate.local_split(s)).select(F.round("objective", 4).alias("objective"))


@query(f"WITH {S10} SELECT tid, round(sum(c) - 1, 6) AS gain FROM c10 GROUP BY tid")
def marginal_gain_round1(spark, d):
    return separate.marginal_gains(_scores(spark, d)).select("tid", r6("gain").alias("gain"))


@query(f"WITH {S10} SELECT a.c_custkey, a.tid AS a, b.tid AS b, round(abs(a.c - b.c), 6) AS distance FROM c10 a JOIN c10 b ON a.c_custkey = b.c_custkey AND a.tid < b.tid")
def pair_distances(spark, d):
    return separate.pair_distance(cut(_scores(spark, d))).select(vid_key().alias("c_custkey"), "a", "b", r6("distance").alias("distance"))


@query(f"""WITH {S10}, i AS (SELECT c_custkey, tid, CAST(round(c * 1000000) AS BIGINT) AS u, row_number() OVER (PARTITION BY c_custkey ORDER BY tid) - 1 AS i, count(*) OVER (PARTITION BY c_custkey) AS n FROM c10),
m AS (SELECT c_custkey, unnest(range(1, CAST(1 AS BIGINT) << n)) AS m FROM (SELECT DISTINCT c_custkey, n FROM i)),
s AS (SELECT c_custkey, m, u, row_number() OVER (PARTITION BY c_custkey, m ORDER BY u DESC) AS k, count(*) OVER (PARTITION BY c_custkey, m) AS n FROM m JOIN i USING (c_custkey) WHERE (m >> i) & 1 = 1),
g AS (SELECT c_custkey, m, sum(u * (2 * k - n)) AS gain FROM s GROUP BY ALL),
b AS (SELECT c_custkey, m FROM g WHERE gain > 0 QUALIFY row_number() OVER (PARTITION BY c_custkey ORDER BY gain DESC, m) = 1) SELECT c_custkey, tid FROM b JOIN i USING (c_custkey) WHERE (m >> i) & 1 = 1""")
def split_local_exact(spark, d):
    """The best of all sets of the tuples of each violation."""
    return separate.local_split_best(_scores(spark, d)).select(vid_key().alias("c_custkey"), "tid")


@query(f"""WITH {HH}, p AS (SELECT a.c_custkey // 40 AS household, a.c_custkey AS a, b.c_custkey AS b FROM rep a JOIN rep b ON a.hname = b.hname AND a.phone <> b.phone AND a.c_custkey < b.c_custkey),
t AS (SELECT household, c, row_number() OVER (PARTITION BY household ORDER BY c) - 1 AS i, count(*) OVER (PARTITION BY household) AS n FROM (SELECT household, a AS c FROM p UNION SELECT household, b FROM p)),
e AS (SELECT p.household, x.i AS i, y.i AS j FROM p JOIN t x ON x.c = p.a JOIN t y ON y.c = p.b), m AS (SELECT household, unnest(range(0, CAST(1 AS BIGINT) << n)) AS m FROM (SELECT DISTINCT household, n FROM t)),
f AS (SELECT household, m, sum(((m >> i) | (m >> j)) & 1) AS met FROM m JOIN e USING (household) GROUP BY household, m) SELECT household, round(CAST(max(3 * met - 4 * bit_count(m)) AS DOUBLE), 6) AS objective FROM f GROUP BY household""")
def split_global_exact(spark, d):
    """The best objective over all sets of the members of each household, at an opening cost of 4; no violation goes beyond a household."""
    s = scores_of(w.Q10, w.household_tables(spark, d), [w.PHONE_RULE]).filter("source = 'customer'")
    best = separate.global_split_best(s.withColumn("part", F.floor(F.col("tid").cast("long") / 40).cast("string")), 4.0)
    return best.select(F.col("part").cast("long").alias("household"), r6("objective").alias("objective"))


@query(f"WITH {Q10} SELECT c_custkey, CAST(1 AS BIGINT) AS size, count(*) AS sets FROM b10 WHERE exact - vol <= 200000 GROUP BY c_custkey UNION ALL SELECT a.c_custkey, 2, count(*) FROM b10 a JOIN b10 b ON a.c_custkey = b.c_custkey AND a.tid < b.tid WHERE a.exact - a.vol - b.vol <= 200000 GROUP BY a.c_custkey")
def removal_subsets(spark, d):
    """All sets of one or two lines of a customer over the cap whose removal brings the revenue under it; whole millionths."""
    t = w.q10_tables(spark, d)
    over = cut(problem_keys(detect(compiled(w.Q10, t), [w.Q10_RULE])))
    lines = traced_rows(w.Q10, t, over).rows.select("c_custkey", F.col("`tid@lineitem`").alias("tid"), (F.col("volume").cast("decimal(38,6)") * 1_000_000).cast("long").alias("value"))
    return baselines.removal_subsets(lines, "c_custkey", int(w.Q10_CAP) * 1_000_000, 2).select("c_custkey", "size", "sets")


# explanations

ATTRS = ["l_linestatus", "l_shipinstruct", "l_shipmode"]
BAD_LINES = "l_shipmode = 'AIR' and l_quantity >= 48"
PATTERN = """concat_ws(' & ', CASE WHEN grouping(l_linestatus) = 0 THEN 'l_linestatus=' || l_linestatus END, CASE WHEN grouping(l_shipinstruct) = 0 THEN 'l_shipinstruct=' || l_shipinstruct END, CASE WHEN grouping(l_shipmode) = 0 THEN 'l_shipmode=' || l_shipmode END) AS pattern, CAST(3 - grouping(l_linestatus) - grouping(l_shipinstruct) - grouping(l_shipmode) AS INT) AS n_pred"""
CANDS = LE + f""", e AS (SELECT * FROM le WHERE {BAD_LINES}), cand AS (SELECT {PATTERN}, count(DISTINCT tid) AS bcover FROM e GROUP BY CUBE (l_linestatus, l_shipinstruct, l_shipmode) HAVING n_pred > 0),
al AS (SELECT {PATTERN}, count(*) AS covered FROM le GROUP BY CUBE (l_linestatus, l_shipinstruct, l_shipmode)),
wt AS (SELECT cand.*, covered - bcover AS clean, (SELECT count(*) FROM e) - bcover + 0.5 * (covered - bcover) AS weight FROM cand JOIN al USING (pattern))"""


def _lines(spark, d):
    r = w.tables(spark, d, "lineitem")["lineitem"]
    return r, r.filter(BAD_LINES)


@query(f"WITH {CANDS} SELECT pattern, n_pred, bcover FROM cand")
def candidates_cube(spark, d):
    return mine.candidates(_lines(spark, d)[1], ATTRS).select(F.col("text").alias("pattern"), "n_pred", "bcover")


def _weighed(spark, d):
    r, e = _lines(spark, d)
    return mine.weigh(mine.candidates(e, ATTRS), r, e.count(), ATTRS, 0.5)


@query(f"WITH {CANDS} SELECT pattern, bcover, clean, CAST(weight AS DOUBLE) AS weight FROM wt")
def candidate_weights(spark, d):
    return _weighed(spark, d).select(F.col("text").alias("pattern"), "bcover", "clean", F.col("weight").cast("double").alias("weight"))


@query(f"WITH {CANDS} SELECT pattern, bcover, clean FROM wt ORDER BY round(weight / bcover, 9), bcover DESC, n_pred, pattern LIMIT 1")
def explain_greedy_first_pick(spark, d):
    return mine.first_pick(_weighed(spark, d)).select(F.col("text").alias("pattern"), "bcover", "clean")


EXPLAINED = ["rank", "text", "bcover", "clean"]
LINE_RELATION = f"SELECT l_linestatus, l_shipinstruct, l_shipmode, {BAD_LINES} AS bad FROM le"
LINE_RATE = f"(SELECT count(*) FROM le WHERE {BAD_LINES}) / (SELECT count(*) FROM le)::DOUBLE"


def _explained(df):
    return df.select(*EXPLAINED, r6("cost").alias("cost"))


@query(greedy_sql(LE, LINE_RELATION, ATTRS, LINE_RATE))
def explain_greedy(spark, d):
    r, e = _lines(spark, d)
    return _explained(mine.explain_greedy(r, e, ATTRS))


SPREAD_LINES = "l_tax >= 0.08 and l_quantity >= 47"


@query(greedy_sql(LE, f"SELECT l_linestatus, l_shipinstruct, l_shipmode, {SPREAD_LINES} AS bad FROM le", ATTRS, "1.0"))
def explain_equal_weights(spark, d):
    """Errors that no query holds together, clean tuples weighed like errors: a long explanation."""
    r = w.tables(spark, d, "lineitem")["lineitem"]
    return _explained(mine.explain_greedy(r, r.filter(SPREAD_LINES), ATTRS, 1.0))


@query(f"WITH {LE} SELECT round({LINE_RATE}, 9) AS lam FROM (SELECT 1)")
def error_rate(spark, d):
    r, e = _lines(spark, d)
    return spark.createDataFrame([(round(mine.error_rate(e, r), 9),)], "lam double")


@query("SELECT 'l_shipmode=AIR' AS pattern")
def explain_exact_single(spark, d):
    r = w.tables(spark, d, "lineitem")["lineitem"]
    return spark.createDataFrame([(p,) for p in mine.explain_exact(r, r.filter("l_shipmode = 'AIR'"), ATTRS) or []], "pattern string")


@query(f"WITH {LE}, r AS (SELECT l_shipmode AS a, count(*) AS n, count(*) FILTER ({BAD_LINES}) AS b FROM le GROUP BY 1), e AS (SELECT sum(b) AS b FROM r) SELECT 'l_shipmode=' || a AS pattern FROM r, e WHERE r.b > 0")
def explain_optimal(spark, d):
    """The cheapest cover by one attribute: every value that errors hold."""
    r, e = _lines(spark, d)
    return spark.createDataFrame([(p,) for p in mine.explain_optimal(r, e, ["l_shipmode"], 0.5)], "pattern string")


@query()
def explain_source_violations(spark, d):
    return _explained(explain(w.Q10, w.q10_tables(spark, d), [w.Q10_RULE], "source_violations", "global", {"lineitem": w.LINE_ATTRIBUTES})["lineitem"])


@query()
def explain_source_errors(spark, d):
    t = w.household_tables(spark, d)
    return _explained(explain(w.Q10, t, [w.PHONE_RULE], "source_errors", "global", {"customer": ["c_mktsegment", "c_nationkey"]}, repair="majority", repair_rule=w.PHONE_RULE)["customer"])


@query(greedy_sql(MONTHS, "SELECT o_orderpriority, o_orderstatus, month IS NOT NULL AND o_orderkey IN (SELECT o_orderkey FROM od JOIN mo USING (month)) AS bad FROM (SELECT o_orderpriority, o_orderstatus, o_orderkey, '' AS month FROM orders)", ["o_orderpriority", "o_orderstatus"], "1.0"))
def explain_two_levels(spark, d):
    """Over an aggregate of an aggregate, all of the lineage as errors: as many errors as lineage, so the error rate is 1."""
    t = w.tables(spark, d, "orders", "customer")
    return _explained(explain(w.MONTHLY, t, [w.MONTH_RULE], "source_violations", "all", {"orders": ["o_orderpriority", "o_orderstatus"]})["orders"])


def _quote_modes(bad: str) -> str:
    return greedy_sql(f"{QUOTE_SQL}, bd AS ({bad})", "SELECT src, CAST(extractor AS VARCHAR) AS extractor, section, tid IN (SELECT tid FROM bd) AS bad FROM qt", ["src", "extractor", "section"], "(SELECT count(DISTINCT tid) FROM bd) / (SELECT count(*) FROM qt)::DOUBLE")


@query(_quote_modes("SELECT tid FROM qv UNION SELECT mtid FROM qv"))
def explain_target_violations(spark, d):
    return _explained(explain(w.QUOTES, w.quote_tables(spark, d), [w.PRICE_RULE], "target_violations", attrs=["src", "extractor", "section"])["report"])


@query(_quote_modes("SELECT tid FROM qv"))
def explain_target_errors(spark, d):
    return _explained(explain(w.QUOTES, w.quote_tables(spark, d), [w.PRICE_RULE], "target_errors", attrs=["src", "extractor", "section"], repair="master", trusted=F.col("src") == "master")["report"])


# measures


def _pr(hit: str, found: str, true: str) -> str:
    return f"SELECT {hit} AS n_hit, {found} AS n_found, {true} AS n_true, round({hit} / {found}::DOUBLE, 6) AS precision, round({hit} / {true}::DOUBLE, 6) AS recall, round(2.0 * {hit} / ({found} + {true}), 6)::DOUBLE AS f"


@query(f"WITH {LE}, c AS (SELECT count(*) FILTER (l_quantity >= 45 AND l_tax >= 0.07) AS x, count(*) FILTER (l_quantity >= 45) AS y, count(*) FILTER (l_tax >= 0.07) AS z FROM le) {_pr('x', 'y', 'z')} FROM c")
def error_quality(spark, d):
    r = w.tables(spark, d, "lineitem")["lineitem"]
    return metrics.error_quality(r.filter("l_quantity >= 45"), r.filter("l_tax >= 0.07"))


@query(f"WITH {LE}, c AS (SELECT count(*) FILTER (l_shipmode = 'AIR' AND l_shipinstruct = 'NONE') AS x, count(*) FILTER (l_shipmode = 'AIR') AS y, count(*) FILTER ((l_shipmode = 'AIR' AND l_shipinstruct = 'NONE') OR (l_shipmode = 'RAIL' AND l_shipinstruct = 'DELIVER')) AS z FROM le) {_pr('x', 'y', 'z')} FROM c")
def explanation_quality(spark, d):
    r = w.tables(spark, d, "lineitem")["lineitem"]
    return metrics.explanation_quality(r, [metrics.condition({"l_shipmode": "AIR"})], w.W1_GROUND)


@query(f"WITH {CANDS} SELECT round(avg(CASE WHEN pattern LIKE '%AIR%' THEN 1.0 ELSE 0 END), 6)::DOUBLE AS precision, count(*) AS queries FROM wt")
def query_precision(spark, d):
    rows = _weighed(spark, d)
    return metrics.query_precision(rows, [r.text for r in rows.filter("text like '%AIR%'").select("text").collect()])


@query(f"WITH {CANDS} SELECT count(*) AS size, round(sum(weight), 6)::DOUBLE AS weight FROM wt")
def explanation_weight(spark, d):
    return metrics.total_weight(_weighed(spark, d))


@query(f"WITH {CANDS} SELECT (SELECT count(*) FROM e) AS covered, CAST(1 AS BIGINT) AS size, (SELECT count(*) FROM le WHERE l_shipmode = 'AIR') - (SELECT count(*) FROM e) AS clean")
def explanation_profile(spark, d):
    r, e = _lines(spark, d)
    return mine.explanation_profile(r, e, spark.createDataFrame([({"l_shipmode": "AIR"},)], "pattern map<string,string>"), ATTRS)


# induction and baselines


@query(f"WITH {Q10}, g AS (SELECT DISTINCT tid, coalesce((l_shipmode = 'AIR' AND l_shipinstruct = 'NONE') OR (l_shipmode = 'RAIL' AND l_shipinstruct = 'DELIVER'), false) AS in_ground FROM q10), k AS (SELECT *, row_number() OVER (PARTITION BY in_ground ORDER BY md5(tid), tid) AS k FROM g) SELECT tid, in_ground FROM k WHERE k <= 8")
def induce_cap(spark, d):
    t = w.q10_tables(spark, d)
    return induce.choose(t["lineitem"].join(trace(w.Q10, t)["lineitem"], "tid", "left_semi"), w.W1_GROUND, 16, 0.5)


@query("WITH k AS (SELECT c_custkey, row_number() OVER (ORDER BY md5(CAST(c_custkey AS VARCHAR)), CAST(c_custkey AS VARCHAR)) AS k FROM customer WHERE c_mktsegment = 'BUILDING') SELECT c_custkey, CASE WHEN k.k <= 10 THEN '99-' || c_custkey ELSE (10 + (c_custkey // 40) % 25) || '-' || lpad(CAST((c_custkey // 40) % 10000 AS VARCHAR), 4, '0') END AS c_phone FROM customer LEFT JOIN k USING (c_custkey)")
def induce_fd(spark, d):
    c = w.tables(spark, d, "customer", households=True)["customer"]
    dirty, _ = induce.induce(c, c, ["c_mktsegment = 'BUILDING'"], 10, {"c_phone": F.concat(F.lit("99-"), F.col("tid"))})
    return dirty.select("c_custkey", "c_phone")


@query(f"WITH {Q10}, g AS (SELECT DISTINCT tid, coalesce((l_shipmode = 'AIR' AND l_shipinstruct = 'NONE') OR (l_shipmode = 'RAIL' AND l_shipinstruct = 'DELIVER'), false) AS in_ground FROM q10), k AS (SELECT *, row_number() OVER (PARTITION BY in_ground ORDER BY md5(tid), tid) AS k FROM g), c AS (SELECT * FROM k WHERE k <= 8) SELECT count(*) AS errors, avg(CASE WHEN in_ground THEN 1.0 ELSE 0.0 END)::DOUBLE AS explanation_rate, (SELECT count(DISTINCT tid) FROM b10) AS lineage, (SELECT count(*) FROM r10 WHERE revenue > 200000) AS violations, round(count(*) / (SELECT count(DISTINCT tid) FROM b10)::DOUBLE, 6) AS error_rate FROM c")
def induction_stats(spark, d):
    t = w.q10_tables(spark, d)
    chosen = induce.choose(t["lineitem"].join(trace(w.Q10, t)["lineitem"], "tid", "left_semi"), w.W1_GROUND, 16, 0.5)
    v = detect(compiled(w.Q10, t), [w.Q10_RULE])
    return metrics.induction_stats(chosen, trace(w.Q10, t, problem_keys(v))["lineitem"], v)


INFL = HOURS + """, p AS (SELECT CASE WHEN grouping(event_type) = 0 THEN 'event_type=' || event_type ELSE 'user_id=' || user_id END AS pattern, hour, CAST(sum(CAST(value AS DECIMAL(38,6))) AS DOUBLE) AS ps, count(value) AS pn FROM ev GROUP BY GROUPING SETS ((event_type, hour), (user_id, hour))),
f AS (SELECT p.*, mean_value > 80 AS bad, (CASE WHEN nv > pn THEN CAST(total AS DOUBLE) / nv - (CAST(total AS DOUBLE) - ps) / (nv - pn) ELSE CAST(total AS DOUBLE) / nv END) / pn AS inf FROM p JOIN h USING (hour))"""


@query(f"WITH {INFL} SELECT pattern, round(coalesce(sum(inf) FILTER (bad), 0) / greatest(1, (SELECT count(*) FROM h WHERE mean_value > 80)) - coalesce(max(abs(inf)) FILTER (NOT bad), 0), 4) AS influence FROM f GROUP BY pattern")
def influence_baseline(spark, d):
    t = w.tables(spark, d, "events")
    rows = t["events"].withColumn("hour", F.date_format("ts", "yyyy-MM-dd HH"))
    flagged = compiled(w.HOURLY, t).filter(F.col("mean_value") > w.HOUR_CAP).select("hour")
    return baselines.aggregate_influence(rows, "hour", "value", flagged, ["event_type", "user_id"], max_pred=1, scale=6).select(F.col("text").alias("pattern"), F.round("influence", 4).alias("influence"))


def _sensor_sql() -> str:
    made = ", ".join(f"{e} AS t{o[1:]}" for o, e in w.CLASSIFIERS.items())
    wrong = lambda x: " + ".join(f"count(*) FILTER (({e}) <> t{o[1:]} AND ({re.sub(rf'{x}(?![0-9])', '(0.0)', e)}) = t{o[1:]})" for o, e in w.CLASSIFIERS.items())
    cells = ", ".join(f"CAST(embedding[{k}] AS DOUBLE) AS x{k}" for k in range(1, 10))
    rest = ", ".join(f"x{k}" for k in range(2, 10))
    truth = ", ".join(f"t{k}" for k in range(1, 6))
    return f"WITH s AS (SELECT vec_id, label, {cells} FROM embeddings), t AS (SELECT *, {made} FROM s), k AS (SELECT CASE WHEN label < 7 AND vec_id % 5 = 2 THEN 9.0 ELSE x1 END AS x1, {rest}, {truth} FROM t) " + " UNION ALL ".join(f"SELECT 'x{k}' AS input, {wrong(f'x{k}')} AS flips FROM k" for k in range(1, 10))


@query(_sensor_sql())
def classifier_trace(spark, d):
    """Nine sensors, one of them stuck on one phone for some labels; five classifiers are thresholds on sums."""
    return experiments.sensor_trace(spark, d)


# surrounding operators


@query("WITH l AS (SELECT event_id, user_id, ts FROM events WHERE event_type = (SELECT min(event_type) FROM events)), r AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = (SELECT max(event_type) FROM events) GROUP BY ALL) SELECT event_id, value AS last_value FROM l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.ts >= r.ts")
def asof_last_event(spark, d):
    e = load(spark, d, "events")
    lo, hi = e.agg(F.min("event_type"), F.max("event_type")).first()
    left = e.filter(F.col("event_type") == lo).select("event_id", "user_id", "ts")
    return asof_join(left, e.filter(F.col("event_type") == hi).select("user_id", "ts", "value"), "user_id", "ts", ["value"]).select("event_id", "last_value")


@query(f"WITH {QUOTE_SQL}, ms AS (SELECT item, day, price FROM qm WHERE CAST(substr(day, 9, 2) AS INT) % 2 = 0) SELECT qe.sid AS tid, round(qe.price, 4) AS price, round(ms.price, 4) AS last_price FROM qe ASOF LEFT JOIN ms ON qe.item = ms.item AND qe.day >= ms.day")
def asof_master_quote(spark, d):
    """The last master quote at or before an extracted one, where the master has even days only."""
    t = w.quote_tables(spark, d)
    master = t["quotes_master"].filter(F.dayofmonth("day") % 2 == 0).select("item", "day", "price")
    return asof_join(t["quotes_extracted"].select("tid", "item", "day", "price"), master, "item", "day", ["price"]).select("tid", F.round("price", 4).alias("price"), F.round("last_price", 4).alias("last_price"))


@query("SELECT r_name, n_name, count(*) AS errors FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE c_acctbal < 0 GROUP BY ROLLUP (r_name, n_name)")
def region_rollup_errors(spark, d):
    c, n, r = (load(spark, d, x).drop("tid") for x in ("customer", "nation", "region"))
    return c.filter("c_acctbal < 0").join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("errors"))


@query("SELECT c_mktsegment, CAST(c_nationkey AS VARCHAR) AS c_nationkey, count(*) AS errors FROM customer WHERE c_acctbal < 0 GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
def grouping_sets_errors(spark, d):
    c = load(spark, d, "customer")
    return spark.sql("select c_mktsegment, cast(c_nationkey as string) as c_nationkey, count(*) as errors from {c} where c_acctbal < 0 group by grouping sets ((c_mktsegment), (c_nationkey), ())", c=c)


@query("WITH g AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS f FROM events), s AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM g) SELECT user_id, CAST(session AS BIGINT) AS session, count(*) AS n FROM s GROUP BY ALL")
def session_bursts(spark, d):
    return session_starts(load(spark, d, "events"), "user_id", "ts", 1800).groupBy("user_id", F.col("session").cast("long").alias("session")).agg(F.count(F.lit(1)).alias("n"))


@query("WITH x AS (SELECT time_bucket(INTERVAL 15 MINUTE, ts) - INTERVAL 15 MINUTE * i AS start, value FROM events, (VALUES (0), (1), (2), (3)) v(i)) SELECT strftime(start, '%Y-%m-%d %H:%M') AS start, count(value) AS n, round(CAST(sum(CAST(value AS DECIMAL(18,6))) AS DOUBLE), 4) AS total FROM x GROUP BY 1")
def sliding_mean(spark, d):
    e = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return hourly_mean(e, "1 hour", "15 minutes").select(F.date_format("hour", "yyyy-MM-dd HH:mm").alias("start"), "n", F.round(F.col("total").cast("double"), 4).alias("total"))


@query("SELECT json_extract_string(props, '$.k') AS k, count(*) AS n, round(CAST(sum(CAST(value AS DECIMAL(18,6))) AS DOUBLE), 4) AS total FROM events GROUP BY 1")
def props_json_context(spark, d):
    e = load(spark, d, "events")
    return e.groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("value").cast("decimal(18,6)")).cast("double"), 4).alias("total"))


def _event_stream(spark, d) -> DataFrame:
    return event_stream(spark, f"{d}/event[s].parquet", spark.read.parquet(f"{d}/events.parquet").schema)


def _drained(df: DataFrame, mode: str) -> DataFrame:
    """What a stream gives when it is read to its end, written batch by batch to scratch storage; in complete mode
    each batch replaces the one before, and the last windows are there too."""
    base = f"{scratch(df.sparkSession)}/stream-{uuid.uuid4().hex}"
    whole = mode == "complete"

    def put(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/rows/whole" if whole else f"{base}/rows/batch-{n}")

    df.writeStream.foreachBatch(put).option("checkpointLocation", f"{base}/progress").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.read.schema(df.schema).option("recursiveFileLookup", "true").parquet(f"{base}/rows")


@query("SELECT strftime(ts, '%Y-%m-%d %H') AS hour, count(value) AS n, round(CAST(sum(CAST(value AS DECIMAL(18,6))) AS DOUBLE), 4) AS total FROM events GROUP BY 1")
def stream_hourly_monitor(spark, d):
    found = _drained(hourly_mean(_event_stream(spark, d)), "complete")
    return found.select(F.date_format("hour", "yyyy-MM-dd HH").alias("hour"), "n", F.round(F.col("total").cast("double"), 4).alias("total"))


@query(ORACLES["sliding_mean"])
def stream_sliding_mean(spark, d):
    found = _drained(hourly_mean(_event_stream(spark, d), "1 hour", "15 minutes"), "complete")
    return found.select(F.date_format("hour", "yyyy-MM-dd HH:mm").alias("start"), "n", F.round(F.col("total").cast("double"), 4).alias("total"))


@query("WITH g AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS f FROM events), s AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS began, count(*) AS n FROM s GROUP BY user_id, session")
def stream_sessions(spark, d):
    return _drained(sessions(_event_stream(spark, d)), "complete").select("user_id", F.date_format("began", "yyyy-MM-dd HH:mm:ss").alias("began"), "n")


@query("SELECT DISTINCT event_id FROM events")
def stream_without_replays(spark, d):
    return _drained(without_replays(_event_stream(spark, d), "10000 days").select("event_id"), "append")


# experiments: measured accuracy, not expressible in SQL


def _experiment(name: str, n: float, mode: str):
    def run(spark, d):
        return experiments.as_table(spark, experiments.sweep(spark, d, experiments.SCENARIOS[name], noises=(n,), modes=(mode,), at_once=True))

    return run


for _scenario in ("cap", "phone", "both"):
    for _mode in ("violations", "errors"):
        for _n in (1.0, 0.5):
            QUERIES[f"experiment_{_scenario}_{_mode}" + ("" if _n == 1 else "_noise")] = _experiment(_scenario, _n, f"source_{_mode}")
QUERIES["experiment_household_violations"] = _experiment("household", 1.0, "source_violations")


@query()
def case_hours(spark, d):
    return experiments.explain_case(spark, d, "hours", "source_violations")


@query()
def case_hours_influence(spark, d):
    return experiments.case_influence(spark, d, "hours")


@query()
def case_days(spark, d):
    return experiments.explain_case(spark, d, "days", "source_violations")


@query()
def case_days_influence(spark, d):
    return experiments.case_influence(spark, d, "days")


@query()
def case_sensors(spark, d):
    return experiments.explain_case(spark, d, "sensors", "source_violations")


@query()
def case_quotes_precision(spark, d):
    return experiments.case_precision(spark, d, "quotes")


@query()
def case_players_precision(spark, d):
    return experiments.case_precision(spark, d, "players")
