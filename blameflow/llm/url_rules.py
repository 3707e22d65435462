"""URL rules by a sort-merge range join over reversed hosts.

A rule's key is its host, read from the last label to the first, followed by its path: all paths that start with
the rule's lie in one interval of keys. A url has a key for its host and for each parent domain. Rules and keys
are swept together in sorted order; the rules open at a key are nested, each inside the one before, so the last
of them is the longest that fits at that domain.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The rules of the query.
RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]
DEFAULT = "allow"
RULES_SENT = 200_000  #: rules up to which they are sent to the urls; more are dealt by host
URLS_A_GROUP = 100_000  #: of one host, that meet its rules in one task


def host_key(host: str) -> str:
    """Labels from last to first, each closed by a character below any in a host; a second one ends the host, so that
    a longer host's key lies in no rule of a shorter one."""
    return "".join(label + "\x01" for label in reversed(host.split("."))) + "\x01"


class RuleSet:
    """Rules in key order, each with the rule it lies in: the stack of a sweep, kept as links."""

    def __init__(self, rules: list[tuple[str, str, str]]):
        rules = sorted({(host_key(h) + p, h + p, len(h), v) for h, p, v in rules})
        self.keys, self.text, self.size, self.verdict, self.inside = [], [], [], [], []
        stack: list[int] = []
        for key, text, size, verdict in rules:
            if self.keys and self.keys[-1] == key:
                continue  # one rule a host and path: of several verdicts the first by name
            while stack and not key.startswith(self.keys[stack[-1]]):
                stack.pop()
            self.inside.append(stack[-1] if stack else -1)
            stack.append(len(self.keys))
            for held, x in ((self.keys, key), (self.text, text), (self.size, size), (self.verdict, verdict)):
                held.append(x)

    def sweep(self, urls: list[tuple[str, str]]) -> list[tuple[str, str] | None]:
        """For each (host, path) the rule (text, verdict) that wins. The longest rule text wins; ties: the longer host."""
        probes = []
        for i, (host, path) in enumerate(urls):
            at = 0 if host else -1
            while at >= 0:
                probes.append((host_key(host[at:]) + path, i))
                dot = host.find(".", at)
                at = dot + 1 if dot >= 0 else -1
        probes.sort()
        won, at = [-1] * len(urls), 0
        rank = lambda k: (len(self.text[k]), self.size[k])
        for key, i in probes:
            at = bisect_right(self.keys, key, at)  # keys only rise, so the sweep only moves on
            k = at - 1
            while k >= 0 and not key.startswith(self.keys[k]):
                k = self.inside[k]
            if k >= 0 and (won[i] < 0 or rank(k) > rank(won[i])):
                won[i] = k
        return [(self.text[k], self.verdict[k]) if k >= 0 else None for k in won]


def judge(pages: DataFrame, rules: list[tuple[str, str, str]] | DataFrame = RULES, default: str = DEFAULT) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages (columns page_id and url; others are not looked at).

    Urls that are null or lack ``://`` have an empty host and path and fit no rule; what fits none gets
    ``default`` and a null rule. Repeated rows are judged each; an empty table gives none. Rules may be a DataFrame
    (host, path, verdict) of any size; those with a null fit nothing. Up to RULES_SENT rules go to the urls, which stay
    where they are. More are dealt by host, with the distinct urls of that host and its subdomains in groups of bounded
    size, so neither a hot host nor many rules fill a task; only all rules of one host must fit one.
    """
    rest = F.when(F.instr("url", "://") > 0, F.expr("substring(url, instr(url, '://') + 3)")).otherwise("")
    rows = pages.select("page_id", F.regexp_extract(F.coalesce(rest, F.lit("")), r"^([^/?#]*)([^?#]*)", 0).alias("rest"))
    cut = F.instr("rest", "/")
    host = F.expr("if(instr(rest, '/') > 0, substring(rest, 1, instr(rest, '/') - 1), rest)")
    lower = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    rows = rows.select("page_id", lower.alias("host"), F.when(cut > 0, F.expr("substring(rest, instr(rest, '/'))")).otherwise("").alias("path"))
    if isinstance(rules, DataFrame):
        rules = rules.select("host", "path", "verdict").na.drop().distinct()
        few = rules.limit(RULES_SENT + 1).collect()
        if len(few) > RULES_SENT:
            return _dealt(rows, rules, default)
        rules = [tuple(r) for r in few]
    sent = pages.sparkSession.sparkContext.broadcast(RuleSet(list(rules)))  # RULES_SENT rules at most

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            won = sent.value.sweep(list(zip(batch["host"], batch["path"])))
            yield batch.assign(rule=[w[0] if w else None for w in won], verdict=[w[1] if w else default for w in won])

    return rows.mapInPandas(run, f"page_id {dict(rows.dtypes)['page_id']}, host string, path string, rule string, verdict string")


def _dealt(rows: DataFrame, rules: DataFrame, default: str) -> DataFrame:
    """Urls and rules meet by the rules' hosts: a url goes to its host and to each parent domain that has rules."""
    urls = rows.select("host", "path").filter("host <> ''").distinct()
    labels = F.split("host", r"\.")
    parents = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda k: F.array_join(F.slice(labels, k, F.size(labels)), "."))
    probes = urls.select("host", "path", F.explode(parents).alias("at")).join(rules.select(F.col("host").alias("at")).distinct(), "at", "left_semi")
    groups = probes.groupBy("at").agg(F.ceil(F.count(F.lit(1)) / URLS_A_GROUP).cast("int").alias("groups"))
    dealt = probes.join(groups, "at").withColumn("part", F.pmod(F.xxhash64("host", "path"), F.col("groups")).cast("int")).drop("groups")
    spread = rules.withColumnRenamed("host", "at").join(groups, "at").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("groups") - 1))).select("at", "part", F.col("path").alias("start"), "verdict")

    def meet(own: pd.DataFrame, there: pd.DataFrame) -> pd.DataFrame:
        if own.empty or there.empty:
            return pd.DataFrame([], columns=["host", "path", "rule", "verdict", "size"])
        at = own["at"].iloc[0]
        won = RuleSet([(at, p, v) for p, v in zip(there["start"], there["verdict"])]).sweep([(at, p) for p in own["path"]])
        found = [(h, p, w[0], w[1], len(at)) for h, p, w in zip(own["host"], own["path"], won) if w]
        return pd.DataFrame(found, columns=["host", "path", "rule", "verdict", "size"])

    met = dealt.groupBy("at", "part").cogroup(spread.groupBy("at", "part")).applyInPandas(meet, "host string, path string, rule string, verdict string, size int")
    best = met.groupBy("host", "path").agg(F.max(F.struct(F.length("rule").alias("n"), "size", "rule", "verdict")).alias("b")).select("host", "path", "b.rule", "b.verdict")
    return rows.join(best, ["host", "path"], "left").select("page_id", "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))


def op6_url_rules(spark, sf_dir):
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet"))


OP6_SQL = r"""
WITH u AS (SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
s AS (SELECT page_id, regexp_extract(rest, '^[^/?#]*') AS raw, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
h AS (SELECT page_id, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, path FROM s),
rules(rh, rp, v) AS (VALUES ('com', '/', 'allow'), ('example.com', '/en/', 'block'), ('www.example.com', '/en/', 'allow'), ('net', '/es/', 'block'), ('net', '/fr/', 'block')),
fit AS (SELECT page_id, rh || rp AS rule, v, row_number() OVER (PARTITION BY page_id ORDER BY length(rh || rp) DESC, length(rh) DESC) AS k
        FROM h JOIN rules ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp))
SELECT h.page_id, h.host, h.path, f.rule, coalesce(f.v, 'allow') AS verdict FROM h LEFT JOIN fit f ON f.page_id = h.page_id AND f.k = 1
"""
