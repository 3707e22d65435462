"""Mixing sources to target weights by entropy balancing, with DataFrame functions only.

Among all document rates of at most ``most`` copies that give every source its target of words, balancing takes
those closest (in relative entropy) to one copy of each. They are exponentially tilted: a document of n words
in source s has rate exp(m_s * n), held at ``most``. The multipliers m_s maximise a concave dual whose slope is
target minus words at these rates; Newton steps find all of them together, each over distributed sums of slope
and curvature per source. Rates are then rounded into whole copies, so that each source's words stay near its target.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, discard, n_words

WEIGHTS = (5, 2, 1)
MOST_COPIES = 3
TOLERANCE = 1e-10  #: of a target, that the words at the found rates may miss
MOST_STEPS = 80  #: Newton steps, bisections among them; a run that needs more fails
SPREAD = 256  #: buckets that share the documents of one source and size
FIXES = 3  #: rounds that move whole documents to close what rounding left


def ranked(sources: DataFrame) -> DataFrame:
    """Sources with ``place``, their number from 0 in code point order, null last. Sources are sorted in ranges; the
    ranges' counts, one a partition, are added up, so no task sees all sources."""
    key = F.struct(F.col("source").isNull().alias("none"), F.col("source"))
    ranges = sources.withColumn("_key", key).repartitionByRange("_key").withColumn("_range", F.spark_partition_id())
    held = cut(ranges)
    counts = sorted(held.groupBy("_range").agg(F.count(F.lit(1)).alias("n")).collect())  # a row a partition
    starts = [(r._range, sum(x.n for x in counts[:k])) for k, r in enumerate(counts)]
    before = sources.sparkSession.createDataFrame(starts, "_range int, _before long")
    within = F.row_number().over(Window.partitionBy("_range").orderBy("_key")) - 1
    return held.withColumn("_k", within).join(F.broadcast(before), "_range").withColumn("place", F.col("_before") + F.col("_k")).drop("_key", "_range", "_k", "_before")


def targets(sources: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_COPIES) -> DataFrame:
    """source, source_size -> target: shares by weight, held at ``most`` times the source's size.

    Holding some and resharing the rest by weight ends with a common level: target = min(most * size,
    level * weight). Each round adds up, over all sources, what is held and the weights that are not; the
    level only rises, and rounds end when no further source is full. The input has one row a source.
    """
    w = F.element_at(F.array(*map(F.lit, weights)), (F.pmod("place", F.lit(len(weights))) + 1).cast("int"))
    rows = cut(ranked(sources).withColumn("w", w.cast("double")).withColumn("cap", F.col("source_size") * F.lit(most).cast("double")).drop("place"))
    level, held = 0.0, -1
    while True:
        full = F.col("cap") <= F.col("w") * F.lit(level)
        row = rows.agg(F.sum("source_size").alias("total"), F.sum(F.when(full, F.col("cap"))).alias("held"), F.sum(F.when(~full, F.col("w"))).alias("w"), F.count(F.when(full, 1)).alias("n")).first()
        if not row.w or row.n == held:
            break
        held, level = row.n, (float(row.total or 0) - (row.held or 0.0)) / row.w
    return rows.select("source", "source_size", F.least("cap", F.col("w") * F.lit(level)).alias("target"))


def multipliers(groups: DataFrame, aimed: DataFrame, most: int = MOST_COPIES) -> DataFrame:
    """Groups (skey, size, docs) and targets (skey, source_size, target) -> skey, m: the dual's multiplier per word.

    A step is slope over curvature. The words at a multiplier grow with it, so the solution is bracketed from the
    start, by the shortest document; a step that leaves the bracket, or that follows no curvature, becomes a
    bisection. All sources take a step with each job; a source that is met keeps its multiplier. Targets of all
    copies need none.
    """
    positive = groups.filter("size > 0")
    shortest = positive.groupBy("skey").agg(F.min("size").cast("double").alias("least"), F.sum("size").alias("_s"))
    state = aimed.join(shortest, "skey").filter("target > 0").select(
        "skey", "target", (F.log(F.col("target") / F.col("source_size")) / F.col("least")).alias("_down"), (F.log(F.lit(float(most))) / F.col("least")).alias("hi"), (F.col("target") >= F.col("source_size") * most).alias("met")
    )
    state = cut(state.select("skey", "target", F.least("_down", F.lit(0.0)).alias("lo"), "hi", F.when(F.col("met"), F.col("hi")).otherwise(F.lit(0.0)).alias("m"), "met"))
    for _ in range(MOST_STEPS):
        if state.filter("not met").isEmpty():
            return state.select("skey", "m")
        free = F.col("m") * F.col("size") < F.log(F.lit(float(most)))
        rate = F.when(free, F.exp(F.col("m") * F.col("size"))).otherwise(F.lit(float(most)))
        words = F.col("docs") * F.col("size") * rate
        sums = positive.join(state.filter("not met").select("skey", "m"), "skey").groupBy("skey").agg(F.sum(words).alias("words"), F.sum(F.when(free, words * F.col("size")).otherwise(0.0)).alias("bend"))
        now = state.join(sums, "skey", "left").withColumn("gap", F.col("words") - F.col("target"))
        now = now.withColumn("met", F.col("met") | (F.abs("gap") <= F.col("target") * TOLERANCE) | (F.col("hi") - F.col("lo") <= F.abs("m") * 1e-15))
        now = now.withColumn("lo", F.when(F.col("gap") < 0, F.col("m")).otherwise(F.col("lo"))).withColumn("hi", F.when(F.col("gap") > 0, F.col("m")).otherwise(F.col("hi")))
        step = F.col("m") - F.col("gap") / F.nullif("bend", F.lit(0.0))
        inside = F.coalesce((step > F.col("lo")) & (step < F.col("hi")), F.lit(False))
        new = F.when(F.col("met"), F.col("m")).when(inside, step).otherwise((F.col("lo") + F.col("hi")) / 2)
        old, state = state, cut(now.select("skey", "target", "lo", "hi", new.alias("m"), "met"))
        discard(old)
    raise RuntimeError(f"no balance within {MOST_STEPS} steps")


def copies(sizes: DataFrame, most: int = MOST_COPIES) -> DataFrame:
    """Rows (skey, size, docs, target, rate) -> whole copies: base for every document, one more for ``extra`` of them.

    Fractions are added up from the longest size to the shortest and rounded together; the words still
    missing or left over are then closed by whole documents that fit. A source has a row for each of its sizes.
    """
    rows = sizes.withColumn("base", F.least(F.floor(F.col("rate") + 1e-9), F.lit(most)).cast("long"))
    part = F.greatest(F.lit(0.0), F.col("rate") - F.col("base")) * F.col("docs")
    down = Window.partitionBy("skey").orderBy(F.col("size").desc())
    rows = rows.withColumn("part", part).withColumn("upto", F.sum(part).over(down.rowsBetween(Window.unboundedPreceding, 0)))
    rows = rows.withColumn("extra", F.least(F.col("docs"), F.greatest(F.lit(0), F.floor(F.col("upto") + 0.5) - F.floor(F.col("upto") - F.col("part") + 0.5))).cast("long"))
    every = Window.partitionBy("skey")
    for _ in range(FIXES):
        gap = F.col("target") - F.sum((F.col("base") * F.col("docs") + F.col("extra")) * F.col("size")).over(every)
        rows = rows.withColumn("gap", gap)
        room = F.when(F.col("gap") > 0, F.when(F.col("base") < most, F.col("docs") - F.col("extra")).otherwise(0)).otherwise(F.col("extra"))
        room = F.when((F.col("size") > 0) & (F.col("size") <= F.abs("gap")), room).otherwise(0)
        rows = rows.withColumn("room", room)
        used = F.coalesce(F.sum(F.col("room") * F.col("size")).over(down.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        fits = F.greatest(F.lit(0), F.floor((F.abs("gap") - used) / F.greatest(F.col("size"), F.lit(1))))
        rows = rows.withColumn("extra", (F.col("extra") + F.signum("gap") * F.least(F.col("room"), fits)).cast("long"))
    return rows.select("skey", "size", "base", "extra", "rate")


def plan(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_COPIES) -> DataFrame:
    """Rows (skey, source, size, docs) -> skey, size, docs, source_size, target, rate, base, extra."""
    per_source = sizes.groupBy("skey", "source").agg(F.sum(F.col("docs") * F.col("size")).alias("source_size"))
    aimed = targets(per_source.drop("skey"), weights, most)
    aimed = cut(aimed.select(_key("source").alias("skey"), "source_size", "target"))
    found = multipliers(sizes, aimed, most)
    tilted = sizes.join(aimed, "skey").join(found, "skey", "left").withColumn("rate", F.least(F.lit(float(most)), F.exp(F.coalesce("m", F.lit(0.0)) * F.col("size"))))
    tilted = cut(tilted.select("skey", "size", "docs", "source_size", "target", "rate"))
    return tilted.join(copies(tilted, most).drop("rate"), ["skey", "size"])


def _key(source: str):
    """A source as a key that is never null, so that rows of one source lie together for windows and joins alike."""
    return F.coalesce(F.concat(F.lit("s"), F.col(source)), F.lit("n"))


def _dealt(rows: DataFrame, weights, most) -> DataFrame:
    """rows: source, skey, _size, _bucket, doc_id, a hash of the text, and what else is to be kept; adds
    source_size, target, taken, copies."""
    counted = cut(rows.groupBy("source", "skey", F.col("_size").alias("size"), F.col("_bucket").alias("bucket")).agg(F.count(F.lit(1)).alias("n")))
    planned = plan(cut(counted.groupBy("skey", "source", "size").agg(F.sum("n").alias("docs"))), weights, most)
    before = F.coalesce(F.sum("n").over(Window.partitionBy("skey", "size").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    spread = cut(counted.withColumn("before", before).join(planned, ["skey", "size"]).select("skey", F.col("size").alias("_size"), F.col("bucket").alias("_bucket"), "before", "base", "extra", "source_size", "target"))
    order = Window.partitionBy("skey", "_size", "_bucket").orderBy(F.xxhash64("doc_id"), "doc_id", "text")
    placed = rows.withColumn("_k", F.row_number().over(order))
    n = (F.col("base") + F.when(F.col("before") + F.col("_k") <= F.col("extra"), 1).otherwise(0)).cast("long")
    return placed.join(spread, ["skey", "_size", "_bucket"]).withColumn("copies", n).withColumn("taken", n * F.col("_size"))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_COPIES) -> DataFrame:
    """doc_id, size, source_size, target, taken, copies for every row of documents.

    A null text has size 0: its rate is 1 and it adds no words; null sources are one source, last in order.
    Repeated rows are documents of their own, null ids too. Other columns are not looked at. No rows give none.
    Reruns agree: which documents of one source and size get a further copy follows a hash of the id, then of
    the text. Documents of one source and size are spread over SPREAD buckets before they are ranked, so a hot
    source or a group of equal copies is never in one task.
    """
    size, bucket = n_words(F.col("text")), F.pmod(F.xxhash64("doc_id"), F.lit(SPREAD))
    rows = cut(docs.select("doc_id", "source", F.xxhash64("text").alias("text"), _key("source").alias("skey"), size.alias("_size"), bucket.alias("_bucket")))
    return _dealt(rows, weights, most).select("doc_id", F.col("_size").alias("size"), "source_size", "target", "taken", "copies")


def mixed(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST_COPIES) -> DataFrame:
    """The rows of docs, with their columns, each as often as mix() takes it; null ids and repeated rows as others."""
    names = {c: f"_d{k}" for k, c in enumerate(docs.columns)}
    whole = docs.withColumns({"skey": _key("source"), "_size": n_words(F.col("text")), "_bucket": F.pmod(F.xxhash64("doc_id"), F.lit(SPREAD))})
    rows = whole.select("source", "skey", "_size", "_bucket", "doc_id", F.xxhash64("text").alias("text"), *(F.col(f"`{c}`").alias(n) for c, n in names.items()))
    dealt = _dealt(rows, weights, most).filter("copies > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return dealt.select(*(F.col(n).alias(c) for c, n in names.items()))


def op7_mixing(spark, sf_dir):
    return mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))
