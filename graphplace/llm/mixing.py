"""Mixing sources to target weights with a time-varying curriculum, in DataFrame functions only.

Targets fill up like water: each source's share of all words goes by its weight and stops at MAX_REPEATS times its own
words; what is over is shared again by weight. A source's documents stand in a fixed random order (hash of doc_id), and the mix
reads along that order, starting again at its end, until the target is reached. A source's weight changes linearly
over the run; its integral, times the target, is the source's cumulative token demand, and inverting that at a
document's place gives the document's training position between 0 and 1. The result is range-sorted by position.

Running sums within a source are made in two steps (sums of hash buckets of bounded size, then rows within a bucket), so a
source that holds a third of all rows is not one task's work.

Defined results: a null or blank text has size 0, is never taken and has no position; a null source is a source of its own, last in
order. Repeated rows are separate documents; ties of the hash go by doc_id and size. Very long texts are read whole. An empty table gives an empty result; other columns are ignored by the query and kept by `mixed`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphplace.llm.common import documents, persist_shared, words_of

WEIGHTS, MAX_REPEATS = (1, 2, 3), 3
#: Documents a hash bucket of a source holds on average.
BUCKET_ROWS = 1024
#: Readings of equal rows from which they are dealt over SALTS tasks.
MANY, SALTS = 10_000, 64
#: Slope of the first and of the last source's weight over the run (others between): early sources fade, late ones grow.
SLOPES = (-0.5, 0.5)


def identity(docs: DataFrame) -> list[Column]:
    """Two hashes of all columns of a row, nulls told apart: equal for rows that are equal throughout."""
    cols = [F.col(f"`{c}`") for c in docs.columns]
    nulls = F.concat(*[F.col(f"`{c}`").isNull().cast("int").cast("string") for c in docs.columns])
    return [F.xxhash64(nulls, *cols).alias("__one"), F.xxhash64(*reversed(cols), nulls).alias("__two")]


def sizes(docs: DataFrame, extra: tuple[Column, ...] = ()) -> DataFrame:
    key = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))
    return docs.select("doc_id", "source", F.size(words_of(F.col("text"))).cast("long").alias("size"), key.alias("key"), *extra)


def targets(sized: DataFrame) -> DataFrame:
    """One row a source: documents, words, weight, target, slope. The windows see one row a source."""
    per = sized.groupBy("source").agg(F.count("*").alias("n_docs"), F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.asc_nulls_last("source"))
    per = per.select("*", (F.row_number().over(by_name) - 1).alias("rank"), F.count("*").over(Window.partitionBy()).alias("n_sources"))
    per = per.withColumn("weight", F.element_at(F.array(*map(F.lit, WEIGHTS)), F.col("rank") % len(WEIGHTS) + 1).cast("long"))
    per = per.withColumn("cap", F.col("source_size") * MAX_REPEATS)
    fill = Window.orderBy(F.col("cap") / F.col("weight"), F.asc_nulls_last("source"))
    everything = Window.partitionBy()
    per = per.select(
        "*", F.sum("source_size").over(everything).alias("all_words"),
        F.coalesce(F.sum("cap").over(fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"),
        F.sum("weight").over(fill.rowsBetween(0, Window.unboundedFollowing)).alias("rest"),
    )
    big = "decimal(38,0)"
    full = F.col("cap").cast(big) * F.col("rest") < (F.col("all_words") - F.col("before")).cast(big) * F.col("weight")
    per = per.withColumn("full", full)
    left = F.col("all_words") - F.sum(F.when(F.col("full"), F.col("cap")).otherwise(0)).over(everything)
    open_ = F.sum(F.when(~F.col("full"), F.col("weight")).otherwise(0)).over(everything)
    lo, hi = SLOPES
    return per.select(
        "source", "n_docs", "source_size", "weight",
        F.when(F.col("full"), F.col("cap").cast("double")).otherwise((left * F.col("weight")).cast("double") / open_).alias("target"),
        (F.lit(lo) + (hi - lo) * F.col("rank") / F.greatest(F.col("n_sources") - 1, F.lit(1))).alias("slope"),
    )


def mixture(docs: DataFrame, extra: tuple[Column, ...] = ()) -> DataFrame:
    """Every document's size, its source's figures, the words taken of it and the position of its first reading; `extra` columns go along."""
    sized = persist_shared(sizes(docs, extra), "sizes")
    goal = persist_shared(targets(sized), "targets").withColumnRenamed("source", "s")
    rows = sized.join(goal, F.col("source").eqNullSafe(F.col("s"))).drop("s")
    buckets = F.ceil(F.col("n_docs") / BUCKET_ROWS)
    rows = rows.withColumn("bucket", F.floor(F.conv(F.substring("key", 1, 8), 16, 10).cast("double") / float(1 << 32) * buckets))
    sums = rows.groupBy("source", "bucket").agg(F.sum("size").alias("words"))
    offset = F.coalesce(F.sum("words").over(Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sums = sums.select(F.col("source").alias("s"), F.col("bucket").alias("b"), offset.alias("offset"))
    inside = Window.partitionBy("source", "bucket").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("before", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    rows = rows.join(sums, F.col("source").eqNullSafe(F.col("s")) & (F.col("bucket") == F.col("b"))).withColumn("start", F.col("before") + F.col("offset"))
    goal_words = F.round("target").cast("long")
    whole, part = F.expr("goal_words DIV nullif(source_size, 0)"), F.expr("goal_words % nullif(source_size, 0)")
    rows = rows.withColumn("goal_words", goal_words).withColumn("rounds", F.coalesce(whole, F.lit(0))).withColumn("part", F.coalesce(part, F.lit(0)))
    taken = F.col("rounds") * F.col("size") + F.least(F.col("size"), F.greatest(F.lit(0), F.col("part") - F.col("start")))
    rows = rows.withColumn("taken", taken.cast("long"))
    return rows.withColumn("position", F.when(F.col("taken") > 0, position(F.col("start"))))


def position(words):
    """When cumulative demand reaches `words`: the inverse of target * (t + slope * (t^2 - t))."""
    y, a = words / F.col("target"), F.col("slope")
    return F.when(F.abs(a) < 1e-9, y).otherwise((-(1 - a) + F.sqrt((1 - a) * (1 - a) + 4 * a * y)) / (2 * a))


def mixed(docs: DataFrame) -> DataFrame:
    """The documents as the mix reads them: a row for each reading, in training order, columns as in docs.

    A reading that the target ends midway counts if at least half of the document is taken."""
    rows = docs.select("*", *identity(docs))
    made = mixture(docs, tuple(identity(docs)))
    readings = F.expr("CAST(rounds + CASE WHEN 2 * (taken - rounds * size) >= size AND size > 0 THEN 1 ELSE 0 END AS INT)")
    order = made.select("__one", "__two", readings.alias("__n"), F.col("start").alias("__start"), "source_size", "target", "slope")
    order = order.where("__n > 0").withColumn("__round", F.explode(F.sequence(F.lit(0), F.col("__n") - 1)))
    order = persist_shared(order.select("__one", "__two", position(F.col("__start") + F.col("__round") * F.col("source_size")).alias("__position")), "order")
    # Rows that are equal throughout are one row here, read at the places of all of them. So a text is exchanged once to meet its places, and once to
    # be sorted. Rows of which there are very many go by SALTS copies.
    row, salt = ["__one", "__two"], F.pmod(F.xxhash64("__position"), F.lit(SALTS))
    many = persist_shared(order.groupBy(*row).count().where(F.col("count") > MANY).select(*row), "many")
    few = rows.join(many, row, "left_anti").dropDuplicates(row).join(order.join(many, row, "left_anti"), row)
    most = rows.join(many, row, "left_semi").dropDuplicates(row).withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    most = most.join(order.join(many, row, "left_semi").withColumn("__salt", salt.cast("int")), [*row, "__salt"])
    cols = [F.col(f"`{c}`") for c in docs.columns]
    both = few.select(*cols, "__position").unionAll(most.select(*cols, "__position"))
    return both.orderBy("__position", "doc_id").select(*cols)


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = mixture(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken", F.round("position", 6).alias("position"))
    return made.orderBy("position", "doc_id")


_WORDS = r"len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> ''))"
OP8_SQL = rf"""
WITH sized AS (SELECT doc_id, source, CAST({_WORDS} AS BIGINT) AS size, md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS key FROM documents),
per AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS rank, count(*) OVER () AS n_sources FROM sized GROUP BY source),
weighed AS (SELECT *, CAST([1, 2, 3][CAST(rank % 3 + 1 AS INT)] AS BIGINT) AS weight, source_size * 3 AS cap FROM per),
filled AS (SELECT *, (sum(source_size) OVER ())::BIGINT AS all_words,
    coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before,
    (sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::BIGINT AS rest FROM weighed),
marked AS (SELECT *, cap::HUGEINT * rest < (all_words - before)::HUGEINT * weight AS full_up FROM filled),
goals AS (SELECT source, source_size, -0.5::DOUBLE + 1.0::DOUBLE * rank / greatest(n_sources - 1, 1) AS slope,
    CASE WHEN full_up THEN cap::DOUBLE ELSE ((all_words - (sum(CASE WHEN full_up THEN cap ELSE 0 END) OVER ())::BIGINT) * weight)::DOUBLE
        / (sum(CASE WHEN full_up THEN 0 ELSE weight END) OVER ())::BIGINT END AS target FROM marked),
placed AS (SELECT s.doc_id, s.size, g.source_size, g.target, g.slope, round(g.target)::BIGINT AS goal_words,
    coalesce(sum(s.size) OVER (PARTITION BY s.source ORDER BY s.key, s.doc_id, s.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start
    FROM sized s JOIN goals g ON s.source IS NOT DISTINCT FROM g.source),
took AS (SELECT *, CAST(coalesce(goal_words // nullif(source_size, 0), 0) * size
    + least(size, greatest(0, coalesce(goal_words % nullif(source_size, 0), 0) - start)) AS BIGINT) AS taken FROM placed)
SELECT doc_id, size, source_size, target, taken, CASE WHEN taken > 0 THEN round(CASE WHEN abs(slope) < 1e-9 THEN start / target
    ELSE (-(1 - slope) + sqrt((1 - slope) * (1 - slope) + 4 * slope * (start / target))) / (2 * slope) END, 6) END AS position FROM took
"""
