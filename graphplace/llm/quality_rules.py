"""Quality rules by weak supervision, in DataFrame functions only.

Eight rules vote good (+1), bad (-1) or abstain (0) on every document. The votes of all documents are
counted by pattern (3^8 patterns at most, so the counts are a table of bounded size), expectation
maximisation over these counts estimates the prior and each rule's accuracy on either class, and a document is kept if
its posterior probability of being good is a half or more. Estimates are free: they only carry a few pseudo-counts (SMOOTHING),
which the corpus outweighs. The classes are told apart by where the rounds start (most documents are good, good ones seldom break a
rule) and because every kind of bad text breaks at least two rules.

Defined results: a null text counts as empty; an empty or blank text has no words, fails the base rules and
is not kept. A very long text is read whole. Ties: a posterior of exactly a half keeps; repeated rows give repeated
results; a null doc_id passes through. An empty table gives an empty result. Other columns of the input are ignored, whatever their names.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import SPACES, documents, persist_shared, words_of

#: Voting rules, in the order of the vote array.
RULES = ("length", "word_length", "symbols", "duplicate_lines", "repeated_windows", "capitals", "punctuation", "echoes")
EM_ROUNDS = 40
#: Where the rounds start, and the mean of SMOOTHING pseudo-counts: chances that a rule votes good on good and on bad documents, and the share of good ones.
START_GOOD, START_BAD, START_PRIOR, SMOOTHING = 0.95, 0.6, 0.8, 5.0


def _covered_words(windows: str) -> str:
    """SQL: words in 5-word windows whose hash occurs twice or more. `windows` has a window's 64-bit hash
    at each place (the words' own XXH64 values, shifted by place and combined by xor).

    The (hash, place) pairs are sorted once, equal neighbours give the places of repeats, and a fold over the
    sorted places adds up the union of their 5-word spans: O(n log n) for a text of n words."""
    pairs = f"array_sort(transform({windows}, (h, i) -> struct(h AS h, i AS i)))"
    repeats = f"transform(array({pairs}), s -> filter(s, (x, i) -> get(s, i - 1).h <=> x.h OR get(s, i + 1).h <=> x.h))[0]"
    places = f"array_sort(transform({repeats}, x -> x.i))"
    return f"aggregate({places}, struct(0L AS n, 0 AS upto), (a, p) -> struct(a.n + (p + 5 - greatest(p, a.upto)) AS n, p + 5 AS upto), a -> a.n)"


def _shifted(left: str, right: str, by: int) -> str:
    """SQL: each element of left, combined with the element of right that stands `by` places on."""
    return f"zip_with({left}, slice({right}, {by + 1}, greatest(size({right}) - {by}, 0)), (x, y) -> x ^ shiftleft(y, {by}))"


def measures(docs: DataFrame) -> DataFrame:
    """One row a document: counts that the rules look at."""
    text = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("t"))
    split = text.select("doc_id", "t", words_of(F.col("t")).alias("w"))
    hashed = split.select(
        "doc_id", "t", F.size("w").cast("long").alias("n_words"),
        F.length(F.array_join("w", "")).cast("long").alias("word_chars"),
        F.transform("w", lambda x: F.xxhash64(x)).alias("h"),
        F.filter(F.split("t", "\n"), lambda x: F.btrim(x, F.lit(SPACES)) != "").alias("lines"),
    )
    wins = hashed.select(
        "doc_id", "n_words", "word_chars",
        F.expr(r"regexp_count(t, '[#*$%&|<>]')").cast("long").alias("n_symbols"),
        F.expr("regexp_count(t, '[A-Z]')").cast("long").alias("n_capitals"),
        F.expr(r"regexp_count(t, '[!-/:-@\\[-`{-~]')").cast("long").alias("n_marks"),
        F.expr("size(filter(zip_with(h, slice(h, 2, greatest(size(h) - 1, 0)), (x, y) -> x <=> y), same -> same))").cast("long").alias("n_echoes"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        "h", F.expr(_shifted("h", "h", 1)).alias("two"),
    )
    wins = wins.withColumn("four", F.expr(_shifted("two", "two", 2))).withColumn("win", F.expr(_shifted("four", "h", 4)))
    # the last four places have no full window and hold null, which counts as one value
    distinct = wins.withColumn("n_win", F.size(F.array_distinct("win")) - 1)
    return distinct.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines",
        F.expr(f"CASE WHEN n_words < 5 OR n_win = n_words - 4 THEN 0L ELSE {_covered_words('slice(win, 1, cast(n_words AS int) - 4)')} END").alias("n_repeat_words"),
        "n_lines", "n_capitals", "n_marks", "n_echoes",
    )


def votes() -> Column:
    """Array of the votes, from the columns of measures()."""
    n, c = F.col("n_words"), F.col

    def vote(good: Column, bad: Column) -> Column:
        return F.when(bad, -1).when(good, 1).otherwise(0)

    return F.array(
        vote(n >= 40, n < 10),
        vote((c("word_chars") >= 2 * n) & (c("word_chars") <= 12 * n), (n > 0) & ((c("word_chars") < 2 * n) | (c("word_chars") > 16 * n))),
        vote((n > 0) & (c("n_symbols") * 50 <= n), c("n_symbols") * 10 > n),
        vote((c("n_lines") >= 2) & (c("n_dup_lines") == 0), c("n_dup_lines") * 10 > c("n_lines") * 3),
        vote((n >= 10) & (c("n_repeat_words") * 20 <= n), c("n_repeat_words") * 5 > n),
        vote((n > 0) & (c("n_capitals") * 4 <= c("word_chars")), c("n_capitals") * 2 > c("word_chars")),
        vote((n > 0) & (c("n_marks") * 16 <= c("word_chars")), c("n_marks") * 10 > c("word_chars")),
        vote((n >= 10) & (c("n_echoes") * 50 <= n), c("n_echoes") * 5 > n),
    )


def _evidence(v: str, good: str, bad: str) -> str:
    """SQL: log-odds that a document with votes v is good; an abstaining rule adds nothing."""
    each = "CASE u WHEN 1 THEN ln(t.g / t.b) WHEN -1 THEN ln((1 - t.g) / (1 - t.b)) ELSE 0D END"
    return f"aggregate(zip_with({v}, zip_with({good}, {bad}, (g, b) -> struct(g, b)), (u, t) -> {each}), 0D, (s, x) -> s + x)"


def fit_em(voted: DataFrame) -> dict:
    """Estimate by expectation maximisation from a frame with a `votes` column.

    For either class, every rule has a chance of voting good where it votes. The table of vote patterns is one row;
    the rounds are one fold over it. One row of 17 numbers reaches the driver."""
    k = len(RULES)
    patterns = voted.groupBy("votes").count()
    table = patterns.agg(F.sort_array(F.collect_list(F.struct(F.col("votes").alias("v"), F.col("count").alias("n")))).alias("pats"))
    log_odds = f"ln(p.prior / (1 - p.prior)) + {_evidence('x.v', 'p.good', 'p.bad')}"
    expected = f"transform(pats, x -> struct(x.v AS v, x.n AS n, 1 / (1 + exp(-({log_odds}))) AS q))"

    def total(what: str) -> str:
        return f"aggregate(e, 0D, (s, x) -> s + x.n * ({what}))"

    def chances(share: str, start: float) -> str:
        hit, all_ = total(f"({share}) * CAST(x.v[j] = 1 AS INT)"), total(f"({share}) * abs(x.v[j])")
        return f"transform(sequence(0, {k - 1}), j -> ({hit} + {SMOOTHING}D * {start}D) / ({all_} + {SMOOTHING}D))"

    prior = f"({total('x.q')} + {SMOOTHING}D * {START_PRIOR}D) / ({total('1')} + {SMOOTHING}D)"
    step = f"transform(array({expected}), e -> struct({prior} AS prior, {chances('x.q', START_GOOD)} AS good, {chances('1 - x.q', START_BAD)} AS bad))[0]"
    start = f"struct({START_PRIOR}D AS prior, array_repeat({START_GOOD}D, {k}) AS good, array_repeat({START_BAD}D, {k}) AS bad)"
    p = table.select(F.expr(f"aggregate(sequence(1, {EM_ROUNDS}), {start}, (p, _i) -> {step})").alias("p")).first()["p"]
    return {"prior": p["prior"], "good": dict(zip(RULES, p["good"])), "bad": dict(zip(RULES, p["bad"]))}


def judge(docs: DataFrame) -> DataFrame:
    """Measures, votes, posterior and verdict of every document.

    The measures are written once to the shared folder, so that the texts are read and split once for both the
    fit and the verdicts; that table holds ten numbers a document."""
    voted = persist_shared(measures(docs).withColumn("votes", votes()), "rules")
    model = fit_em(voted)
    prior = model["prior"]
    pairs = [(model["good"][r], model["bad"][r]) for r in RULES]
    logit = F.lit(math.log(prior / (1 - prior)))
    for j, (g, b) in enumerate(pairs):
        logit = logit + F.when(F.col("votes")[j] == 1, math.log(g / b)).when(F.col("votes")[j] == -1, math.log((1 - g) / (1 - b))).otherwise(0.0)
    failed = (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20)
    scored = voted.withColumn("posterior", 1 / (1 + F.exp(-logit))).withColumn("base_failed", failed)
    return scored.withColumn("kept", ~F.col("base_failed") & (F.col("posterior") >= 0.5))


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(documents(spark, sf_dir)).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "posterior"
    )
