"""Document fingerprints by I-Match with randomised lexicon subsets, in DataFrame functions only.

Terms are 64-bit hashes of words. Document frequencies are counted over all documents. The lexicon holds
the terms whose inverse document frequency lies in a band; the band's upper end bounds its size: at most
(mean distinct terms a document) / MIN_SHARE terms whatever the corpus, since each lexicon term stands in that share of the documents.
It goes to the tasks as a hash table in which a term can stand at two places only.

A fingerprint is a hash of a text's sorted distinct lexicon terms, then one hash for each of SUBSETS randomised lexicon
subsets (its sorted distinct terms in that subset; dots where it has none). The subsets overlap: each holds every lexicon term with its own chance, an eighth for the
first PER_SIZE of them, a sixteenth for the next, and so on, so large ones tell long texts apart and small ones survive edits; nearly
every term is in some subset. Likeness is 1 if the first hashes are equal, else the share of equal subset hashes among subsets in which either text has terms.

Defined results: a null text counts as empty; a text without lexicon terms gets a hash of all its terms first and no
subset hash. "Next" goes by descending doc_id (nulls last), equal ids by a hash of the text; after the last row comes the first, also when there is
one row only. Very long texts are read whole. An empty table gives an empty result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections import Counter

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphplace.llm.common import documents, words_of

#: The band: lexicon terms occur in at least this and at most this share of all documents.
MIN_SHARE, MAX_SHARE = 0.002, 0.15
#: Sizes of subsets (shares 1/8, 1/16, ... of the lexicon) and subsets of each size, 63 at most in all.
SIZES, PER_SIZE = 7, 9
SUBSETS = SIZES * PER_SIZE
#: Rows that are put in order together, and the most such groups, which the driver lists; beyond, groups grow and their sort spills.
ROWS_PER_RUN, MAX_RUNS = 512, 200_000
_LOW, _HIGH = -(1 << 63), (1 << 63) - 1


def terms(text: Column) -> Column:
    """Distinct terms of a text."""
    return F.array_distinct(F.transform(words_of(F.lower(text)), lambda w: F.xxhash64(w)))


def _constant(values: list[int]) -> Column:
    """A constant array, which the optimiser makes once."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def _two_places(held: list[int]) -> list[int]:
    """A table, as long as a power of two, in which every term stands at one of two places that its bits name (cuckoo hashing)."""
    bits = max(1, (2 * len(held)).bit_length())
    while True:
        size = 1 << bits
        table: list = [None] * size
        for h in held:
            at = h & size - 1
            for _ in range(200):
                h, table[at] = table[at], h
                if h is None:
                    break
                one, two = h & size - 1, h >> 32 & size - 1
                at = two if at == one else one
            else:
                break
        else:
            # what stands at a free place must not be a term that belongs there: 0 belongs at the first place only, -1 at the last
            return [(-1 if i == 0 else 0) if h is None else h for i, h in enumerate(table)]
        bits += 1


def lexicon(docs: DataFrame, low: float = MIN_SHARE, high: float = MAX_SHARE) -> list[int]:
    """The lexicon's table, from the document frequencies over all documents."""
    counts = docs.select(F.explode(terms(F.coalesce("text", F.lit("")))).alias("h")).groupBy("h").count()
    n = docs.count()
    band = counts.where((F.col("count") >= max(2, low * n)) & (F.col("count") <= max(2, high * n))).select("h")
    return _two_places([r["h"] for r in band.collect()])  # bounded, see above


def _subsets_of(term: Column) -> Column:
    """Bits of the subsets that hold a term: a bit of size i is set if i + 3 random bits are."""
    out = F.lit(0).cast("long")
    for i in reversed(range(SIZES)):
        out = F.xxhash64(term, F.lit(i)).bitwiseAND(out.bitwiseOR(F.lit(_bits(i)).cast("long")))
    return F.xxhash64(term, F.lit(SIZES)).bitwiseAND(F.xxhash64(term, F.lit(SIZES + 1))).bitwiseAND(out)


def _bits(i: int) -> int:
    return ((1 << PER_SIZE) - 1) << PER_SIZE * i


def fingerprinted(df: DataFrame, text: str, lex: list[int], out: str) -> DataFrame:
    """Add struct column `out` (whole hash, array of subset hashes) for a text column."""
    table, mask = _constant(lex), F.lit(len(lex) - 1).cast("long")

    def known(h: Column) -> Column:
        one, two = (F.get(table, x.bitwiseAND(mask).cast("int")) for x in (h, F.shiftright(h, 32)))
        return (one == h) | (two == h)

    df = df.withColumn(f"{out}_t", terms(F.col(text)))
    df = df.withColumn(f"{out}_b", F.array_sort(F.filter(f"{out}_t", known)))
    df = df.withColumn(f"{out}_s", F.transform(f"{out}_b", lambda h: F.struct(h.alias("h"), _subsets_of(h).alias("m"))))
    one = "transform(array(filter(part, x -> getbit(x.m, k) = 1)), x -> CASE WHEN size(x) > 0 THEN xxhash64(x.h) & 4294967295L END)[0]"
    # of each size, first the terms that are in any of its subsets
    subset = ", ".join(f"transform(array(filter({out}_s, x -> (x.m & {_bits(i)}L) != 0)), part -> transform(sequence({PER_SIZE * i}, {PER_SIZE * (i + 1) - 1}), k -> {one}))[0]" for i in range(SIZES))
    whole = F.when(F.size(f"{out}_b") > 0, F.xxhash64(f"{out}_b")).otherwise(F.xxhash64(F.array_sort(f"{out}_t")))
    df = df.withColumn(out, F.struct(whole.alias("whole"), F.expr(f"concat({subset})").alias("subs")))
    return df.drop(f"{out}_t", f"{out}_b", f"{out}_s")


def as_text(fp: str) -> Column:
    each = F.transform(F.col(fp)["subs"], lambda x: F.coalesce(F.lower(F.lpad(F.hex(x), 8, "0")), F.lit("........")))
    return F.concat(F.lower(F.lpad(F.hex(F.col(fp)["whole"]), 16, "0")), F.array_join(each, ""))


def likeness(a: str, b: str) -> Column:
    tally = f"aggregate(zip_with({a}.subs, {b}.subs, (x, y) -> CASE WHEN x = y THEN 1001 WHEN x IS NULL AND y IS NULL THEN 0 ELSE 1 END), 0, (s, v) -> s + v)"
    # thousands count equal subsets, units all that hold terms
    return F.expr(f"CASE WHEN {a}.whole = {b}.whole THEN 1D ELSE coalesce(transform(array({tally}), t -> (t DIV 1000) / nullif(t % 1000, 0))[0], 0D) END").cast("double")


def _bounds(keyed: DataFrame, n: int) -> list[tuple[int, int]]:
    """Upper ends (id, tie) of all runs but the last. An id that fills several runs is split by its rows' ties, which are hashes."""
    runs = max(1, min(MAX_RUNS, -(-n // ROWS_PER_RUN)))
    if runs == 1:
        return []
    ids = keyed.agg(F.percentile_approx("__id", [i / runs for i in range(1, runs)], max(10_000, 4 * runs)).alias("q")).first()["q"] or []
    ends = []
    for v, c in Counter(ids).items():
        ends += [(v, _LOW + (i << 64) // c) for i in range(1, c)] + [(v, _HIGH)]
    return sorted(ends)


def with_next(docs: DataFrame, carry: list[str]) -> DataFrame:
    """Add next_<c> for each carried column: its value in the next row by descending doc_id, cyclic.

    Rows are cut into runs of neighbours; a run's first row is copied to the run
    before it, so one shuffle and a sort within runs give every row its next, with no task that sees all rows."""
    keyed = docs.withColumns({"__id": F.coalesce(F.col("doc_id").cast("long"), F.lit(_LOW)), "__tie": F.xxhash64("text")})
    ends = _bounds(keyed, docs.count())
    end_id, end_tie = (_constant([e[i] for e in ends] or [0]) for i in (0, 1))
    half = lambda s: F.floor((s["lo"] + s["hi"]) / 2).cast("int")

    def narrow(s, _):
        below = (F.get(end_id, half(s)) < F.col("__id")) | ((F.get(end_id, half(s)) == F.col("__id")) & (F.get(end_tie, half(s)) < F.col("__tie")))
        return F.when(s["lo"] >= s["hi"], s).otherwise(F.when(below, F.struct((half(s) + 1).alias("lo"), s["hi"].alias("hi"))).otherwise(F.struct(s["lo"].alias("lo"), half(s).alias("hi"))))

    # binary search: how many ends lie below the key
    place = F.aggregate(F.sequence(F.lit(1), F.lit(max(1, len(ends).bit_length()))), F.struct(F.lit(0).alias("lo"), F.lit(len(ends)).alias("hi")), narrow, lambda s: s["lo"])
    keyed = keyed.withColumn("__run", place if ends else F.lit(0))
    key = F.struct("__id", "__tie")
    tops = {r["__run"]: r["m"] for r in keyed.groupBy("__run").agg(F.max(key).alias("m")).collect()}  # a row a run
    order = sorted(tops)
    top_id, top_tie, to = ([0] * (len(ends) + 1) for _ in range(3))
    for i, r in enumerate(order):
        top_id[r], top_tie[r], to[r] = tops[r]["__id"], tops[r]["__tie"], order[(i + 1) % len(order)]
    at = F.col("__run")
    is_top = (F.get(_constant(top_id), at) == F.col("__id")) & (F.get(_constant(top_tie), at) == F.col("__tie"))
    places = F.array(F.struct(at.cast("long").alias("run"), F.lit(0).alias("copy")), F.when(is_top, F.struct(F.get(_constant(to), at).alias("run"), F.lit(1).alias("copy"))))
    rows = keyed.withColumn("__at", F.explode(F.filter(places, lambda x: x.isNotNull())))
    rows = rows.select(*docs.columns, "__id", "__tie", F.col("__at.run").alias("__to"), F.col("__at.copy").alias("__copy"))
    # one window specification over plain columns: one exchange and one sort for all carried columns
    w = Window.partitionBy("__to").orderBy("__copy", F.desc("__id"), F.desc("__tie"))
    rows = rows.select(*docs.columns, "__copy", *[F.lead(c).over(w).alias(f"next_{c}") for c in carry])
    return rows.where("__copy = 0").drop("__copy")


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """doc_id, text, edited, and structs fp, edited_fp, next_fp of every document."""
    plain = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    lex = lexicon(plain)
    own = fingerprinted(plain, "text", lex, "fp")
    near = with_next(own, ["text", "fp"])
    half = F.floor(F.length("text") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), F.length("text") - half), F.substring("next_text", F.lit(1), half))
    return fingerprinted(near.withColumn("edited", edited).drop("next_text"), "edited", lex, "edited_fp")


def op6_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = fingerprint_documents(documents(spark, sf_dir))
    return made.select(
        "doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        as_text("fp").alias("fingerprint"), as_text("edited_fp").alias("edited_fingerprint"),
        likeness("fp", "edited_fp").alias("near_edited"), likeness("fp", "next_fp").alias("near_next"),
    )
