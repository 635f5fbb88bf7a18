"""Secret scans through a trigram index, in DataFrame functions only.

Every rule's regular expression is turned into a Boolean query over trigrams that any match must contain (each
alternative's literal text gives a conjunction, alternatives a disjunction). The postings of just these trigrams (a few dozen for the
rule set, whatever the corpus) are built over all documents and kept as a table, ordered by trigram, which later scans can be given
as long as their rules need no other trigrams; intersecting postings gives each document's
candidate rules, and only candidates are run through the regular expression. A rule without mandatory trigrams
(runs of hexadecimal digits) scans every document.

Places come from two aligned lists: what a regular expression splits a text into, and what it matches; their running lengths are the spans,
in code points. Matches are leftmost and do not overlap, kind by kind.

Defined results: a null text counts as empty and has no spans; its digest is that of the empty string. Very long texts are read whole. Rows with a null or repeated
doc_id are scanned like others (they share candidates, and each text is verified itself). An empty table gives an empty
result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import re._constants as sre
import re._parser as parser
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import documents, persist_shared


@dataclass(frozen=True)
class Rule:
    kind: str
    regex: str
    group: int = 0
    least: int = 1  # length of the group below which a match is dropped


BASE = (
    Rule("assign", r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),  # the same spans as runs of any length of which those under 24 are dropped
)
#: The method's own rules: public token formats.
ADDED = (
    Rule("private_key", r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----"),
    Rule("forge_token", r"gh[opsur]_[A-Za-z0-9]{36,255}"),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]{10,250}"),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]{10,}\.eyJ[A-Za-z0-9_-]{10,}"),
    Rule("cloud_key", r"AIza[0-9A-Za-z_-]{35}"),
)
RULES = BASE + ADDED
#: Literal strings of an expression that are followed side by side; beyond that a part counts as unknown.
MAX_STRINGS, MAX_CLASS = 16, 8
#: Trigrams of a conjunction that are indexed.
MAX_GRAMS = 6


# ---- Boolean trigram queries: a set of conjunctions (frozensets of lower-case trigrams); {frozenset()} holds always ----

ALWAYS = frozenset({frozenset()})


def _grams(strings: set[str]) -> frozenset:
    made = [frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings]
    return ALWAYS if not made or frozenset() in made else frozenset(made)


def _both(a: frozenset, b: frozenset) -> frozenset:
    out = {x | y for x in a for y in b}
    return frozenset(x for x in out if not any(y < x for y in out)) if len(out) <= 64 else max(a, b, key=len)


def trigram_query(regex: str) -> frozenset:
    """Conjunctions of lower-case trigrams, one of which is in the lower-cased form of any text that matches."""

    def walk(nodes) -> tuple[frozenset, set[str]]:
        """What the nodes so far demand, and the strings that the text just before the end may spell."""
        need, open_ = ALWAYS, {""}
        for op, arg in nodes:
            strings: set[str] | None = None
            if op is sre.LITERAL:
                strings = {chr(arg).lower()}
            elif op is sre.IN and all(k is sre.LITERAL for k, _ in arg) and len(arg) <= MAX_CLASS:
                strings = {chr(v).lower() for _, v in arg}
            elif op is sre.SUBPATTERN:
                inner, tail = walk(arg[3])
                if _exact(arg[3]):
                    strings = tail
                else:
                    need, open_ = _both(_both(need, _grams(open_)), inner), {""}
                    continue
            elif op is sre.BRANCH:
                parts = [walk(x) for x in arg[1]]
                if all(map(_exact, arg[1])):
                    strings = set().union(*(t for _, t in parts))
                else:
                    either = frozenset().union(*(_both(n, _grams(t)) for n, t in parts))
                    need, open_ = _both(_both(need, _grams(open_)), ALWAYS if frozenset() in either else either), {""}
                    continue
            elif op in (sre.MAX_REPEAT, sre.MIN_REPEAT) and arg[:2] == (0, 1) and _exact(arg[2]):
                strings = {""} | walk(arg[2])[1]
            grown = {a + b for a in open_ for b in strings} if strings else None
            if grown is None or len(grown) > MAX_STRINGS:
                need, open_ = _both(need, _grams(open_)), strings or {""}
            else:
                open_ = grown
        return need, open_

    def _exact(nodes) -> bool:
        return all(op is sre.LITERAL or (op is sre.IN and all(k is sre.LITERAL for k, _ in arg) and len(arg) <= MAX_CLASS) or (op is sre.SUBPATTERN and _exact(arg[3])) or (op is sre.BRANCH and all(map(_exact, arg[1]))) or (op in (sre.MAX_REPEAT, sre.MIN_REPEAT) and arg[:2] == (0, 1) and _exact(arg[2])) for op, arg in nodes)

    need, tail = walk(parser.parse(regex))
    return _both(need, _grams(tail))


def queries_of(rules: tuple[Rule, ...]) -> list[list[list[str]]]:
    """Each rule's conjunctions of trigrams (none: scan fully)."""
    # fewer trigrams in a conjunction only widen the candidates
    wanted = [frozenset(frozenset(sorted(c)[:MAX_GRAMS]) for c in trigram_query(r.regex)) for r in rules]
    return [[] if q == ALWAYS else sorted(sorted(c) for c in q) for q in wanted]


def grams_of(wanted: list[list[list[str]]]) -> list[str]:
    return sorted({g for q in wanted for c in q for g in c})


def postings(docs: DataFrame, grams: list[str]) -> DataFrame:
    """The inverted index (gram, doc_id) of the given lower-case trigrams over all documents: one lower-casing and one search a trigram."""
    low = docs.select("doc_id", F.lower(F.coalesce("text", F.lit(""))).alias("low"))
    held = F.array_compact(F.array(*[F.when(F.contains("low", F.lit(g)), g) for g in grams]))
    return low.select("doc_id", F.explode(held).alias("gram"))


def build_index(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The postings that the rules need, as a table of the shared folder in which each file is ordered by trigram (so a scan reads the trigrams it asks for)."""
    return persist_shared(postings(docs, grams_of(queries_of(rules))).sortWithinPartitions("gram", "doc_id"), "postings")


def candidates(index: DataFrame, wanted: list[list[list[str]]]) -> DataFrame:
    """Intersect postings: (doc_id, rules), rules being a bit mask of the rules whose query holds."""
    grams = grams_of(wanted)
    # 63 trigrams a mask, as many masks as it takes
    place = {g: divmod(i, 63) for i, g in enumerate(grams)}
    words = -(-len(grams) // 63)
    held = [F.bit_or(F.coalesce(F.create_map(*[F.lit(x) for g in grams if place[g][0] == w for x in (g, 1 << place[g][1])])[F.col("gram")], F.lit(0)).cast("long")).alias(f"have{w}") for w in range(words)]
    sets = index.where(F.col("gram").isin(grams)).groupBy("doc_id").agg(*held or [F.lit(0).alias("have0")])
    rules = F.lit(0)
    for i, query in enumerate(wanted):
        if query:
            hit = F.lit(False)
            for c in query:
                masks = [sum(1 << place[g][1] for g in c if place[g][0] == w) for w in range(words)]
                every = [F.col(f"have{w}").bitwiseAND(F.lit(m).cast("long")) == m for w, m in enumerate(masks) if m]
                hit = hit | reduce(lambda a, b: a & b, every)
            rules = rules + F.when(hit, 1 << i).otherwise(0)
    return sets.select("doc_id", rules.alias("rules")).where("rules > 0")


def spans_of(text: str, rule: Rule) -> Column:
    """Array of (start, end) of a rule's matches in a text column, in code points, end exclusive."""
    lit = "r'" + rule.regex.replace("'", r"\x27") + "'"
    parts = f"split({text}, {lit})"
    sizes = f"zip_with(transform({parts}, p -> length(p)), zip_with(regexp_extract_all({text}, {lit}, 0), regexp_extract_all({text}, {lit}, {rule.group}), (m, g) -> struct(length(m) AS m, length(g) AS g)), (p, m) -> struct(p AS p, m.m AS m, m.g AS g))"
    walk = f"""aggregate({sizes}, struct(0 AS at, cast(array() AS array<struct<start:int,end:int>>) AS found),
        (a, x) -> struct(a.at + x.p + coalesce(x.m, 0) AS at, CASE WHEN x.g >= {rule.least} THEN concat(a.found, array(struct(a.at + x.p AS start, a.at + x.p + x.m AS end))) ELSE a.found END AS found),
        a -> a.found)"""
    none = "cast(array() AS array<struct<start:int,end:int>>)"
    return F.expr(f"CASE WHEN {text} RLIKE {lit} THEN {walk} ELSE {none} END")


def scan(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), rules: tuple[Rule, ...] = RULES, index: DataFrame | None = None) -> DataFrame:
    """`keep` columns, __text, and __spans: all spans as structs (start, kind number, end), by start, then kind.

    `index` is what build_index() made of these documents for these rules or more."""
    wanted = queries_of(rules)
    chosen = persist_shared(candidates(index if index is not None else build_index(docs, rules), wanted), "candidates").select(F.col("doc_id").alias("__c"), F.col("rules").alias("__rules"))
    texts = docs.select(*keep, F.col("doc_id").alias("__id"), F.coalesce("text", F.lit("")).alias("__text"))
    rows = texts.join(chosen, F.col("__id").eqNullSafe(F.col("__c")), "left").drop("__c", "__id")
    none = F.expr("cast(array() AS array<struct<start:int,kind:int,end:int>>)")
    found = []
    for i, rule in enumerate(rules):
        kind = F.lit(i)
        of = F.transform(spans_of("__text", rule), lambda x: F.struct(x["start"].alias("start"), kind.alias("kind"), x["end"].alias("end")))  # noqa: B023
        found.append(F.when(F.coalesce(F.col("__rules"), F.lit(0)).bitwiseAND(1 << i) != 0, of).otherwise(none) if wanted[i] else of)
    return rows.withColumn("__spans", F.array_sort(F.flatten(F.array(*found)))).drop("__rules")


def _joined(spans: str, rules: tuple[Rule, ...] = RULES) -> Column:
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(kinds, x["kind"] + 1), x["start"].cast("string"), x["end"].cast("string"))), ",")


def redacted(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """The documents with every span replaced by a mark (overlapping spans by one); n_chars follows. Texts without spans stay as they are."""
    cols = list(docs.columns)
    found = scan(docs, tuple(cols))
    walk = F.aggregate(
        "__spans", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda a, x: F.struct(F.greatest(a["at"], x["end"]).alias("at"), F.when(x["start"] < a["at"], a["out"]).otherwise(F.concat(a["out"], F.substring("__text", a["at"] + 1, x["start"] - a["at"]), F.lit(mark))).alias("out")),
        lambda a: F.concat(a["out"], F.substring("__text", a["at"] + 1, F.length("__text"))),
    )
    found = found.withColumn("__clean", F.when(F.size("__spans") > 0, walk).otherwise(F.col("text")))
    out = [F.col("__clean").alias(c) if c == "text" else F.when(F.size("__spans") > 0, F.length("__clean").cast("long")).otherwise(F.col(c)).alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in cols]
    return found.select(*out)


def op9_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(documents(spark, sf_dir))
    base = found.withColumn("__base", F.filter("__spans", lambda x: x["kind"] < len(BASE)))
    count = [F.size(F.expr(f"filter(__base, x -> x.kind = {i})")).cast("long").alias(f"n_{r.kind}") for i, r in enumerate(BASE)]
    return base.select("doc_id", *count, F.sha2(_joined("__base").cast("binary"), 256).alias("base_sha256"), _joined("__spans").alias("spans"))


def _sql_spans(kind: int, rule: Rule) -> str:
    lit = "'" + rule.regex.replace("'", "''") + "'"
    return f"""list_filter(list_transform(range(1, len(regexp_extract_all(text, {lit})) + 1), lambda i: struct_pack(
        start := CAST(list_sum(list_transform(string_split_regex(text, {lit})[:i], lambda p: length(p))) + coalesce(list_sum(list_transform(regexp_extract_all(text, {lit})[:i - 1], lambda p: length(p))), 0) AS INT),
        kind := {kind}, size := CAST(length(regexp_extract_all(text, {lit})[i]) AS INT), held := length(regexp_extract_all(text, {lit}, {rule.group})[i]))), lambda x: x.held >= {rule.least})"""


_NAME = "['" + "', '".join(r.kind for r in RULES) + "'][x.kind + 1]"
_LINE = f"array_to_string(list_transform({{0}}, lambda x: {_NAME} || ':' || x.start || ':' || (x.start + x.size)), ',')"
OP9_SQL = f"""
WITH texts AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
found AS (SELECT doc_id, list_sort(list_concat({", ".join(_sql_spans(i, r) for i, r in enumerate(RULES))})) AS spans FROM texts),
base AS (SELECT doc_id, spans, list_filter(spans, lambda x: x.kind < {len(BASE)}) AS base FROM found)
SELECT doc_id, {", ".join(f"CAST(len(list_filter(base, lambda x: x.kind = {i})) AS BIGINT) AS n_{r.kind}" for i, r in enumerate(BASE))},
    sha256({_LINE.format('base')}) AS base_sha256, {_LINE.format('spans')} AS spans FROM base
"""
