"""Near-duplicates by SimHash and anchor points.

A text's 64-bit fingerprint takes the majority, bit by bit, of its shingles' hashes. Two fingerprints link if they differ
in at most two bits. Then in one of the two 32-bit halves they differ in at most one bit. In a half, the codewords of the
perfect one-error code over 31 of its bits, with the 32nd bit beside them, are the anchors: every half has one home anchor within the covering
radius of one. If two halves differ in at most one bit, then the home anchor of the one is within radius plus
threshold, two, of the other. So every distinct fingerprint goes to its home anchors and, as a query, to all anchors within
that distance (17 a half: 16 codewords, and one more across the 32nd bit), and the two sides are compared per anchor. There are 2^27 anchors a half, so an anchor's
list stays short up to billions of fingerprints; equal fingerprints are one row.

Links become components by alternating minimum steps over a table in the shared folder; nothing but counts
reaches the driver.

Defined results: a null text counts as empty; very long texts are read whole; texts without words have fingerprint zero and link like any other. Repeated
rows stay repeated; rows with a null doc_id get fingerprint and component like others, but a null is never a component's
id unless all its ids are null. An empty table gives an empty result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import documents, drop_shared, map_rows, persist_shared

BITS, SHINGLE, SEED, DISTANCE = 64, 3, 42, 2
#: Copies in which what many rows ask for stands; fingerprints of more than HOT_ROWS rows, the MAX_HOT largest, are dealt over as many tasks as HOT_SALTS.
SALTS, HOT_ROWS, MAX_HOT, HOT_SALTS = 8, 1000, 10_000, 64


def shingle_hashes(text: str | None, words: int) -> list[bytes]:
    """Hash of every shingle of so many words; of a shorter text, the hash of all its words; none of a text without words."""
    import xxhash

    buf = b" ".join((text or "").encode("utf-8", "replace").lower().split())  # bytes: A-Z and ASCII white space only
    if not buf:
        return []
    gaps = np.flatnonzero(np.frombuffer(buf, np.uint8) == 32)
    begin, end = [0, *(gaps + 1).tolist()], [*gaps.tolist(), len(buf)]
    digest = xxhash.xxh64_digest  # big-endian bytes
    if len(begin) < words:
        return [digest(buf, SEED)]
    return [digest(buf[i:j], SEED) for i, j in zip(begin, end[words - 1 :])]


def fingerprint_of(text: str | None) -> int:
    """Unsigned 64-bit fingerprint of one text."""
    hashes = shingle_hashes(text, SHINGLE)
    if not hashes:
        return 0
    total = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 65_536):
        part = np.frombuffer(b"".join(hashes[at : at + 65_536]), np.uint8).reshape(-1, 8)
        total += np.unpackbits(part, axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(total * 2 > len(hashes)).tobytes(), "big")


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id and fp (the fingerprint as a signed 64-bit integer) of every document."""

    def make():
        def work(cols):
            return [(k, (f := fingerprint_of(t)) - ((f >> 63) << 64)) for k, t in zip(*cols)]

        return work

    return map_rows(docs.select(F.col("doc_id").cast("bigint"), "text"), make, "doc_id bigint, fp bigint")


# ---- anchors, in built-in functions: syndrome of the one-error code over bits 1..31 of a half ----


def _half(fp, which: int):
    return F.shiftrightunsigned(fp, 32) if which else fp.bitwiseAND(F.lit(0xFFFFFFFF).cast("long"))


def _syndrome(half):
    """Five parity bits of bits 1 to 31: bit j is the parity of the bits whose number has bit j set. Bit 0 is outside the code."""
    out = F.lit(0).cast("long")
    for j in range(5):
        mask = sum(1 << p for p in range(1, 32) if p >> j & 1)
        out = out.bitwiseOR(F.shiftleft(F.bit_count(half.bitwiseAND(F.lit(mask).cast("long"))).cast("long").bitwiseAND(F.lit(1).cast("long")), j))
    return out


def _home(half, syndrome):
    """The codeword within one bit: flip the bit that the syndrome names, if any."""
    return F.when(syndrome == 0, half).otherwise(half.bitwiseXOR(F.expr("shiftleft(1L, CAST(s AS INT))")))


def anchors(fps: DataFrame, queries: bool) -> DataFrame:
    """Rows (half, anchor, fp): the home anchors, or all anchors within radius plus threshold."""
    rows = fps.select("fp", F.explode(F.array(F.lit(0), F.lit(1))).alias("half"))
    rows = rows.select("fp", "half", F.when(F.col("half") == 1, _half(F.col("fp"), 1)).otherwise(_half(F.col("fp"), 0)).alias("h"))
    rows = rows.select("fp", "half", "h", _syndrome(F.col("h")).alias("s"))
    home = _home(F.col("h"), F.col("s"))
    if not queries:
        return rows.select("half", home.alias("anchor"), "fp")
    # Codewords within two bits of h: flipping bit p leaves syndrome s xor p, so one more flip leads to a codeword.
    # The pair {p, s xor p} is found from either end, hence the distinct. The 32nd bit flips on its own.
    reach = F.expr("array_distinct(transform(sequence(0, 31), p -> h ^ CASE WHEN p = 0 THEN 0L ELSE shiftleft(1L, p) END ^ CASE WHEN (s ^ p) = 0 THEN 0L ELSE shiftleft(1L, CAST(s ^ p AS INT)) END))")
    rows = rows.select("half", "fp", home.alias("home"), reach.alias("reach"))
    return rows.select("half", "fp", F.explode(F.array_union("reach", F.array(F.col("home").bitwiseXOR(F.lit(1).cast("long"))))).alias("anchor"))


def links(fps: DataFrame) -> DataFrame:
    """Distinct pairs a < b of distinct fingerprints that differ in at most DISTANCE bits."""
    left = anchors(fps, queries=False).withColumnRenamed("fp", "a")
    right = anchors(fps, queries=True).withColumnRenamed("fp", "b")
    near = (F.col("a") != F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= DISTANCE)
    pairs = left.join(right, (left["half"] == right["half"]) & (left["anchor"] == right["anchor"]) & near)
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def components(pairs: DataFrame, weights: DataFrame) -> DataFrame:
    """(node, label): for every node of a pair, the smallest weight reachable. `weights` has (node, label) to begin with.

    Each round takes the minimum over neighbours, then the label of the label's owner, so a chain's length halves
    again and again; a round is two joins on narrow tables and ends in a table in the shared folder."""
    both = persist_shared(pairs.select(F.col("a").alias("u"), F.col("b").alias("v")).unionAll(pairs.select(F.col("b").alias("u"), F.col("a").alias("v"))), "links")
    nodes = both.select(F.col("u").alias("node")).distinct()
    # root: the node whose weight is the label; ties of weight can't occur between nodes, as weights are ids of rows
    state = persist_shared(nodes.join(weights, "node").select("node", F.struct("label", F.col("node").alias("root")).alias("best")), "labels")
    while True:
        told = both.join(state.select(F.col("node").alias("v"), F.col("best").alias("seen")), "v")
        least = told.groupBy(F.col("u").alias("node")).agg(F.min("seen").alias("seen"))
        step = state.join(least, "node").select("node", "best", F.least("best", "seen").alias("now"))
        # all nodes of a large component ask one root, so roots stand SALTS times
        roots = state.select(F.col("node").alias("r"), F.col("best").alias("jump"), F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("s"))
        jumped = step.join(roots, (F.col("now.root") == F.col("r")) & (F.pmod(F.xxhash64("node"), F.lit(SALTS)) == F.col("s"))).select("node", F.least("now", "jump").alias("best"), (F.least("now", "jump") != F.col("best")).alias("moved"))
        new = persist_shared(jumped, "labels")
        moved = new.where("moved").limit(1).count()
        drop_shared(state)
        state = new.select("node", "best")
        state._graphplace_path = new._graphplace_path
        if not moved:
            drop_shared(both)
            return state.select("node", F.col("best.label").alias("label"))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, fp and component_id of every document."""
    marked = persist_shared(fingerprints(docs), "fingerprints")
    distinct = persist_shared(marked.groupBy(F.col("fp").alias("node")).agg(F.min("doc_id").alias("label"), F.count("*").alias("n")), "distinct")
    pairs = persist_shared(links(distinct.select(F.col("node").alias("fp"))), "pairs")
    # a null id sorts last, so that it never stands for a component that has another
    weights = distinct.select("node", F.coalesce("label", F.lit((1 << 63) - 1)).alias("label"))
    joined = components(pairs, weights)
    hot = persist_shared(distinct.where(F.col("n") > HOT_ROWS).orderBy(F.desc("n"), "node").limit(MAX_HOT).select(F.col("node").alias("h"), F.lit(True).alias("hot")), "hot")
    label = distinct.join(joined.withColumnRenamed("label", "linked"), "node", "left").join(F.broadcast(hot), F.col("node") == F.col("h"), "left")  # MAX_HOT rows at most
    copies = F.explode(F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(HOT_SALTS - 1))).otherwise(F.array(F.lit(0)))).alias("salt")
    label = persist_shared(label.select("node", F.expr("nullif(coalesce(linked, label), 9223372036854775807L)").alias("component_id"), copies), "component")
    rows = marked.join(F.broadcast(hot), F.col("fp") == F.col("h"), "left")
    rows = rows.withColumn("at", F.when(F.col("hot"), F.pmod(F.xxhash64("doc_id", F.spark_partition_id()), F.lit(HOT_SALTS))).otherwise(0))
    out = rows.join(label, (F.col("fp") == F.col("node")) & (F.col("at") == F.col("salt"))).select("doc_id", "fp", "component_id")
    for done in (distinct, pairs):
        drop_shared(done)
    return out


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(documents(spark, sf_dir))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
