"""Near copies by word shingles: all pairs of texts whose sets of five-word shingles have a Jaccard similarity of at least 0.8.

Shingles are 64-bit hashes. Texts with equal sets are one node. Under one order of all shingles, two sets with that similarity share a shingle among their first
n - ceil(0.8 n) + 1 of n, so these prefixes are anchors that lose no pair, whatever the order. The order puts shingles that are
frequent in a fixed share of the texts last (known from a bitmap of fixed size), which only shortens the anchors' lists.

SimHash proposes first: sets whose texts' fingerprints (operator 7) are equal or link are held against each other; what has the similarity is joined. Anchors find the rest,
which two bits of difference miss. So every text is next held against the texts that share most anchors with it among those that stand for its anchors, two rounds; that
joins large groups of copies by a number of comparisons in proportion to their rows; one of them is a text with least before the anchor, which has few changes. After that all pairs
of an anchor that are not in one component yet are taken, where the anchor can be the first that the two share (see crossing()). Before sets are compared, a signature of parities bounds how far
two sets differ, from below: pairs that differ by more than the similarity allows are left out. So the components are those of all pairs.

Defined results: words are as in the SimHash fingerprint (A-Z lower-cased, ASCII white space). A text of one to four words is one
shingle; texts without words, null ones included, are alike. Very long texts are read whole. A set is known by a 64-bit hash.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphplace.llm.common import drop_shared, persist_shared, slices
from graphplace.llm.simhash import components, fingerprint_of, links, shingle_hashes

WORDS = 5
#: The order of anchors: shingles in FREQUENT or more texts of one in SAMPLE, marked in a bitmap of 2^BITMAP bits. None of it changes which pairs are found.
SAMPLE, FREQUENT, BITMAP = 4, 4, 25
#: In each of the first rounds: texts that stand for an anchor, comparisons of a text, and the least share of its anchors that the other stands for.
HEADS, FIRST, LIKELY = 3, 3, 0.1
#: 64-bit words of a signature at least.
SIGNATURE = 8


def text_key(text: Column) -> Column:
    """By what a text is known: a null one is an empty one."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def shingles(text: str | None) -> np.ndarray:
    """The sorted set of a text's shingles, as signed 64-bit integers."""
    found = shingle_hashes(text, WORDS)
    return np.unique(np.frombuffer(b"".join(found), ">i8").astype(np.int64)) if found else np.zeros(1, np.int64)


def set_key(found: np.ndarray) -> int:
    import xxhash

    return int.from_bytes(xxhash.xxh64_digest(found.tobytes(), 7), "big", signed=True)


def signature(found: np.ndarray) -> np.ndarray:
    """Parities of the set's numbers by their last bits: two signatures differ in no more bits than the sets in members.

    As many bits as members, or the next power of two; halves put together by exclusive or are the signature of half the bits."""
    size = max(SIGNATURE * 64, 1 << (len(found) - 1).bit_length())
    odd = np.bincount(found & size - 1, minlength=size) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def prefix_length(n: int) -> int:
    return n - (4 * n + 4) // 5 + 1


def _suffix(size: Column) -> Column:
    """What prefix_length leaves."""
    return F.floor((4 * size + 4) / 5) - 1


def _leads(size: Column, at: Column, other: Column) -> Column:
    """Whether a set may begin to share with one of size `other` at place `at` of its order: what follows must reach 4/9 of both sizes."""
    return 9 * (size - at) >= 4 * (size + other)


def _map_texts(texts: DataFrame, schema: str, make) -> DataFrame:
    """Arrow-batched map of (key, text): make(key, shingles) returns a row. A text that a task has seen is skipped."""
    from pyspark.sql.types import StructType

    target = StructType.fromDDL(schema)

    def run(batches):
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        seen: set[int] = set()
        arrow = to_arrow_schema(target)
        batch = part = out = None
        for batch in batches:
            for part in slices(batch):
                out = []
                for key, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    if key not in seen:
                        seen.add(key)
                        row = make(key, text)
                        if row is not None:
                            out.append(row)
                if len(seen) > 100_000:
                    seen.clear()
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), arrow)], schema=arrow)
        del batch, part, out
        pa.default_memory_pool().release_unused()  # the worker process serves other tasks

    return texts.mapInArrow(run, schema)


def bitmap(cells: DataFrame) -> np.ndarray:
    """Bits of a column `cell` of numbers below 2^BITMAP; the driver gets 2^(BITMAP - 6) words at most."""
    words = cells.groupBy(F.shiftright("cell", 6).cast("int").alias("at")).agg(F.expr("bit_or(shiftleft(1L, CAST(cell & 63 AS INT)))").alias("bits")).toArrow()
    out = np.zeros(1 << BITMAP - 6, np.int64)
    out[words["at"].to_numpy()] = words["bits"].to_numpy()
    return out


def cell_of(x: Column) -> Column:
    return x.bitwiseAND(F.lit((1 << BITMAP) - 1).cast("long"))


def held(bits: np.ndarray, x: np.ndarray) -> np.ndarray:
    cell = x & (1 << BITMAP) - 1
    return bits[cell >> 6] >> (cell & 63) & 1


def frequent(texts: DataFrame) -> np.ndarray:
    """Bitmap of the shingles that several texts of the sample have."""
    some = _map_texts(texts.where(F.pmod("key", F.lit(SAMPLE)) == 0), "tokens array<long>", lambda key, text: (shingles(text),))
    often = some.select(F.explode("tokens").alias("token")).groupBy("token").count().where(F.col("count") >= FREQUENT)
    return bitmap(often.select(cell_of(F.col("token")).alias("cell")))


def marked(texts: DataFrame) -> DataFrame:
    """key, node, size, fp, sig, prefix: each text's set, its fingerprint, its signature and its anchors."""
    often = frequent(texts)

    def make(key, text):
        found = shingles(text)
        n = len(found)
        late = held(often, found)
        fp = fingerprint_of(text)
        return key, set_key(found), n, fp - ((fp >> 63) << 64), signature(found), np.concatenate([found[late == 0], found[late == 1]])[: prefix_length(n)]

    return _map_texts(texts, "key long, node long, size int, fp long, sig array<long>, prefix array<long>", make)


def near_only(pairs: DataFrame, nodes: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs (a, b) that have the similarity: shared / (|a| + |b| - shared) >= 4 / 5."""
    one, two = (nodes.select(F.col("node").alias(c), F.col("sig").alias(f"sig_{c}"), F.col("size").alias(f"size_{c}")) for c in "ab")
    words = F.least(F.size("sig_a"), F.size("sig_b"))
    a, b = (F.when(F.size(c) == words, F.col(c)).otherwise(F.zip_with(F.slice(c, F.lit(1), words), F.slice(c, words + 1, words), lambda x, y: x.bitwiseXOR(y))) for c in ("sig_a", "sig_b"))
    apart = F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)
    # sets of that similarity have sizes within a fifth, so signatures of the same length or twice
    alike = 5 * F.least("size_a", "size_b") >= 4 * F.greatest("size_a", "size_b")
    pairs = pairs.join(one, "a").join(two, "b").where(alike).where(9 * apart <= F.col("size_a") + F.col("size_b")).select("a", "b")
    pairs = persist_shared(pairs, "candidates")
    asked = nodes.select("node", "key").join(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "node", "left_semi")
    wanted = bitmap(asked.select(cell_of(F.col("key")).alias("cell")))

    def make(key, text):
        if not held(wanted, np.int64(key)):
            return None
        found = shingles(text)
        return set_key(found), found

    # one exchange of the sets serves both sides
    sets = _map_texts(texts, "node long, found array<long>", make).groupBy("node").agg(F.first("found").alias("found"))
    left, right = sets.select(F.col("node").alias("a"), F.col("found").alias("x")), sets.select(F.col("node").alias("b"), F.col("found").alias("y"))
    near = 9 * F.size(F.array_intersect("x", "y")) >= 4 * (F.size("x") + F.size("y"))
    found = persist_shared(pairs.join(left, "a").join(right, "b").where(near).select("a", "b"), "near")
    drop_shared(pairs)
    return found


def _joined(pairs: DataFrame) -> DataFrame:
    nodes = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    return components(pairs, nodes.select("node", F.col("node").alias("label")))


def _first_pairs(told: DataFrame, turn: int) -> DataFrame:
    """For each text the FIRST texts of other components that stand for most of its anchors; another few stand for an anchor in every round."""
    # the first is one that has least before the anchor: of copies with changes one with few of them, near most others
    orders = [F.col("at").cast("long"), *(F.lit(0).cast("long") for _ in range(HEADS - 1))]
    lows = [F.min(F.struct(o.alias("least"), F.xxhash64("label", F.lit(HEADS * turn + i)).alias("order"), "label", "node")) for i, o in enumerate(orders)]
    heads = told.groupBy("token").agg(F.array_distinct(F.array(*lows)).alias("lows")).select("token", F.explode("lows").alias("lo"))
    each = told.join(heads, "token").where(F.col("label") != F.col("lo.label")).groupBy("node", F.col("lo.node").alias("other")).agg(F.count("*").alias("count"), F.first("size").alias("size"))
    each = each.where(F.col("count") >= LIKELY * (F.col("size") - _suffix(F.col("size"))))
    best = each.groupBy("node").agg(F.slice(F.sort_array(F.collect_list(F.struct("count", "other")), False), 1, FIRST).alias("best"))
    pairs = best.select("node", F.explode("best.other").alias("other"))
    return pairs.select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b")).distinct()


def crossing(told: DataFrame) -> DataFrame:
    """(a, b) of different components, once for each anchor that they may begin to share.

    What a set has before the first shared anchor the other lacks. So a pair with the similarity has this anchor at places that leave both enough,
    which between sets of like size is the first ninth of either, not the first fifth; what follows it in a list can't be the first one of a pair."""
    least = told.groupBy("token").agg(F.min("size").alias("least"))
    may = told.join(least, "token").where(_leads(F.col("size"), F.col("at"), F.col("least")))
    mixed = may.groupBy("token").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x < y").select("token")
    left = may.join(mixed, "token", "left_semi")
    a = left.select("token", F.col("node").alias("a"), F.col("label").alias("k"), F.col("size").alias("m"), F.col("at").alias("i"))
    b = left.select(F.col("token").alias("t"), F.col("node").alias("b"), F.col("label").alias("l"), F.col("size").alias("n"), F.col("at").alias("j"))
    leads = _leads(F.col("m"), F.col("i"), F.col("n")) & _leads(F.col("n"), F.col("j"), F.col("m"))
    return a.join(b, (F.col("token") == F.col("t")) & (F.col("a") < F.col("b")) & (F.col("k") != F.col("l")) & leads).select("a", "b")


def simhash_pairs(prints: DataFrame) -> DataFrame:
    """Pairs (a, b) of sets that SimHash proposes, for prints(node, fp): the sets of one fingerprint with the smallest of them, and the smallest ones of fingerprints that link."""
    first = persist_shared(prints.groupBy("fp").agg(F.min("node").alias("first")), "prints")
    same = prints.join(first, "fp").where("node <> first").select("node", F.col("first").alias("other"))
    near = links(first.select("fp")).join(first.select(F.col("fp").alias("a"), F.col("first").alias("x")), "a").join(first.select(F.col("fp").alias("b"), F.col("first").alias("y")), "b")
    pairs = same.unionAll(near.where("x <> y").select("x", "y"))
    return pairs.select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b")).distinct()


def near_copies(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(key, node) of every text, and (node, label) of every set that is a near copy of a different one, with the smallest node of its component."""
    texts = docs.select(text_key(F.col("text")).alias("key"), "text")
    every = persist_shared(marked(texts), "marked")
    nodes = persist_shared(every.groupBy("node").agg(F.min("key").alias("key"), F.first("size").alias("size"), F.first("sig").alias("sig"), F.first("prefix").alias("prefix")), "nodes")
    keys = persist_shared(every.select("key", "node").distinct(), "keys")
    prints = persist_shared(every.select("node", "fp").distinct(), "fingerprints")
    drop_shared(every)
    anchors = nodes.select("node", "size", F.posexplode("prefix").alias("at", "token"))
    shared = anchors.groupBy("token").count().where("count > 1").select("token")
    member = persist_shared(anchors.join(shared, "token"), "members")
    near = label = None
    told = member.withColumn("label", F.col("node"))
    for turn in range(4):
        last = turn == 3
        if turn == 0:
            pairs = simhash_pairs(prints)
        elif last:
            pairs = crossing(told).distinct()
        else:
            pairs = _first_pairs(told, turn - 1)
        more = near_only(pairs, nodes, texts)
        if more.limit(1).count() == 0:
            continue
        near = more if near is None else persist_shared(near.unionAll(more), "near")
        label = _joined(near)
        if not last:
            told = persist_shared(member.join(label, "node", "left").withColumn("label", F.coalesce("label", "node")), "told")
    if label is None:
        label = nodes.where("1 = 0").select("node", F.col("node").alias("label"))
    drop_shared(member)
    return keys, label


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, node (the set's key) and component of every row of docs."""
    keys, label = near_copies(docs)
    rows = docs.select("doc_id", text_key(F.col("text")).alias("key")).join(keys, "key")
    return rows.join(label, "node", "left").select("doc_id", "node", F.coalesce("label", "node").alias("component"))
