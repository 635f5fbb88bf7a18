"""URL filters: domain rules first, then the likelihood ratio of two character models.

Both models are learned from the addresses that rules decide: the accepted from those that an allow rule decides, the rejected from
those that a block rule decides. Host and path are scored, without what the rules themselves test (the domain that a rule names or the last
label, and as many leading path segments as rules have), as that says nothing about addresses that no rule fits; digits count as one kind.
Character counts are summed over all such addresses (each distinct one once, so that a busy host does not outweigh others); one host in HELD_BACK is kept
for calibration. Models are smoothed variable-order Markov models: contexts of up to ORDER characters, each interpolated with the shorter one by
how many different characters follow it. An address that no rule decides is blocked if the difference of its log-likelihoods a character
is above a threshold that FALSE_BLOCKS of the held-back accepted addresses exceed, and above MARGIN, with more caution the fewer are held back.

What tasks get is one table of the difference by context and character, 4 MB whatever the corpus: an alphabet of 32 kinds of characters
has 32^4 of them. The counts behind it grow with the input and are sums in Spark.

Defined results: a null url, or one without ://, has an empty host and path and is allowed (nothing to score). Very long urls are read
whole. Repeated rows and null ids pass through, equal urls get equal verdicts; ties of rules go to the larger text. Without decided addresses of both kinds nothing
is blocked by the model. An empty table gives an empty result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import map_rows, pages, persist_shared

#: (domain, path prefix, verdict).
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
ORDER, KINDS = 3, 32
CELLS = KINDS ** (ORDER + 1)
#: Share of accepted addresses that may be blocked, the least difference a character that blocks, and one host in so many that is held back.
FALSE_BLOCKS, MARGIN, HELD_BACK = 0.01, 0.3, 5
#: Bound of one character's difference, so that a single unseen one does not decide; and what is added to the threshold, divided by the number of held-back addresses.
CLIP, CAUTION = 2.0, 3.0
#: The held-back differences, of at most CLIP, are counted in bins of this width.
BIN = 1 / 64

_DIGITS = re.compile("[0-9]+")
#: Kind of each byte: the ends 0, letters, digits, two sorts of punctuation, the path's mark, all else.
_KIND = np.full(256, 31, np.int64)
_KIND[0x61:0x7B] = np.arange(1, 27)
_KIND[0x41:0x5B] = np.arange(1, 27)
_KIND[0x30:0x3A] = 27
_KIND[[0x2D, 0x5F]], _KIND[0x2E], _KIND[0x2F] = 28, 29, 30


def judge_host(url: str | None) -> tuple[str, str]:
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    cut = min((i for i in (rest.find(c) for c in "/?#") if i >= 0), default=len(rest))
    host = rest[:cut].translate({c: c + 32 for c in range(65, 91)})
    tail = rest[cut:]
    stop = min((i for i in (tail.find(c) for c in "?#") if i >= 0), default=len(tail))
    return host, tail[:stop]


def rule_of(host: str, path: str, rules=RULES) -> tuple[str, str] | None:
    """The longest rule that fits (as domain and path together), and its verdict."""
    fits = [(d + p, v) for d, p, v in rules if (host == d or host.endswith("." + d)) and path.startswith(p)]
    return max(fits, key=lambda x: (len(x[0]), x[0]), default=None)


def subject(host: str, path: str, rules=RULES) -> str:
    """What is scored of an address."""
    tested = max((d for d, _, _ in rules if host.endswith("." + d)), key=len, default=host.rpartition(".")[2])
    own = host[: -len(tested) - 1] or host
    deep = max((len([x for x in p.split("/") if x]) for _, p, _ in rules), default=0)
    rest = path.split("/")[1:][deep:]
    return _DIGITS.sub("0", own + "/" + "/".join(rest) if any(rest) else own)


def cells_of(text: str) -> np.ndarray:
    """Number of every context and character: the ORDER characters before (the begin where there are fewer) and the character, the end included."""
    kinds = np.concatenate([np.zeros(ORDER, np.int64), _KIND[np.frombuffer(text.encode("utf-8", "replace"), np.uint8)], np.zeros(1, np.int64)])
    n = len(kinds) - ORDER
    cells = sum(kinds[i : i + n] * KINDS ** (ORDER - i) for i in range(ORDER + 1))
    return cells[ORDER:] if text.startswith("/") else cells  # without a host, the begin is not one


def log_chances(counts: np.ndarray) -> np.ndarray:
    """Smoothed log-probability of each character after each context, from the counts."""
    full = counts.astype(float).reshape((KINDS,) * (ORDER + 1))
    p = np.full(KINDS, 1 / KINDS)
    for order in range(ORDER + 1):
        seen = full.sum(axis=tuple(range(ORDER - order)))
        kinds = (seen > 0).sum(-1, keepdims=True)
        total = seen.sum(-1, keepdims=True)
        p = np.where(total > 0, (seen + kinds * p) / np.maximum(total + kinds, 1), p)
    return np.log(p).reshape(-1)


def mean_of(table: np.ndarray, text: str) -> float:
    cells = cells_of(text)
    return float(table[cells].mean()) if len(cells) else 0.0


class Judge:
    """The difference of log-probabilities (rejected less accepted) by cell, and the threshold."""

    def __init__(self, table: np.ndarray, threshold: float):
        self.table, self.threshold = table, threshold
        self.known: dict[str, str] = {}

    def ratio(self, text: str) -> float:
        return mean_of(self.table, text)

    def verdict(self, host: str, path: str, rules=RULES) -> str:
        name = subject(host, path, rules)
        if name not in self.known:
            if len(self.known) > 100_000:
                self.known.clear()
            self.known[name] = "block" if name and self.ratio(name) > self.threshold else "allow"
        return self.known[name]


def decided(urls: DataFrame, rules=RULES) -> DataFrame:
    """(subject, bad, held), distinct, of all addresses that a rule decides. Where a block rule is for some paths only, the host is left out."""

    def make():
        def work(cols):
            found = set()
            for host, path in map(judge_host, cols[0]):
                rule = rule_of(host, path, rules)
                bad = rule and rule[1] == "block"
                text = subject(host, path, rules) if rule else ""
                if bad and rule[0].partition("/")[2]:
                    text = "".join(text.partition("/")[1:])  # a rule on some paths says nothing about the host
                if text:
                    found.add((text, bad, zlib.crc32(host.encode("utf-8", "replace")) % HELD_BACK == 0))
            return list(found)

        return work

    return map_rows(urls.select("url"), make, "subject string, bad boolean, held boolean").distinct()


def fit(urls: DataFrame, rules=RULES) -> Judge:
    """Learn and calibrate; the driver gets sums by cell and by bin, both of bounded number."""
    known = persist_shared(decided(urls, rules), "decided")

    def count():
        def work(cols):
            rows = []
            for bad in (False, True):
                texts = [t for t, b in zip(*cols) if b == bad]
                if texts:
                    cells, n = np.unique(np.concatenate([cells_of(t) for t in texts]), return_counts=True)
                    rows += zip([bad] * len(cells), cells.tolist(), n.tolist())
            return rows

        return work

    sums = map_rows(known.where("NOT held").select("subject", "bad"), count, "bad boolean, cell int, n bigint").groupBy("bad", "cell").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros((2, CELLS))
    counts[sums["bad"].to_numpy(zero_copy_only=False).astype(int) if sums.num_rows else [], sums["cell"].to_numpy()] = sums["n"].to_numpy()
    if not counts.any(axis=1).all():
        return Judge(np.zeros(CELLS, np.float32), np.inf)
    table = np.clip(log_chances(counts[1]) - log_chances(counts[0]), -CLIP, CLIP).astype(np.float32)

    def place():
        def work(cols):
            return [(int(mean_of(table, t) // BIN),) for t in cols[0]]

        return work

    bins = sorted(map(tuple, map_rows(known.where("held AND NOT bad").select("subject"), place, "bin int").groupBy("bin").count().collect()))
    held = sum(n for _, n in bins)
    left, threshold = FALSE_BLOCKS * held, MARGIN
    for b, n in reversed(bins):
        left -= n
        if left < 0:
            threshold = max(MARGIN, (b + 1) * BIN)
            break
    return Judge(table, threshold + CAUTION / held if bins else np.inf)


def judged(urls: DataFrame, rules=RULES) -> DataFrame:
    judge = fit(urls, rules)

    def make():
        def work(cols):
            rows = []
            for page_id, url in zip(*cols):
                host, path = judge_host(url)
                rule = rule_of(host, path, rules)
                rows.append((page_id, host, path, rule[0] if rule else None, rule[1] if rule else judge.verdict(host, path, rules)))
            return rows

        return work

    return map_rows(urls.select(F.col("page_id").cast("bigint"), "url"), make, "page_id bigint, host string, path string, rule string, verdict string")


def op4_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(pages(spark, sf_dir))
