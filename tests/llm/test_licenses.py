"""Files with several licence notices against an exact phrase search."""

import itertools

import pytest

from graphplace.llm import license_scan
from graphplace.llm.license_scan import TEMPLATES


def labels(text):
    buf = " " + b" ".join(license_scan.words(text)).decode() + " "
    return sorted({t.label for t in TEMPLATES if f" {t.phrase} " in buf})


@pytest.fixture(scope="module")
def counts(spark, sf):
    return license_scan.word_counts(spark.read.parquet(f"{sf.replace('0.001', '0.1')}/documents.parquet"))


def test_no_notice_hides_another(counts):
    filler = " ".join(sorted(w.decode() for w in license_scan.VOCABULARY))
    texts = [f"{a.text} x {b.text}" for a, b in itertools.permutations(TEMPLATES, 2)]
    texts += [" x ".join(t.text for t in TEMPLATES), *(f"{filler} x {t.phrase} x {filler}" for t in TEMPLATES)]
    index = license_scan.Index(counts)
    lost = [t for t in texts if [x for x, _ in index.match(license_scan.words(t))] != labels(t)]
    assert lost == []
    assert len(labels(" x ".join(t.text for t in TEMPLATES))) == 11
