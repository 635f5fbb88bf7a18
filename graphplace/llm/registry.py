"""Queries and DuckDB SQL of the training-data operators."""

from __future__ import annotations

from graphplace.llm.bpe import op5_bpe
from graphplace.llm.html_extract import op3_html_extraction
from graphplace.llm.imatch import op6_document_fingerprints
from graphplace.llm.license_scan import op10_license_scans
from graphplace.llm.mixing import OP8_SQL, op8_mixing
from graphplace.llm.quality_classifier import op2_quality_classifier
from graphplace.llm.quality_rules import op1_quality_rules
from graphplace.llm.secret_scan import OP9_SQL, op9_secret_scans
from graphplace.llm.simhash import op7_simhash
from graphplace.llm.url_filter import op4_url_filters

QUERIES = {f.__name__: f for f in (op1_quality_rules, op2_quality_classifier, op3_html_extraction, op4_url_filters, op5_bpe, op6_document_fingerprints, op7_simhash, op8_mixing, op9_secret_scans, op10_license_scans)}
ORACLE_SQL = {"op8_mixing": OP8_SQL, "op9_secret_scans": OP9_SQL}
