"""Queries of the training-data operators, and their SQL where there is one."""

from __future__ import annotations

from ajx.llm.decontaminate import op2_decontamination
from ajx.llm.html_text import op4_html_text
from ajx.llm.langid import op9_language_id
from ajx.llm.line_dedup import OP3_SQL, op3_line_dedup
from ajx.llm.line_crf import op6_line_labels
from ajx.llm.mixing import op7_mixing
from ajx.llm.rule_ensemble import op1_quality_rules
from ajx.llm.secrets import op8_secret_scan
from ajx.llm.simhash import op10_simhash
from ajx.llm.url_filter import OP5_SQL, op5_url_filter

QUERIES = {
    "op1_quality_rules": op1_quality_rules,
    "op2_decontamination": op2_decontamination,
    "op3_line_dedup": op3_line_dedup,
    "op4_html_text": op4_html_text,
    "op5_url_filter": op5_url_filter,
    "op6_line_labels": op6_line_labels,
    "op7_mixing": op7_mixing,
    "op8_secret_scan": op8_secret_scan,
    "op9_language_id": op9_language_id,
    "op10_simhash": op10_simhash,
}

ORACLES: dict[str, str] = {
    "op3_line_dedup": OP3_SQL,
    "op5_url_filter": OP5_SQL,
}
