"""Registered queries of this subpackage and, where SQL can say them, their DuckDB twins."""

from __future__ import annotations

from . import bpe, decontaminate, langid, line_templates, minhash, quality, secrets_scan, surrogates, url_rules, warc

QUERIES = {
    "op1_quality": quality.op1_quality,
    "op2_url_rules": url_rules.op2_url_rules,
    "op3_secrets": secrets_scan.op3_secrets,
    "op4_language": langid.op4_language,
    "op5_warc": warc.op5_warc,
    "op6_decontaminate": decontaminate.op6_decontaminate,
    "op7_line_templates": line_templates.op7_line_templates,
    "op8_bpe": bpe.op8_bpe,
    "op9_near_duplicates": minhash.op9_near_duplicates,
    "op10_surrogates": surrogates.op10_surrogates,
    # what SQL can say of two of them
    "url_fixed_rules": url_rules.url_fixed_rules,
    "secret_base_spans": secrets_scan.secret_base_spans,
}

ORACLES: dict[str, str] = {
    "op1_quality": quality.ORACLE,
    "op5_warc": warc.ORACLE,
    "op9_near_duplicates": minhash.ORACLE,
    "url_fixed_rules": url_rules.ORACLE,
    "secret_base_spans": secrets_scan.ORACLE,
}
