"""Training-data operators: dedup, decontamination, sharding, mixing, PII, HTML, language.

Nothing outside this subpackage imports it.
"""
