"""Training-data operators: quality, sharding, token counts, decontamination, mixing, PII, dedup, licences, classifier.

Nothing outside this subpackage imports it; ``registry.py`` holds the queries.
"""
