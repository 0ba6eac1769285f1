"""Operators for large training corpora: mixing, decontamination, sharding, archives, quality, counts, dedup, search, toxicity.

Nothing outside this subpackage imports it; `__spark_entry__.py` adds its queries when it is present.
"""
