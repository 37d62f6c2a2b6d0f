"""Training-data pipeline operators: mixing, fingerprints, extraction, near
duplicates, quality, chat threads, line dedup, toxicity, rules and byte-level BPE.

Nothing outside this subpackage imports it.
"""
