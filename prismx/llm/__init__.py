"""Training-data operations: near-dedup, extraction, toxicity, line dedup, token files,
vector search, decontamination, sharding, BPE tables and license scans.

Nothing else in the library imports this subpackage.
"""
