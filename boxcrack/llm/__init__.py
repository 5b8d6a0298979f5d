"""Training-data operators: sharding, decontamination, quality, toxicity, PII, dedup, tokenizing, LM scoring.

Nothing else in the library imports this subpackage.
"""
