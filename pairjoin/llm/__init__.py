"""Training-data operators: deduplication, classification, extraction, mixing, decontamination and output.

Nothing outside this subpackage imports it.
"""
