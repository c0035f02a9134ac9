"""Training-data operators: dedup, decontamination, packing, extraction and the like.

Nothing outside this subpackage imports it.
"""
