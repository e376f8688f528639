"""Training-data operators: mixing, decontamination, extraction, scoring and the like.

Nothing outside this subpackage imports it.
"""
