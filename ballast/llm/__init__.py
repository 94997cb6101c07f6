"""Training-data operators: filtering, de-duplication, scoring, mixing, packing and token output.

Nothing outside this subpackage imports it.
"""
