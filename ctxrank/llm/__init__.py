"""Training-data operators: dedup, filters, tokenisation, scoring and packing.

Nothing outside this subpackage imports it; ``queries`` and ``oracles`` are read by the
repository's entry module only when the subpackage is present.
"""
