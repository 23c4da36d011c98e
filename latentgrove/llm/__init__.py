"""Training-data operators: dedup, archives, sharding, filters, tokenization.

Nothing outside this subpackage imports it; ``queries`` and ``oracles`` hold
the registered queries and their SQL twins.
"""
