"""Training-data operators: packing, filtering, deduplication, mixing, scanning and search.

Nothing outside this subpackage imports it. Each module holds one operator; ``queries`` and
``oracles`` bind them to the corpus tables.
"""
