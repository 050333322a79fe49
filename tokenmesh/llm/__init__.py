"""Training-data operators: filtering, deduplication, tokenising, packing, scanning and search.

Nothing outside this package imports it; its queries are listed in ``tokenmesh.llm.queries``.
"""
