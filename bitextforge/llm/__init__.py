"""Training-data operators (near-duplicates, token counts, packing, scoring, extraction and filters).

Nothing outside this subpackage imports it.
"""
