"""Training-data operators: token counts, packing, byte-pair encoding, quality, search, toxicity,
URL rules, near duplicates, line deduplication and media columns.

Nothing outside this subpackage imports it."""
