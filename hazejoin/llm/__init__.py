"""Training-data operators: fingerprints, quality, search, tokens, packing, shards, stores and near duplicates.

Nothing outside this subpackage imports it. Every operator takes and returns DataFrames; the modules named
``queries`` and ``corpus_pipeline`` at the repository top bind them to the given tables.
"""
