"""Training-data operators: extraction, filtering, scoring, deduplication, packing, storage and sharding of texts.

Nothing outside this subpackage imports it; ``__spark_entry__.py`` adds its queries when it can be imported.
"""
