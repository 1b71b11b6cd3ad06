"""Training-data operators (deduplication, privacy, packing, classification, search).

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its queries when
it is present.
"""
