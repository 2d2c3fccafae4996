"""Training-data operators: deduplication, scoring, tokenising, mixing and packing.

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its queries when it is present.
"""
