"""Training-data operators: dedup, mixing, extraction, tokenisation, search, fingerprints, classifiers.

Nothing outside this subpackage imports it; ``__spark_entry__.py`` adds its queries only if it is present.
"""
