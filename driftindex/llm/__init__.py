"""Training-data operators: scoring, tokenising, fingerprints, dedup, archives, mixing, language.

Nothing else in the library imports this subpackage; ``registry`` holds its queries.
"""
