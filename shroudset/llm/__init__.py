"""Training-data operators (language-model scoring, fingerprints, tokens, packing, dedup ...).

Self-contained: nothing outside this subpackage imports it.
"""
