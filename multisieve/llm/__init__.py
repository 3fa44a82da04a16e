"""Training-data operators: near-dedup, fingerprints, URL filters, secrets, nearest
neighbours, main text, toxicity, mixing, quality and packing.

Nothing else in the library imports this subpackage.
"""
