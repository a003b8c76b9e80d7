"""Training-data operators: decontamination, licences, toxicity, tokens, dedup, packing, secrets.

Nothing else in the library imports this subpackage.
"""
