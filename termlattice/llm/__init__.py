"""Training-data operators: mixing, privacy, duplicates, URL rules, packing, language, fingerprints, toxicity, licences.

Nothing outside this subpackage imports it.
"""
