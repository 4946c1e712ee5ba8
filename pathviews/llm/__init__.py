"""Training-data operators: packing, deduplication, fingerprints, media, mixing, language and licence scans.

Nothing outside this subpackage imports it.
"""
