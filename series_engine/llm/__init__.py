"""Training-data operators: near-duplicate detection, PII, token output, language ID, packing,
decontamination, web archives, licence scans and HTML extraction.

Nothing outside this subpackage imports it.
"""
