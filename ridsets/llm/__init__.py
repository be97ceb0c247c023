"""Training-data operators: decontamination, near-duplicates, PII surrogates, language-model scores,
repeated spans, sharding, token counts, subword codec, language identification and media columns.

Nothing else in the library imports this subpackage.
"""
