"""Operators for large text corpora: archives, quality, licences, packing,
classification, duplicates, extraction, decontamination and chat formatting.

Nothing outside this subpackage imports it.
"""
