"""Operators of a training-data pipeline: extraction, formatting, decontamination, selection, deduplication, sharding, search,
licence scans, language identification and tokenisation. Nothing outside this subpackage imports it."""
