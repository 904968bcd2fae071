"""Training-data operators: deduplication, scanning, language, quality and mixing.

Nothing outside this subpackage imports it.
"""
