"""Training-data operators: scoring, deduplication, redaction and tokenising of text.

Nothing outside this subpackage imports it; :mod:`widetrees.llm.catalog`
holds the queries that ``__spark_entry__`` registers.
"""
