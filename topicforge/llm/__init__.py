"""Training-data operators: formatting, extraction, filtering, deduplication, mixing and export.

Nothing outside this subpackage imports it.  `queries` holds the registered
queries and their SQL; each other module holds one operator.
"""
