"""Training-data operators: deduplication, personal data, secrets, tokens, packing and quality.

Nothing else in the library imports this subpackage.  ``registry`` holds the queries and their SQL.
"""
