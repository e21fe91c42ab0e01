"""Training-data operators: cleaning, deduplication, scoring and tokenising of documents and pages.

Nothing outside this folder imports it; see ``queries`` for the registered queries.
"""
