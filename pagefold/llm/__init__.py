"""Training-data operators: deduplication, decontamination, scoring, extraction, formatting, tokenising.

Nothing outside this subpackage imports it; ``registry`` lists its queries and their SQL.
"""
