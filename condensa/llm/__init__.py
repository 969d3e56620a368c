"""Training-data operators: quality rules, tokenizing, deduplication, decontamination, archives and scoring.

Nothing outside this folder imports it; ``registry`` lists its queries.
"""
