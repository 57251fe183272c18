"""Training-data operators: deduplication, privacy, quality, packing and the like.

Nothing outside this folder imports it; ``corpus_pipeline.py`` chains five of its
operators and ``queries.py`` registers one query per operator.
"""
