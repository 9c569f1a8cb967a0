"""Training-data operators: deduplication, decontamination, quality, mixing, sharding, search and chat rendering.

Nothing outside this folder (and ``corpus_pipeline.py``) imports it.
"""
