"""Operators of a training-data pipeline: text in, decisions, shards, tokens and scores out.

Nothing outside this folder (and ``corpus_pipeline.py``) imports it.
"""
