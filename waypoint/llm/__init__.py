"""Operators of a training-data pipeline over ``documents``, ``embeddings`` and ``conversations``.

Nothing outside this folder (but ``__spark_entry__`` and ``corpus_pipeline``) imports it.
"""
