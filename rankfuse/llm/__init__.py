"""Operators of a large-scale training-data pipeline.

Self-contained: nothing outside this folder, ``corpus_pipeline.py`` and
``tests/llm`` imports it, so the folder can be removed without touching the
ranked-join engine.
"""
