"""Operators of a large-scale training-data pipeline.

Self-contained: nothing outside this folder (and ``corpus_pipeline.py``) imports it, and it imports
nothing from the rest of the library.  ``catalog.py`` holds the registered queries and their SQL.
"""
