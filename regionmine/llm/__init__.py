"""Operators of a training-data pipeline: tokenizing, scoring, cleaning and de-duplication.

Nothing outside this package imports it; ``__spark_entry__`` adds its queries when present.
"""
