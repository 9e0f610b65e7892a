"""Operators for large text corpora (training-data preparation).

Nothing outside this subpackage imports it; ``__spark_entry__`` adds its
queries only when the folder is present.
"""
