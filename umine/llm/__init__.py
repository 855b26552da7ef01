"""Operators for large-scale training-data preparation.

Nothing outside this subpackage imports it (``__spark_entry__`` does so behind a guard), and the folder can be removed as a whole.
"""
