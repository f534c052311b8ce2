"""Training-data operators: ten self-contained corpus transforms for Spark.

Nothing outside this subpackage imports it; it may be removed as a whole.
"""
