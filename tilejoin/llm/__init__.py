"""Operators for preparing language-model training text on Spark.

Each module holds one operator with its own interface; ``queries`` holds the thin
``opN_*`` queries that apply them to whole tables.  Nothing outside this
subpackage imports it.
"""
