"""Operators for preparing training text at scale.

Nothing outside this subpackage imports it.  Every operator takes and returns
DataFrames, works on whole tables and whole texts, and cuts lineage only with
tables written to the shared folder named by ``spark.checkpoint.dir``.
"""
