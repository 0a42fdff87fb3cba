"""Region-batched processing of very large tables on Spark.

Related tables are sliced by one hash of a common key, tiny operations on them are queued by the same slices,
and each slice is drained on its own from sequential reads.
"""
