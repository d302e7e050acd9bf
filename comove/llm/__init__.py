"""Training-data operators: scoring, joins, fingerprints, filters, encoders and writers.

Nothing outside this folder imports it.  ``queries`` holds the registered
queries, ``oracles`` the DuckDB SQL of those that SQL can express.
"""
