"""Query catalogue: names, builders and their SQL counterparts."""
