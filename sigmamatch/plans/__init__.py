"""SQL functions, and the named queries with their SQL counterparts."""
