"""Window definitions, their rewrites, and ordered scans without a single-task sort."""
