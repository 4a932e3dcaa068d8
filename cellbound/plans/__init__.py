"""The query tree and the planner that rewrites it."""
