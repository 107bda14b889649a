"""Path language, step plans and their rewrites."""
