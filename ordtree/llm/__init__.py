"""Training-data operators: tokens, duplicates, filters, scores and packing.

Nothing outside this subpackage imports it; ``ordtree.llm.queries`` lists its
queries and SQL for the entry module.
"""
